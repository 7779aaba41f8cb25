"""Approximate nearest neighbours by additive quantisation.

A vector's direction is coded as a sum of full-dimensional codewords, one of each codebook, found by a beam search over
the residuals; its length, the length of what the sum leaves over, and the vector itself are stored beside the codes.  A
query's inner products with all codewords make a lookup table and codes are scored by additions.  Of each block the best
RERANK codes are scored exactly on the original vectors, and after them every code whose score and left-over length do
not rule out that it is nearer than the ``top`` found.  So no near vector is lost, however well the books fit: where they
fit badly more is scored exactly.  Equal vectors are one entry of the index, so copies never crowd out other candidates.

By default every code is scored for every query.  With ``probes`` the first codebook's words are cells: a code is in the
cell of its first word, and a query scores the codes of the ``probes`` cells whose words it has the largest inner product
with.  That pays where vectors cluster; on evenly spread ones half of the cells hold but 0.93 of the nearest.

Defined cases: vectors that are null, empty, zero or hold a null or non-finite component take no part; so do vectors
whose length is not the most frequent one (the greater, if two are); a repeated vec_id counts once for each of its different vectors; a null vec_id takes
no part; fewer candidates than ``top`` give them all; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F, types as T

from .common import look_up, table, written

TOP = 20
EVERY = 20
BOOKS, WORDS, BEAM = 40, 256, 2
#: Bound of the training sample.
TRAIN_ROWS = 8192
RERANK = 250
#: Entries of a code block and bytes of its vectors, at most; entries that one task scans for a query block.
CODE_BLOCK, BLOCK_BYTES, SPAN = 16384, 4 << 20, 1 << 22
#: Queries of a query block: few until there are BLOCKS blocks, then more.
QUERY_BLOCK, BLOCKS, MOST_QUERIES = 384, 32, 4096


def valid(vectors: DataFrame) -> DataFrame:
    """vec_id, embedding of the rows that take part."""
    e = F.col("embedding")
    whole = ~F.exists(e, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(e, lambda x: x != 0)
    rows = vectors.select("vec_id", e.alias("embedding")).where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & whole)
    n = rows.groupBy(F.size("embedding").alias("n")).count().orderBy(F.desc("count"), F.desc("n")).limit(1).collect()
    return rows.where(F.size("embedding") == (n[0]["n"] if n else 0))


def directions(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Vectors of length 1 and the lengths, whatever the scale; none is zero."""
    most = np.abs(x).max(1, keepdims=True).astype(np.float64)
    unit = x / most
    long = np.sqrt((unit * unit).sum(1, keepdims=True))
    return (unit / long).astype(np.float32), (long * most)[:, 0]


def train_books(x: np.ndarray, books: int = BOOKS, words: int = WORDS, rounds: int = 5, seed: int = 1) -> np.ndarray:
    """books x words x dim codewords, each book fitted by k-means to what the books before it leave over."""
    rng = np.random.default_rng(seed)
    r = x.astype(np.float32).copy()
    words = max(1, min(words, len(r)))
    out = []
    for _ in range(books):
        c = r[rng.choice(len(r), words, replace=False)].copy()
        for _ in range(rounds):
            near = (r @ c.T - 0.5 * (c * c).sum(1)).argmax(1)
            n = np.bincount(near, minlength=words)
            for d in range(r.shape[1]):
                c[:, d] = np.where(n > 0, np.bincount(near, r[:, d], words) / np.maximum(n, 1), c[:, d])
            for w in np.flatnonzero(n == 0):
                c[w] = r[rng.integers(len(r))]
        r -= c[(r @ c.T - 0.5 * (c * c).sum(1)).argmax(1)]
        out.append(c)
    return np.stack(out)


def encode(x: np.ndarray, books: np.ndarray, beam: int = BEAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Codes (n x books), squared norms of the sums of codewords, lengths of what these leave over; the ``beam`` best
    partial sums are kept."""
    codes, norms, over = np.zeros((len(x), len(books)), np.uint8), np.zeros(len(x), np.float32), np.zeros(len(x), np.float32)
    for s in range(0, len(x), 2048):
        r = x[s : s + 2048].astype(np.float32)[:, None, :]  # residuals of the beam
        trail = np.zeros((len(r), 1, 0), np.uint8)
        for c in books:
            gain = (r * r).sum(2)[:, :, None] - 2 * (r @ c.T) + (c * c).sum(1)
            n, b, k = gain.shape
            keep = min(beam, b * k)
            best = np.argpartition(gain.reshape(n, -1), keep - 1, axis=1)[:, :keep]
            prev, word = best // k, best % k
            r = np.take_along_axis(r, prev[:, :, None], 1) - c[word]
            trail = np.concatenate((np.take_along_axis(trail, prev[:, :, None], 1), word[:, :, None].astype(np.uint8)), 2)
        i = (r * r).sum(2).argmin(1)
        codes[s : s + 2048] = trail[np.arange(len(r)), i]
        sums = x[s : s + 2048].astype(np.float32) - r[np.arange(len(r)), i]
        norms[s : s + 2048] = (sums * sums).sum(1)
        over[s : s + 2048] = np.sqrt((r * r).sum(2)[np.arange(len(r)), i])
    return codes, norms, over


def scores(queries: np.ndarray, books: np.ndarray, codes: np.ndarray, norms: np.ndarray, measure: str = "inner") -> np.ndarray:
    """queries x codes: additions from each query's lookup table; larger is nearer for either measure."""
    luts = np.einsum("qd,mkd->qmk", queries.astype(np.float32), books)
    out = np.empty((len(queries), len(codes)), np.float32)
    columns = [np.ascontiguousarray(codes[:, m]) for m in range(codes.shape[1])]
    for q, lut in enumerate(luts):
        row = lut[0][columns[0]]
        for m in range(1, len(columns)):
            row += lut[m][columns[m]]
        out[q] = row if measure == "inner" else 2 * row - norms
    return out


def slack(books: np.ndarray) -> float:
    """What rounding can do to a score of directions, at most."""
    longest = np.sqrt((books.astype(np.float64) ** 2).sum(2)).max(1)
    return float(2 * (books.shape[0] + books.shape[2]) * np.finfo(np.float32).eps * (1 + longest.sum()))


def closer(held, q: np.ndarray, ids: np.ndarray, vectors: np.ndarray, keep: int):
    """The ``keep`` best (ids, scores) of those held and the vectors, by exact scores: sums in order, in double precision."""
    x = vectors.astype(np.float64)
    s = x @ q
    if len(s) > keep:  # the product is for speed: what its rounding can't decide is kept
        edge = np.partition(s, -keep)[-keep] - 4 * len(q) * np.finfo(np.float64).eps * np.abs(x * q).sum(1).max()
        ids, x = ids[s >= edge], x[s >= edge]
    i, s = np.concatenate((held[0], ids)), np.concatenate((held[1], np.cumsum(x * q, axis=1)[:, -1]))
    order = np.lexsort((i, -s))[:keep]
    return i[order], s[order]


def nearest(held: list, queries: np.ndarray, books: np.ndarray, block: tuple, keep: int, rerank: int) -> int:
    """Brings each query's best (ids, scores) up to date with a block: ids, codes, norms, over, lengths, vectors.  Returns
    how many vectors were scored exactly."""
    ids, codes, norms, over, lengths, vectors = block
    unit, size = directions(queries)
    q64, more, exact = queries.astype(np.float64), over + slack(books), 0
    for at in range(0, len(queries), 64):
        for q, row in enumerate(scores(unit[at : at + 64], books, codes, norms), at):
            first = np.argpartition(-row * lengths, rerank - 1)[:rerank] if len(ids) > rerank else np.arange(len(ids))
            held[q] = closer(held[q], q64[q], ids[first], vectors[first], keep)
            rest = np.ones(len(ids), bool)
            rest[first] = False
            if len(held[q][1]) == keep:
                rest &= (row + more) * lengths >= held[q][1][-1] / size[q]
            rest = np.flatnonzero(rest)
            if len(rest):
                held[q] = closer(held[q], q64[q], ids[rest], vectors[rest], keep)
            exact += len(first) + len(rest)
    return exact


def classes(v: DataFrame, keep: int) -> DataFrame:
    """vec_id, embedding, cls (the least vec_id of the equal vectors), place; of each class the ``keep`` least ids.

    The rank cuts each task's rows to ``keep`` a class before the shuffle, so a large class stays small."""
    w = W.partitionBy("embedding").orderBy("vec_id").rowsBetween(W.unboundedPreceding, W.currentRow)
    return v.distinct().withColumn("place", F.row_number().over(w)).withColumn("cls", F.first("vec_id").over(w)).where(F.col("place") <= keep)


def search(vectors: DataFrame, is_query, top: int = TOP, rerank: int = RERANK, train_rows: int = TRAIN_ROWS, probes: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: of each row of ``vectors`` for which is_query holds, its ``top`` nearest others."""
    spark = vectors.sparkSession
    v = valid(vectors)
    members = written(classes(v, top + 1), "members")
    entries = members.where("place = 1").select(F.col("vec_id").alias("cls"), "embedding")
    n = entries.count()
    if not n:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    sample = entries.orderBy(F.xxhash64(F.lit(3), "cls")).limit(train_rows).collect()
    books = train_books(directions(np.array([r["embedding"] for r in sample]))[0])
    dim = books.shape[2]
    kind = entries.schema["embedding"].dataType
    real = np.float64 if isinstance(kind.elementType, T.DoubleType) else np.float32
    size = max(256, min(CODE_BLOCK, BLOCK_BYTES // (np.dtype(real).itemsize * dim)))
    names = ["ids", "codes", "norms", "over", "lengths", "vectors"]
    kinds = [np.int64, np.uint8, np.float32, np.float32, np.float64, real]

    def matrix(b, at):
        return b.column(at).flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)

    def code(batches):
        held: list = []

        def block():
            ids, x = (np.concatenate(c) for c in zip(*held))
            held.clear()
            unit, lengths = directions(x)
            codes, norms, over = encode(unit, books)
            cell = codes[:, 0].astype(np.int32) if probes else np.zeros(len(ids), np.int32)
            order = np.argsort(cell, kind="stable")
            cells, at = np.unique(cell[order], return_index=True)
            parts = np.split(order, at[1:])
            return pa.RecordBatch.from_arrays([pa.array(cells), *(pa.array([c[i].tobytes() for i in parts], pa.binary()) for c in (ids, codes, norms, over, lengths, x))], ["cell", *names])

        for b in batches:
            if b.num_rows:
                for i in range(0, b.num_rows, size):
                    held.append((b.column(0)[i : i + size].to_numpy(), matrix(b.slice(i, size), 1).astype(real)))
                    if sum(len(i) for i, _ in held) >= size:
                        yield block()
        if held:
            yield block()

    coded = entries.repartition(-(-n // size), "cls").mapInArrow(code, "cell int, " + ", ".join(f"{c} binary" for c in names))
    coded = coded.withColumn("_s", F.floor(F.spark_partition_id() / (SPAN // size)).cast("long"))
    # one entry a different query vector; the ids that ask with it are joined at the end
    asked = written(v.where(is_query).distinct().withColumnRenamed("vec_id", "query_id"), "asked")
    by_vector = members.where("place = 1").select("embedding", "cls")
    asked_classes = asked.groupBy("embedding").agg(F.count("*").alias("_n"))
    q = written(asked_classes.join(by_vector, "embedding"), "queries")
    nq = q.count()
    groups = max(1, min(BLOCKS, -(-nq // QUERY_BLOCK)), -(-nq // MOST_QUERIES))
    qs = q.select(F.col("cls").alias("q"), "embedding", F.pmod(F.xxhash64("cls"), F.lit(groups)).alias("_q"))

    def near_cells(batches):
        for b in batches:
            x = directions(matrix(b, 1))[0]
            some = min(probes or 1, books.shape[1])
            cells = np.argsort(-(x @ books[0].T), axis=1)[:, :some] if probes else np.zeros((len(x), 1), np.int64)
            i = np.repeat(np.arange(len(x)), some)
            rows = pa.RecordBatch.from_arrays(b.columns, b.schema.names).take(pa.array(i))
            yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(cells.ravel().astype(np.int32))], ["q", "embedding", "_q", "cell"])

    qs = qs.mapInArrow(near_cells, f"q long, embedding {kind.simpleString()}, _q long, cell int")

    def bundle(t: pa.Table) -> pa.Table:  # a query block each
        return pa.table({"_q": t["_q"][:1], "cell": t["cell"][:1], "qids": pa.array([t["q"].to_numpy().tobytes()], pa.binary()), "qvecs": pa.array([t["embedding"].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(real).tobytes()], pa.binary())})

    qblocks = qs.groupBy("_q", "cell").applyInArrow(bundle, "_q long, cell int, qids binary, qvecs binary")
    meet = coded.withColumn("_q", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).withColumn("_q", F.col("_q").cast("long")).join(qblocks, ["_q", "cell"])
    meet = meet.repartition("_q", "cell", "_s").sortWithinPartitions("_q", "cell", "_s")

    def scan(batches):
        at, held, qids = None, [], None

        def out():
            return pa.RecordBatch.from_arrays([pa.array(np.repeat(qids, [len(i) for i, _ in held])), *(pa.array(np.concatenate(c)) for c in zip(*held))], ["q", "cls", "score"])

        for b in batches:  # sorted: the blocks of a key follow each other, and only its best so far are kept
            for q, cell, span, asks, vecs, *block in zip(*b.columns):
                key = (q.as_py(), cell.as_py(), span.as_py())
                if key != at:
                    if at is not None:
                        yield out()
                    at, qids = key, np.frombuffer(asks.as_py(), np.int64)
                    x = np.frombuffer(vecs.as_py(), real).reshape(len(qids), -1)
                    held = [(np.zeros(0, np.int64), np.zeros(0))] * len(qids)
                block = [np.frombuffer(c.as_buffer(), k) for c, k in zip(block, kinds)]
                block[1], block[5] = (c.reshape(len(block[0]), -1) for c in (block[1], block[5]))
                nearest(held, x, books, block, top + 1, rerank)
        if at is not None:
            yield out()

    exact = meet.select("_q", "cell", "_s", "qids", "qvecs", *names).mapInArrow(scan, "q long, cls long, score double")
    w = W.partitionBy("q").orderBy(F.desc("score"), "cls")
    exact = exact.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= top + 1).drop("_r")
    w = W.partitionBy("q").orderBy(F.desc("score"), "vec_id")
    near = exact.join(members.select("cls", "vec_id"), "cls").withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= top + 1)
    lists = near.groupBy("q").agg(F.array_sort(F.collect_list(F.struct("_r", "vec_id", "score"))).alias("_near"))  # top + 1 each
    keyed = q.select(F.col("cls").alias("q"), "embedding", "_n").join(lists, "q").select("embedding", "_near", "_n")
    rows = look_up(asked, keyed, "embedding", "_n", asked.count())
    others = F.slice(F.filter("_near", lambda x: x["vec_id"] != F.col("query_id")), 1, top)
    return rows.select("query_id", F.posexplode(others).alias("_p", "x")).select("query_id", (F.col("_p") + 1).cast("int").alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score"))


def op7_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % EVERY == 0)
