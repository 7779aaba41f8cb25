"""Mixing sources to target weights by capped water-filling.

Defined cases: a null or empty text has size 0 and is repeated like its source's others, which takes no words; the null
source is a source of its own, last in order; repeated rows (same doc_id and text) are rows like any other, of which any
number may be taken; very long texts count whole, and one may be passed over for a smaller one that meets the target
better; an empty table gives an empty mix; extra columns are carried by :func:`mix` whatever their names, and never read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F

from .common import BLANK, places, table, written

#: Hash range of the sampling order is cut into so many buckets a source; sums are gathered per bucket.
BUCKETS = 4096
#: The list of sources is planned on the driver, a row each; more of them than this is refused.
MAX_SOURCES = 200_000
#: What of a source is taken once more than ``whole`` times: hashes below ``upto``, of those with hash ``upto`` the rows
#: up to (at_file, at_row), and the row (c_file, c_row).
CUT = "s string, source_size long, target double, whole int, part double, upto long, at_file long, at_row long, gap double"


def word_count(text: Column) -> Column:
    """Number of runs of non-blank characters; 0 for null."""
    return F.coalesce(F.length(F.regexp_replace(F.regexp_replace(text, f"[^{BLANK}]+", "x"), f"[{BLANK}]+", "")), F.lit(0)).cast("long")


def water_fill(sizes: list[float], weights: list[float], budget: float, max_epochs: float = 2.0) -> list[float]:
    """Targets in proportion to the weights, none above max_epochs times its size; what a cap cuts off is reshared
    by weight among the sources still below theirs."""
    out, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    left = float(budget)
    while open_ and left > 0:
        w = sum(weights[i] for i in open_)
        if w <= 0:
            break
        over = [i for i in open_ if left * weights[i] / w >= max_epochs * sizes[i]]
        if not over:
            for i in open_:
                out[i] = left * weights[i] / w
            break
        for i in sorted(over):
            out[i] = max_epochs * sizes[i]
            open_.discard(i)
        left = budget - sum(out[i] for i in range(len(sizes)) if i not in open_)
    return out


def plan(sized: DataFrame, weights: list[float], share: float, max_epochs: float) -> list[tuple]:
    """(source, its size, target, whole repetitions, words beyond them), in the order of the sources."""
    per = sized.groupBy("source").agg(F.sum("_size").alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(per) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    per = sorted(((r["source"], int(r["n"] or 0)) for r in per), key=lambda x: (x[0] is None, (x[0] or "").encode("utf-32-be")))
    sizes = [n for _, n in per]
    targets = water_fill(sizes, [weights[i % len(weights)] for i in range(len(per))], share * sum(sizes), max_epochs)
    wholes = [min(int(t // n), int(max_epochs)) if n else 0 for n, t in zip(sizes, targets)]
    return [(s, n, float(t), k, float(t - k * n)) for (s, n), t, k in zip(per, targets, wholes)]


def _keyed(placed: DataFrame, seed: int) -> DataFrame:
    """``placed`` with _crc and the seeded order of its rows: _h (equal rows are equal in it), then _file and _row."""
    crc = F.coalesce(F.crc32(F.col("row.text").cast("binary")), F.lit(-1))
    return placed.withColumn("_crc", crc).withColumn("_h", F.shiftrightunsigned(F.xxhash64(F.lit(seed), "row.doc_id", "_crc"), 2))


def _of_source(rows: DataFrame, values: list[tuple], schema: str) -> DataFrame:
    """``rows`` with the values of their source, a row each of at most MAX_SOURCES; schema starts with the source, s."""
    few = rows.sparkSession.createDataFrame(values, schema)
    return rows.join(F.broadcast(few), F.col("source").eqNullSafe(F.col("s"))).drop("s")


def cuts(sized: DataFrame, weights: list[float], share: float, max_epochs: float) -> list[tuple]:
    """The row of CUT of every source, and where its closing document is.

    The part is a prefix of the seeded order: sums per hash bucket find the bucket where the wanted words are reached, a
    running sum over that bucket's hashes finds the hash, and counts by file find the row among rows equal in it.  One
    more document, whose size fits the rest best, closes the gap."""
    planned = plan(sized, weights, share, max_epochs)
    wanted = [(s, part) for s, n, _, _, part in planned if 0 < part < n]
    by_source = W.partitionBy("source")
    sums = sized.groupBy("source", "_bucket").agg(F.sum("_size").alias("_sum"))  # BUCKETS rows a source at most
    before = F.coalesce(F.sum("_sum").over(by_source.orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    edges = _of_source(sums.withColumn("_before", before), wanted, "s string, part double").where("_before <= part and part < _before + _sum")
    edges = [(r["source"], r["part"], r["_bucket"], r["_before"]) for r in edges.collect()]
    inside = _of_source(sized, edges, "s string, part double, _edge int, _before long").where("_bucket = _edge")
    hashes = inside.groupBy("source", "_h").agg(F.sum("_size").alias("_sum"), F.max("_size").alias("_z"), F.count("*").alias("_n"), F.first("part").alias("part"), F.first("_before").alias("_before"))
    run = F.col("_before") + F.sum("_sum").over(by_source.orderBy("_h").rowsBetween(W.unboundedPreceding, W.currentRow))
    first = hashes.withColumn("_run", run).where("_run > part").groupBy("source").agg(F.min(F.struct("_h", (F.col("_run") - F.col("_sum")).alias("got"), "_z", "_n", "part")).alias("x"))
    ends, some = {}, []
    for s, (h, got, z, n, part) in first.collect():
        k = min(int((part - got) // z), n - 1)  # of n rows equal in the order, k are taken
        ends[s] = (h, None, None, part - got - k * z)
        if k:
            some.append((s, h, k))
    if some:
        equal = _of_source(sized, some, "s string, _upto long, _k int").where("_h = _upto")
        files = equal.groupBy("source", "_k", "_file").agg(F.count("*").alias("_n"))
        files = files.withColumn("_before", F.coalesce(F.sum("_n").over(by_source.orderBy("_file").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
        at = [(r["source"], r["_file"], r["_k"] - r["_before"]) for r in files.where("_before < _k and _k <= _before + _n").collect()]
        one = _of_source(equal.drop("_k"), at, "s string, _at long, _k long").where("_file = _at")  # rows of one file a source
        for r in one.withColumn("_i", F.row_number().over(by_source.orderBy("_row"))).where("_i = _k").collect():
            h, _, _, gap = ends[r["source"]]
            ends[r["source"]] = (h, r["_file"], r["_row"], gap)
    # part >= n: the part is the whole source; no part: no hash is below 0
    out = [(*p, *ends.get(p[0], ((1 << 62) if p[4] > 0 else 0, None, None, 0.0))) for p in planned]
    left = _of_source(sized.where("_size > 0"), out, CUT).where(~_within() & (F.abs(F.col("gap") - F.col("_size")) < F.col("gap")))
    closing = left.groupBy("source").agg(F.min(F.struct(F.abs(F.col("gap") - F.col("_size")).alias("d"), "_h", "_file", "_row")).alias("c"))
    closing = {r["source"]: (r["c"]["_file"], r["c"]["_row"]) for r in closing.collect()}
    return [(*x, *closing.get(x[0], (None, None))) for x in out]


def _within() -> Column:
    row = (F.col("_file") < F.col("at_file")) | ((F.col("_file") == F.col("at_file")) & (F.col("_row") <= F.col("at_row")))
    return (F.col("_h") < F.col("upto")) | ((F.col("_h") == F.col("upto")) & F.coalesce(row, F.lit(False)))


def _repeated(rows: DataFrame, found: list[tuple]) -> DataFrame:
    closing = F.coalesce((F.col("_file") == F.col("c_file")) & (F.col("_row") == F.col("c_row")), F.lit(False))
    return _of_source(rows, found, f"{CUT}, c_file long, c_row long").withColumn("reps", F.col("whole") + (_within() | closing).cast("int"))


def _sized(placed: DataFrame, seed: int) -> DataFrame:
    keyed = _keyed(placed, seed).select(F.col("row.doc_id").alias("doc_id"), F.col("row.source").alias("source"), word_count(F.col("row.text")).alias("_size"), "_h", "_file", "_row")
    return written(keyed.withColumn("_bucket", F.shiftright("_h", 50).cast("int")), "mix")


def taken(docs: DataFrame, weights: list[float] = (3.0, 1.0, 2.0), share: float = 1.5, max_epochs: float = 2.0, seed: int = 7) -> DataFrame:
    """doc_id, source, size, source_size, target, reps, taken: how often the mix takes each row, and words of it."""
    sized = _sized(places(docs), seed)
    rows = _repeated(sized, cuts(sized, list(weights), share, max_epochs))
    return rows.select("doc_id", "source", F.col("_size").alias("size"), "source_size", "target", "reps", (F.col("reps") * F.col("_size")).cast("long").alias("taken"))


def mix(docs: DataFrame, weights: list[float] = (3.0, 1.0, 2.0), share: float = 1.5, max_epochs: float = 2.0, seed: int = 7) -> DataFrame:
    """The mixed documents themselves: each row as often as the mix takes it.  What a row needs for that is in the row
    and in its source's few values, so texts are read where they are and not shuffled."""
    placed = places(docs)
    found = cuts(_sized(placed, seed), list(weights), share, max_epochs)
    rows = _repeated(_keyed(placed, seed).withColumn("source", F.col("row.source")), found).where("reps > 0")
    return rows.select("row", F.explode(F.sequence(F.lit(1), F.col("reps"))).alias("n")).select("row.*")


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return taken(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "reps")
