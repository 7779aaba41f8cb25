"""SimHash near-duplicates by a byte-position inverted index with count filtering.

A fingerprint is 8 positional bytes.  Two fingerprints at ``MAX_BITS`` = 2 or fewer differing bits differ in at most
two bytes, so they share at least ``LEAST`` = 6 positional bytes, the guaranteed minimum.  The index has a posting for
each value of five positional bytes, of ``len(KEEP)`` choices of five: any six positions hold one of them, so a pair
with six matches meets in some posting, whereas one byte alone would pair each fingerprint with 1/256 of all others.
The shared positional bytes of the pairs that meet are tallied, pairs below the minimum are dropped, and the rest are
verified by their differing bits.  A posting leaves three bytes open and so holds 2^24 fingerprints at most whatever
the corpus; one of over ``SHORT`` is probed by the 300 differences of two bits, never by all its pairs.  Each batch of
postings yields a spanning set of its verified links.  Copies are one fingerprint.

Defined cases: a null text or one without words has fingerprint zero and is linked like any other; fewer words than a
shingle make one shingle; very long texts count whole; a null doc_id keeps its row and takes part through its
fingerprint, but names no component (null only if all of its group are null); repeated rows stay; an empty table gives
an empty result; only doc_id and text are read, and :func:`kept` carries extra columns whatever their names.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import forget, look_up, places, settled, stored, table, written

MAX_BITS = 2
WORDS = 3
LEAST = 8 - MAX_BITS
SHORT = 64


def _choices() -> list[tuple[int, ...]]:
    """Choices of five positions such that any six positions hold one; least first, as few as a greedy cover finds."""
    open_ = set(combinations(range(8), MAX_BITS))  # the differing positions must lie in the three that are left out
    out = []
    while open_:
        left_out = max(combinations(range(8), 3), key=lambda t: len(open_ & set(combinations(t, MAX_BITS))))
        open_ -= set(combinations(left_out, MAX_BITS))
        out.append(tuple(i for i in range(8) if i not in left_out))
    return out


KEEP = _choices()


def fingerprint_of(text: str | None, words: int = WORDS) -> int:
    """64 bits; a bit is 1 if over half of the shingles' hashes have it."""
    import xxhash

    w = (text or "").encode("utf-8", "replace").lower().split()
    if not w:
        return 0
    shingles = map(b" ".join, zip(*(w[i:] for i in range(words)))) if len(w) >= words else [b" ".join(w)]
    hash_ = xxhash.xxh64_intdigest
    h = np.array([hash_(s, 42) for s in shingles], np.uint64)
    ones = np.zeros(64, np.int64)
    for i in range(0, len(h), 4096):
        ones += np.unpackbits(h[i : i + 4096].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > len(h)).tobytes(), "big")


def fingerprints(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, _file, _row, fp (the 64 bits as a signed long)."""

    def run(batches):
        for b in batches:
            fp = np.array([fingerprint_of(x.as_py(), words) for x in b.column(3)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(fp)], ["doc_id", "_file", "_row", "fp"])

    rows = places(docs).select(F.col("row.doc_id").cast("long").alias("doc_id"), "_file", "_row", F.col("row.text").alias("text"))
    return rows.mapInArrow(run, "doc_id long, _file long, _row long, fp long")


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least index of each one's component, by hooking and pointer jumping."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        while (new[new] != new).any():
            new = new[new]
        if (new == root).all():
            return root
        root = new


def _near(x: np.ndarray) -> np.ndarray:
    """Which differences (fp ^ fp, unsigned) pass: the tally of shared positional bytes first, then the differing bits."""
    tally = np.zeros(len(x), np.int8)
    for i in range(8):
        tally += (x >> np.uint64(8 * i)) & np.uint64(255) == 0
    ok = tally >= LEAST
    ok[ok] = np.bitwise_count(x[ok]) <= MAX_BITS
    return ok


def _short(key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links within postings, by comparing each entry with the next ones of its posting."""
    a, b = [], []
    for step in range(1, len(key)):
        at = np.flatnonzero(key[step:] == key[:-step])
        if not len(at):
            break
        at = at[_near(fp[at] ^ fp[at + step])]
        a.append(fp[at])
        b.append(fp[at + step])
    return (np.concatenate(a), np.concatenate(b)) if a else (fp[:0], fp[:0])


def _long(keep: tuple[int, ...], fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links within one posting, by looking up what differs from each entry in one or two of the open bits."""
    fp = np.sort(fp)
    bits = [np.uint64(1 << (56 - 8 * i + k)) for i in range(8) if i not in keep for k in range(8)]
    a, b = [], []
    for d in bits + [x | y for x, y in combinations(bits, 2)]:
        want = fp ^ d
        at = np.searchsorted(fp, want).clip(0, len(fp) - 1)
        hit = (fp[at] == want) & (fp < want)
        hit[hit] = _near(fp[hit] ^ want[hit])
        a.append(fp[hit])
        b.append(want[hit])
    return np.concatenate(a), np.concatenate(b)


def _links(batches):
    """Spanning links of the postings; batches come sorted by posting, and a posting may go over their edges."""

    def of(key, fp):
        cut = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1], [True])))
        size = np.diff(cut)
        pairs = [_long(KEEP[int(key[s]) >> 40], fp[s : s + n]) for s, n in zip(cut[:-1][size > SHORT], size[size > SHORT])]
        few = np.repeat((size > 1) & (size <= SHORT), size)
        pairs.append(_short(key[few], fp[few]))
        a, b = (np.concatenate(x).view(np.int64) for x in zip(*pairs))
        if len(a):
            ids, at = np.unique(np.concatenate((a, b)), return_inverse=True)
            root = _roots(len(ids), at[: len(a)], at[len(a) :])
            moved = root != np.arange(len(ids))
            yield pa.RecordBatch.from_arrays([pa.array(ids[moved]), pa.array(ids[root[moved]])], ["a", "b"])

    held = None
    for b in batches:
        got = [b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False).view(np.uint64)]
        if held is not None:
            got = [np.concatenate(x) for x in zip(held, got)]
        if not len(got[0]):
            continue
        cut = int(np.searchsorted(got[0], got[0][-1]))  # the last posting may go on
        held = [x[cut:] for x in got]
        if cut:
            yield from of(*(x[:cut] for x in got))
    if held is not None:
        yield from of(*held)


def links(prints: DataFrame) -> DataFrame:
    """a, b (b < a): links between fingerprints; ``prints`` has each fp once."""
    fp = F.col("fp")

    def posting(k, keep):
        out = F.lit(k).cast("long")
        for i in keep:
            out = F.shiftleft(out, 8).bitwiseOR(F.shiftrightunsigned(fp, 56 - 8 * i).bitwiseAND(F.lit(255)))
        return out

    # few bytes but a posting for each choice, so they are dealt over all partitions first
    dealt = prints.select("fp").repartition(int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions")), "fp")
    rows = dealt.select(F.explode(F.array(*[posting(k, keep) for k, keep in enumerate(KEEP)])).alias("key"), "fp")
    return rows.repartition(F.col("key")).sortWithinPartitions("key").mapInArrow(_links, "a long, b long").distinct()


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """node, root (the least node of its component) for every node with an edge.

    Alternates two contractions until nothing moves: each node hands its larger neighbours, then its smaller ones, to
    the least it knows.  Every round is written to the shared folder; the state never leaves the executors.
    """
    now = written(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "edges")
    mark = _mark(now)
    while mark[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = written(large, "edges")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        new = written(small.where("u <> v").distinct(), "edges")
        forget(now)
        forget(large)
        now, last, mark = new, mark, _mark(new)
        if mark == last:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _mark(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*"), F.expr("bit_xor(xxhash64(u, v))"), F.sum(F.expr("pmod(xxhash64(v, u), 1000003)"))).first()
    return tuple(r)


def near_duplicates(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, fp, component_id for every row of docs."""
    return grouped(docs, words).select("doc_id", "fp", "component_id")


def grouped(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, fp, component_id, and where the row and the first row of its component stand, for every row of docs.

    Fingerprints are linked, not ids, so those which only null ids have are bridges like any other."""
    prints = written(fingerprints(docs, words), "prints")
    lead = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "_file", "_row")  # null ids last
    reps = written(prints.groupBy("fp").agg(F.min(lead).alias("lead"), F.count("*").alias("_n")), "reps")
    total = int(reps.agg(F.sum("_n")).first()[0] or 0)
    roots = components(links(reps))
    linked = written(reps.join(roots, reps["fp"] == roots["node"]).select("fp", "lead", "root"), "linked")
    first = linked.groupBy("root").agg(F.min("lead").alias("first"), F.count("*").alias("_m"))
    named = look_up(linked, first, "root", "_m", linked.count()).select("fp", "first")
    classes = reps.join(named, "fp", "left").select("fp", F.coalesce("first", "lead").alias("first"), "_n")
    classes = classes.select("fp", F.col("first.doc_id").alias("component_id"), F.col("first._file").alias("first_file"), F.col("first._row").alias("first_row"), "_n")
    return look_up(prints, classes, "fp", "_n", total)


def kept(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """One row of each component: that with the smallest doc_id (a null one only where all are null), the first so.

    Only ids and fingerprints are shuffled; which rows go is told to the files they are in."""
    docs = stored(docs)
    found = grouped(docs, words)
    gone = written(found.where("not (_file = first_file and _row = first_row)").select("_file", "_row"), "gone")
    return settled(places(docs), gone, "left_anti", 16).select("row.*")


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
