"""Quality classifier: supervised subword embeddings.

Words, pairs of adjoining words and character n-grams (ends of words marked) are hashed to learned vectors; a document
is the mean of its vectors, a softmax over the two labels judges it, and numpy stochastic gradient descent trains both.
As the output is linear in the mean, a trained model folds into one number a feature, so scoring is a mean of numbers.
A pair of equal words has one bucket of its own whatever the word: repetition is seen in words that training has not.

Defined cases: null or empty texts have no features and score by the bias alone; texts are scored whole, words of any
length included; null labels and labels without a document are not learned; with several labels a document all count;
without any training row every score is 0.5; a null doc_id is scored and never learned; ties at 0.5 are label 1; repeated
rows give equal rows; an empty table gives no rows; only doc_id, text and the training rows' labels are read, and
:func:`accepted` carries extra columns whatever their names.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import fold, table

#: Bound of the training sample: labelled rows a class, those with the least hash of doc_id.
MAX_ROWS = 1500
BITS = 17
BUCKETS = 1 << BITS
DIM = 16
GRAMS = (2, 3, 4)
EPOCHS = 6
RATE = 0.4
#: A text goes through in pieces of about so many bytes, cut at blanks, and their characters in blocks of BLOCK.
PIECE, BLOCK = 1 << 20, 1 << 18
#: Multipliers of the hashes: odd 64-bit numbers.
SPREAD, SHIFT = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_blank = re.compile(rb"[ \t-\r]")


def _bucket(h: np.ndarray, kind: int) -> np.ndarray:
    h = (h + np.uint64(kind)) * SPREAD
    return (((h ^ (h >> np.uint64(29))) * SHIFT) >> np.uint64(64 - BITS)).astype(np.int32)


#: Bucket of the pair that says: the same word again.
AGAIN = int(_bucket(np.zeros(1, np.uint64), 9)[0])


def pieces(data: bytes) -> Iterator[bytes]:
    at = 0
    while at < len(data):
        cut = _blank.search(data, at + PIECE)
        end = cut.start() if cut else len(data)
        yield data[at:end]
        at = end


def features(text: str | None) -> Iterator[np.ndarray]:
    """Buckets of a text's words, pairs and character n-grams, in blocks."""
    last = None
    for piece in pieces((text or "").encode("utf-8", "replace")):
        words = piece.split()
        if not words:
            continue
        crc = np.fromiter(map(zlib.crc32, words), np.uint64, len(words))
        yield _bucket(crc, 1)
        before = crc[:-1] if last is None else np.concatenate((last, crc[:-1]))
        after = crc[len(crc) - len(before) :]
        last = crc[-1:]
        yield np.where(before == after, AGAIN, _bucket(before * SHIFT + after, 8))
        c = np.frombuffer((" " + b" ".join(words).decode("utf-8", "replace") + " ").encode("utf-32-le"), "<u4")
        for s in range(0, len(c), BLOCK):
            h = part = c[s : s + BLOCK + GRAMS[-1] - 1].astype(np.uint64)
            inner = part != 32
            clear = None  # no blank inside
            for n in range(2, GRAMS[-1] + 1):
                if len(part) < n:
                    break
                h = h[:-1] * SHIFT + part[n - 1 :]
                if n > 2:
                    clear = inner[1:-1] if n == 3 else clear[:-1] & inner[n - 2 : -1]
                if n in GRAMS:
                    mine = h[:BLOCK]
                    yield _bucket(mine if clear is None else mine[clear[:BLOCK]], n)


def train(rows: list[tuple[str, int]], seed: int = 3) -> tuple[np.ndarray, float]:
    """One number a feature, and the bias: the log-odds of label 1 are bias + mean of the numbers."""
    if not rows:
        return np.zeros(BUCKETS, np.float32), 0.0
    rng = np.random.default_rng(seed)
    docs = []
    for text, y in rows:
        n = np.zeros(BUCKETS, np.int64)
        for f in features(text):
            n += np.bincount(f, minlength=BUCKETS)
        u = np.flatnonzero(n)
        if len(u):
            docs.append((u.astype(np.int32), (n[u] / n.sum()).astype(np.float32), y))
    vec = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM)).astype(np.float32)
    out = np.zeros((2, DIM), np.float32)
    bias = np.zeros(2, np.float32)
    n1 = sum(y for _, _, y in docs)
    weight = [len(docs) / (2 * max(1, len(docs) - n1)), len(docs) / (2 * max(1, n1))]
    steps, step = EPOCHS * max(1, len(docs)), 0
    for _ in range(EPOCHS):
        for k in rng.permutation(len(docs)):
            u, share, y = docs[k]
            rate = RATE * (1 - step / steps) * weight[y]
            step += 1
            h = share @ vec[u]
            z = out @ h + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            g = -p
            g[y] += 1
            back = g @ out
            out += rate * np.outer(g, h)
            bias += 0.05 * rate * g
            vec[u] += rate * share[:, None] * back * min(len(u), 200)  # shares are small: scaled to a step a feature
    return (vec @ (out[1] - out[0])).astype(np.float32), float(bias[1] - bias[0])


class Scorer:
    def __init__(self, numbers: np.ndarray, bias: float):
        self.numbers, self.bias = numbers.astype(np.float64), bias

    def log_odds(self, text: str | None) -> float:
        total, n = 0.0, 0
        for f in features(text):
            total += float(self.numbers[f].sum())
            n += len(f)
        return self.bias + total / max(n, 1)

    def score(self, text: str | None) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.log_odds(text), -40, 40))))


def sample(labels: DataFrame, docs: DataFrame, max_rows: int = MAX_ROWS) -> list[tuple[str, int]]:
    """(text, label) of up to max_rows labelled rows a class."""
    h = F.xxhash64(F.lit(5), "doc_id")
    few = None
    for y in (0, 1):
        part = labels.where((F.col("quality") == y) & F.col("doc_id").isNotNull()).select("doc_id", "quality").orderBy(h, "doc_id").limit(max_rows)
        few = part if few is None else few.unionByName(part)
    rows = docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(few), "doc_id").orderBy(h, "doc_id", "quality").limit(4 * max_rows)
    return [(r["text"], int(r["quality"])) for r in rows.collect()]


def scored(docs: DataFrame, numbers: np.ndarray, bias: float) -> DataFrame:
    """doc_id, score."""

    def run(batches):
        s = Scorer(numbers, bias)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([s.score(x.as_py()) for x in b.column(1)], pa.float64())], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, score double")


def accepted(docs: DataFrame, numbers: np.ndarray, bias: float, least: float = 0.5) -> DataFrame:
    """The rows of docs with a score of ``least`` or more, all columns as they were."""
    @F.arrow_udf("boolean")
    def good(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        s = Scorer(numbers, bias)
        for t in texts:
            yield pa.array([s.score(x.as_py()) >= least for x in t], pa.bool_())

    return docs.where(good("text"))  # only texts go to the workers, and only verdicts come back


def fit(labels: DataFrame, docs: DataFrame) -> tuple[np.ndarray, float]:
    return train(sample(labels.where(fold(F.col("doc_id"), 3) != 1), docs))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = scored(docs, *fit(table(spark, sf_dir, "labels"), docs))
    return out.select("doc_id", (fold(F.col("doc_id"), 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
