"""Language ID by compression: a text belongs to the language whose raw-content dictionary makes it smallest.
Letters are lower-cased first, in dictionaries and texts.  A text is compressed whole, in blocks of BLOCK bytes that each
start from the dictionary: what a dictionary saves then grows with the text, and so the margin doesn't shrink with it.

Defined cases: a null text, or one without a letter, is ``und`` with score 0; ties in size go to the language with more
training text; short texts are learned like others; an empty training set predicts ``und`` throughout; very long texts
are compressed whole; repeated rows give equal rows, and a text that repeats is learned once a language; a null doc_id
is predicted, and learned from like any other; an empty table gives no rows; only doc_id, text and (for training rows)
lang are read, and :func:`accepted` carries extra columns whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from .common import fold, table

#: Bound of the training sample: bytes of dictionary a language, and of them from one text.
DICT_BYTES = 400_000
TEXT_BYTES = 3_000
#: More languages than this are refused.
MAX_LANGS = 200
LEVEL = 7
BLOCK = 1 << 16
#: A text is rejected when the best size is within this share of the second best.
MIN_MARGIN = 0.002
_letter = regex.compile(r"\p{L}")


def train(rows: DataFrame) -> list[tuple[str, bytes]]:
    """(lang, dictionary), most frequent language first; ``rows`` has text, lang of the training rows.

    The sample: of each language different texts in the order of their hash until DICT_BYTES are reached, of a long text
    its first TEXT_BYTES."""
    rows = rows.where("lang is not null and lang <> 'und' and text is not null")
    part = F.substring(F.encode(F.lower(F.substring("text", 1, TEXT_BYTES)), "UTF-8"), 1, TEXT_BYTES)
    weighed = rows.select("lang", "text", F.least(F.octet_length("text"), F.lit(TEXT_BYTES)).alias("n"))
    sizes = weighed.groupBy("lang").agg(F.count("*").alias("rows"), F.sum("n").alias("n")).orderBy("lang").limit(MAX_LANGS + 1).collect()
    if len(sizes) > MAX_LANGS:
        raise ValueError(f"more than {MAX_LANGS} languages")
    if not sizes:
        return []
    # a cut of the hash range leaves a few times what is wanted, which is then ordered; a text that repeats counts once
    h = F.pmod(F.xxhash64(F.lit(11), "text"), F.lit(1 << 30))
    cut = F.create_map(*[F.lit(x) for r in sizes for x in (r["lang"], min(1.0, 4.0 * DICT_BYTES / max(r["n"], 1)) * (1 << 30))])
    some = rows.select("lang", h.alias("h"), "text").where(F.col("h") <= F.element_at(cut, F.col("lang"))).select("lang", "h", part.alias("part"))
    some = some.groupBy("lang", "h").agg(F.min("part").alias("part"))
    before = F.sum(F.octet_length("part")).over(W.partitionBy("lang").orderBy("h").rowsBetween(W.unboundedPreceding, -1))
    out: dict[str, list] = {}
    for r in some.withColumn("at", F.coalesce(before, F.lit(0))).where(F.col("at") < DICT_BYTES).collect():
        out.setdefault(r["lang"], []).append((r["h"], bytes(r["part"])))
    weight = {r["lang"]: r["rows"] for r in sizes}
    names = sorted(out, key=lambda x: (-weight[x], x))
    return [(x, b"\n".join(t for _, t in sorted(out[x]))[-DICT_BYTES:]) for x in names]


class Sizer:
    def __init__(self, model: list[tuple[str, bytes]], level: int = LEVEL):
        import zstandard as z

        self.langs = [n for n, _ in model]
        self.by = []
        for _, content in model:
            d = z.ZstdCompressionDict(content, dict_type=z.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=level)
            self.by.append(z.ZstdCompressor(level=level, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False))

    def judge(self, text: str | None) -> tuple[str, float, float]:
        """lang, score, margin."""
        if not text or not self.by or not _letter.search(text):
            return "und", 0.0, 0.0
        raw = text.lower().encode("utf-8", "replace")
        blocks = [raw[i : i + BLOCK] for i in range(0, len(raw), BLOCK)]
        sizes = [sum(len(c.compress(b)) for b in blocks) for c in self.by]
        best = min(range(len(sizes)), key=sizes.__getitem__)
        second = min((s for i, s in enumerate(sizes) if i != best), default=2 * sizes[best])
        spread = sum(math.exp(-min(60.0 * (s - sizes[best]) / sizes[best], 700.0)) for s in sizes)
        return self.langs[best], 1.0 / spread, (second - sizes[best]) / second


def predicted(docs: DataFrame, model: list[tuple[str, bytes]], min_margin: float = MIN_MARGIN) -> DataFrame:
    """doc_id, lang_pred, score, margin, accepted (the margin isn't narrow)."""

    def run(batches):
        s = Sizer(model)
        for b in batches:
            got = [s.judge(x.as_py()) for x in b.column(1)]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64()), pa.array([g[2] for g in got], pa.float64()), pa.array([g[0] != "und" and g[2] >= min_margin for g in got], pa.bool_())],
                ["doc_id", "lang_pred", "score", "margin", "accepted"],
            )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double, margin double, accepted boolean")


def accepted(docs: DataFrame, model: list[tuple[str, bytes]], min_margin: float = MIN_MARGIN) -> DataFrame:
    """The rows of docs that are not rejected, all columns as they were."""
    @F.arrow_udf("boolean")
    def sure(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        s = Sizer(model)
        for t in texts:
            got = (s.judge(x.as_py()) for x in t)
            yield pa.array([g[0] != "und" and g[2] >= min_margin for g in got], pa.bool_())

    return docs.where(sure("text"))  # only texts go to the workers, and only verdicts come back


def training_rows(docs: DataFrame) -> DataFrame:
    return docs.where(fold(F.col("doc_id"), 4) != 2).select("text", "lang")


def op5_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = predicted(docs, train(training_rows(docs)))
    return out.select("doc_id", (fold(F.col("doc_id"), 4) == 2).alias("held_out"), "lang_pred", "score", "margin", "accepted")
