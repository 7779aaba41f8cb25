"""From raw documents to token digests in five stages, each reading what the one before it wrote.

Quality, language and near-duplicate stages filter; mixing repeats or leaves out documents by source; the last stage
encodes and decodes.  All but the last return the columns they were given.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pagesections.llm import bpe, langid, mixing, quality, simhash
from pagesections.llm.common import forget, table, written

#: SQL cannot train the classifiers or run the tokenizer; the stages are tested one by one against plain Python.
ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps what scores 0.5 or more; learns from the labelled documents among its input.

    Null and empty texts score by the model's bias alone; a tie at 0.5 stays; rows with a null doc_id are judged and not
    learned from; repeated rows have one verdict; without labels everything scores 0.5 and stays; an empty table gives
    none; all columns are carried, and only doc_id and text are read."""
    return quality.accepted(docs, *quality.fit(table(spark, sf_dir, "labels"), docs))


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps what has a language by a margin that isn't narrow.

    Null texts and those without a letter go; very long texts are compressed whole, in blocks; of equal sizes none is
    sure, so such texts go; repeated rows have one verdict; an empty table gives none; all columns are carried, and only
    doc_id, text and lang are read."""
    return langid.accepted(docs, langid.train(langid.training_rows(docs)))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each component of linked fingerprints: that with the smallest doc_id.

    Rows alike in id keep the first as it stands in the files; a null doc_id stays only where its component has no other;
    null and empty texts are one component; an empty table gives none; all columns are carried, and only doc_id and text
    are read."""
    return simhash.kept(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it.

    The null source is a source like any other; null and empty texts have size 0; of rows alike in id and text any number
    is taken; an empty table gives none; all columns are carried, and only doc_id, text and source are read."""
    return mixing.mix(docs)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of every row; a null text is the empty text, repeated rows give equal rows, an empty
    table none; only doc_id and text are read."""
    return bpe.round_trip(docs)


STAGES = [
    ("quality classifier", quality_stage),
    ("language ID", language_stage),
    ("SimHash near-dedup", near_duplicate_stage),
    ("mixing to target weights", mixing_stage),
    ("byte-level BPE", encoding_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what a stage wrote is deleted once the next one's result is written."""
    docs, before = table(spark, sf_dir, "documents"), None
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = written(docs, "stage")
            if before is not None:
                forget(before)
            before = docs
    return docs
