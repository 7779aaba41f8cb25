"""Helpers shared by the training-data operators."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

#: White space of the word contracts, as a Java character class body.
BLANK = r"\x20\x09-\x0D"
#: A key with more than this share of all rows is looked up by broadcast; there are at most HOT_KEYS such keys.
HOT_KEYS = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder all executors share.  A folder of our own only where the session names none and all runs in one
    process; on a cluster that would break silently, so it is refused."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str = "table") -> DataFrame:
    """Cuts the lineage by a Parquet table in the shared folder; it outlives lost executors."""
    path = new_path(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_path = path
    return out


def forget(df: DataFrame) -> None:
    """Deletes what ``written`` made, once nothing reads it any more."""
    path = getattr(df, "_written_path", None)
    if path:
        jvm = df.sparkSession._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


#: Bytes of decisions that are broadcast at once by :func:`settled`.
DECISION_BYTES = 64 << 20


def stored(docs: DataFrame) -> DataFrame:
    """``docs`` if its rows are those of Parquet files, else its rows as a written table."""
    plan = docs._jdf.queryExecution().analyzed()
    return docs if "LogicalRelation" in plan.getClass().getSimpleName() and "parquet" in plan.toString().lower() else written(docs, "docs")


def places(docs: DataFrame) -> DataFrame:
    """The columns of ``docs`` as the struct ``row``, and where each row stands: ``_file`` (64-bit hash of its file's
    path) and ``_row`` (its number in that file).  Rows that aren't in Parquet files are written first, so who places
    rows twice passes a :func:`stored` table."""
    docs = stored(docs)
    meta = docs.metadataColumn("_metadata")
    return docs.select(F.struct(*[docs[f"`{c}`"] for c in docs.columns]).alias("row"), F.xxhash64(meta["file_path"]).alias("_file"), meta["row_index"].alias("_row"))


def settled(placed: DataFrame, decisions: DataFrame, how: str, row_bytes: int = 64, bound: int = DECISION_BYTES) -> DataFrame:
    """``placed`` joined with ``decisions`` (a written table with _file, _row) without a shuffle of ``placed``.

    The files are dealt over so many batches that the decisions of each come to about ``bound`` bytes; a batch reads its
    own files alone and gets its decisions by broadcast.  One batch stays lazy; several are appended to a table."""
    rows, files = decisions.agg(F.count("*"), F.countDistinct("_file")).first()
    batches = max(1, min(-(-rows * row_bytes // bound), files))
    if batches == 1:
        return placed.join(F.broadcast(decisions), ["_file", "_row"], how)
    path = new_path(placed.sparkSession, "settled")
    mine = F.pmod(F.col("_file"), F.lit(batches))
    for k in range(batches):
        out = placed.where(mine == k).join(F.broadcast(decisions.where(mine == k)), ["_file", "_row"], how)
        out.write.mode("append").parquet(path)
    read = placed.sparkSession.read.schema(out.schema).parquet(path)
    read._written_path = path
    return read


def fold(doc_id: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n; -1 for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % n, F.lit(-1))


def look_up(rows: DataFrame, keyed: DataFrame, key: str, count: str, total: int) -> DataFrame:
    """Left join of ``rows`` to ``keyed`` (one row a key, whose ``count`` says how many rows have the key).

    Keys with more than 1/HOT_KEYS of all rows number fewer than HOT_KEYS, so these are broadcast;
    all others go through a shuffle in which no key is large.  ``rows`` is read twice, so pass a written table.
    """
    edge = max(total // HOT_KEYS, 8)
    hot = keyed.where(F.col(count) > edge).drop(count)
    cold = keyed.where(F.col(count) <= edge).drop(count)
    near = rows.join(F.broadcast(hot), key, "inner")
    far = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold, key, "left")
    return near.unionByName(far)
