"""Structured Streaming forms: extraction of arriving pages, windows, sessions, joins, deduplication, drift state."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor

from ..config import Config
from ..plans import pipeline as P
from ..sources.scratch import new_path


def stream_of(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def table_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table, file or folder, as a stream of its files."""
    static = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = spark.readStream.schema(static.schema).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(f"{sf_dir}/{name}.parquet*")
    for c, kind in df.dtypes:  # event time needs a zone
        if kind == "timestamp_ntz":
            df = df.withColumn(c, F.col(c).cast("timestamp"))
    return df


def run_available(df: DataFrame, label: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all there is into Parquet in the shared folder, and gives what it wrote."""
    spark = df.sparkSession
    out, state = new_path(spark, label), new_path(spark, f"{label}-state")
    q = df.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start(out)
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def run_batches(df: DataFrame, label: str, sink: Callable[[DataFrame, int], None], mode: str = "update") -> None:
    state = new_path(df.sparkSession, f"{label}-state")
    df.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


def extract_stream(pages: DataFrame, models: DataFrame, c: Config = Config()) -> DataFrame:
    """The batch extraction, on a stream of pages joined to a table of models."""
    return P.extract(pages, models, c)


def windowed_counts(events: DataFrame, late: str = "10 minutes", size: str = "1 hour", slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    s = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("first_ts"), "n")


def closed(path: str, events: DataFrame, column: str = "ts", after: str = "2 days") -> str:
    """Writes ``events`` under path and, as a later file, one row of nulls at a time after all: read in order, it moves the
    watermark past everything, so that no window or session stays open.  Leave rows with a null key out of the result."""
    first = f"{path}/a"
    events.write.parquet(first)
    end = events.agg((F.max(column) + F.expr(f"interval {after}")).alias(column))
    end.select(*[F.col(column) if c == column else F.lit(None).cast(t).alias(c) for c, t in events.dtypes]).write.parquet(f"{path}/b")
    return path


def distinct_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(clicks: DataFrame, purchases: DataFrame, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Purchases with the user's clicks of the time before: event_id, click_id."""
    p = purchases.select(F.col("event_id"), F.col("user_id").alias("_u"), F.col("ts").alias("_t")).withWatermark("_t", late)
    k = clicks.select(F.col("event_id").alias("click_id"), "user_id", "ts").withWatermark("ts", late)
    on = F.expr(f"_u = user_id and ts <= _t and ts >= _t - interval {within}")
    return p.join(k, on).select("event_id", "click_id")


class Drift(StatefulProcessor):
    """Of each engine: pages so far, pages without a section, and their share."""

    def init(self, handle) -> None:
        self.state = handle.getValueState("seen", "pages long, empty long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        pages, empty = self.state.get() if self.state.exists() else (0, 0)
        for pdf in rows:
            pages += len(pdf)
            empty += int((pdf["n_sections"] == 0).sum())
        self.state.update((pages, empty))
        yield pd.DataFrame({"engine": [key[0]], "pages": [pages], "empty_share": [empty / pages if pages else 0.0]})

    def close(self) -> None:
        pass


def drift(page_counts: DataFrame) -> DataFrame:
    """engine, pages, empty_share after each batch; page_counts has engine and n_sections of arriving pages.  Needs the
    RocksDB state store."""
    return page_counts.groupBy("engine").transformWithStateInPandas(Drift(), "engine string, pages long, empty_share double", "update", "none")


class Sampler(StatefulProcessor):
    """Hands on the first n pages of each engine and drops the rest."""

    def __init__(self, n: int):
        self.n = n

    def init(self, handle) -> None:
        self.seen = handle.getValueState("n", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        n = self.seen.get()[0] if self.seen.exists() else 0
        for pdf in rows:
            part = pdf.sort_values("page_id").head(max(0, self.n - n))
            n += len(part)
            if len(part):
                yield part[["engine", "page_id"]]
        self.seen.update((n,))

    def close(self) -> None:
        pass


def first_pages(pages: DataFrame, n: int = 5) -> DataFrame:
    return pages.select("engine", "page_id").groupBy("engine").transformWithStateInPandas(Sampler(n), "engine string, page_id long", "append", "none")


def _versions(spark: SparkSession, path: str) -> list[int]:
    """Numbers of the whole versions under path."""
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(f"{path}/v=*/_SUCCESS")
    found = at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).globStatus(at)
    return sorted(int(f.getPath().getParent().getName().removeprefix("v=")) for f in found or [])


def latest_models(spark: SparkSession, path: str) -> DataFrame | None:
    """The models of the newest whole version; none if there is none."""
    have = _versions(spark, path)
    return spark.read.parquet(f"{path}/v={have[-1]}") if have else None


def upsert_models(path: str, order: str = "learnt_at") -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink that keeps the newest model of each engine, by the column ``order``: every batch makes a whole
    version under path/v=N of it and the version before, so a batch that is run again gives the same."""

    def sink(batch: DataFrame, n: int) -> None:
        spark = batch.sparkSession
        before = [v for v in _versions(spark, path) if v < n]
        rows = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{path}/v={before[-1]}")) if before else batch
        new = F.max(F.struct(order, *[c for c in batch.columns if c != order])).alias("m")  # equal in order: the greater
        rows.where("engine is not null").groupBy(F.col("engine").alias("_e")).agg(new).select("m.*").select(*batch.columns).write.mode("overwrite").parquet(f"{path}/v={n}")

    return sink
