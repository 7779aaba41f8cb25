"""Streams run over all that is there; most give what the batch query gives."""

from __future__ import annotations

import datetime

from pyspark.sql import functions as F

from ..plans import experiments as X
from ..plans import pipeline as P
from ..plans import workloads as W
from ..plans.registry import query
from ..sources.scratch import new_path
from . import streams as S

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
PROVIDER = "spark.sql.streaming.stateStore.providerClass"


@query("q_stream_windows", "select date_trunc('hour', ts) as start, event_type, count(*) as n from events group by 1, 2")
def q_stream_windows(spark, sf_dir):
    """Complete hourly counts of the stream: the last state of each window."""
    path = new_path(spark, "windows")
    S.run_batches(S.windowed_counts(S.table_stream(spark, sf_dir, "events"), late="3650 days"), "windows", lambda b, n: b.withColumn("batch", F.lit(n)).write.mode("append").parquet(path))
    return spark.read.parquet(path).groupBy("start", "event_type").agg(F.max_by("n", "batch").alias("n"))


@query("q_stream_sliding", """
select to_timestamp(epoch(date_trunc('hour', ts)) - 1800 * k)::timestamp as start, event_type, count(*) as n
from (select ts, event_type, unnest([-1, 0, 1]) as k from events) where ts >= to_timestamp(epoch(date_trunc('hour', ts)) - 1800 * k)::timestamp and ts < to_timestamp(epoch(date_trunc('hour', ts)) - 1800 * k)::timestamp + interval 1 hour group by 1, 2""")
def q_stream_sliding(spark, sf_dir):
    path = new_path(spark, "sliding")
    S.run_batches(S.windowed_counts(S.table_stream(spark, sf_dir, "events"), "3650 days", "1 hour", "30 minutes"), "sliding", lambda b, n: b.withColumn("batch", F.lit(n)).write.mode("append").parquet(path))
    return spark.read.parquet(path).groupBy("start", "event_type").agg(F.max_by("n", "batch").alias("n"))


@query("q_stream_dedup", "select count(*) as n, count(distinct event_id) as ids from events")
def q_stream_dedup(spark, sf_dir):
    d = S.run_available(S.distinct_events(S.table_stream(spark, sf_dir, "events"), "3650 days"), "dedup")
    return d.agg(F.count("*").alias("n"), F.countDistinct("event_id").alias("ids"))


@query("q_stream_interval_join", """
select p.event_id, c.event_id as click_id from events p join events c on p.event_type = 'purchase' and c.event_type = 'click' and p.user_id = c.user_id and c.ts <= p.ts and c.ts >= p.ts - interval 1 hour""")
def q_stream_interval_join(spark, sf_dir):
    e = lambda kind: S.table_stream(spark, sf_dir, "events").where(F.col("event_type") == kind)
    return S.run_available(S.interval_join(e("click"), e("purchase"), late="3650 days"), "interval")


@query("q_stream_sessions", """
with t as (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 30 minute then 0 else 1 end as turn from events),
 s as (select *, sum(turn) over (partition by user_id order by ts, event_id rows unbounded preceding) as session from t)
select user_id, min(ts) as first_ts, count(*) as n from s group by user_id, session""")
def q_stream_sessions(spark, sf_dir):
    """All sessions: a closing row after the last event ends those that are open."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    at = S.closed(new_path(spark, "events"), e, after="3660 days")  # beyond any lateness
    rows = S.stream_of(spark, f"{at}/*", e.schema, 1000)  # files come in the order they were written in
    return S.run_available(S.sessions(rows, late="3650 days"), "sessions").where("user_id is not null")


@query("wl_stream_pages")
def wl_stream_pages(spark, sf_dir):
    """Pages of the generated corpus as they arrive, extracted by models of the samples."""
    pages = X.pages(spark, sf_dir)
    at = new_path(spark, "arriving")
    pages.where("split = 'test'").repartition(4, "page_id").write.parquet(at)
    arriving = S.stream_of(spark, at, spark.read.parquet(at).schema, 2)
    models = P.induce(pages.where("split = 'sample'"))
    out = S.run_available(S.extract_stream(arriving, models), "records")
    return out.select("engine", "page_id", "section_no", "record_no", "title")


@query("q_stream_drift", f"""with {X.GOLD_SQL}, c as (select distinct engine, query from g)
select cast(e.engine as varchar) as engine, (10 - count(c.query)) / 10.0 as empty_share, cast(10 as bigint) as pages from e left join c on c.engine = e.engine group by e.engine""")
def q_stream_drift(spark, sf_dir):
    """Share of each engine's pages without a section, kept as state."""
    g = W.gold_sections(spark, sf_dir).groupBy("engine", "query").agg(F.count("*").alias("n_sections"))
    every = X.pages(spark, sf_dir).select(F.col("engine").cast("int").alias("engine"), "query").join(g, ["engine", "query"], "left").na.fill(0, ["n_sections"])
    at, out = new_path(spark, "counts"), new_path(spark, "drift")
    every.select(F.col("engine").cast("string").alias("engine"), "n_sections").repartition(3, "engine").write.parquet(at)
    before = spark.conf.get(PROVIDER)
    spark.conf.set(PROVIDER, ROCKS)
    try:
        S.run_batches(S.drift(S.stream_of(spark, at, spark.read.parquet(at).schema, 10)), "drift", lambda b, n: b.write.mode("append").parquet(out))
    finally:
        spark.conf.set(PROVIDER, before)
    return spark.read.parquet(out).groupBy("engine").agg(F.max_by("empty_share", "pages").alias("empty_share"), F.max("pages").alias("pages"))


@query("q_stream_samples", "select cast(e.range as varchar) as engine, 10 * e.range + q.range as page_id from range(119) e, range(5) q")
def q_stream_samples(spark, sf_dir):
    """The first five pages of each engine, by state."""
    at = new_path(spark, "pages")
    X.pages(spark, sf_dir).select("engine", "page_id").repartition(2, "engine").write.parquet(at)
    before = spark.conf.get(PROVIDER)
    spark.conf.set(PROVIDER, ROCKS)
    try:
        return S.run_available(S.first_pages(S.stream_of(spark, at, spark.read.parquet(at).schema, 10)), "samples")
    finally:
        spark.conf.set(PROVIDER, before)


HALF_SQL = "min_hour + interval 1 hour * (date_diff('hour', min_hour, max_hour) // 2)"


@query("q_stream_late", f"""
with b as (select date_trunc('hour', min(ts)) as min_hour, date_trunc('hour', max(ts)) as max_hour, max(ts) filter (event_id % 2 = 0) as last, count(*) as n from events),
h as (select date_trunc('hour', ts) as hour, event_type, last from events, b where ts < {HALF_SQL})
select (select n from b) as rows_in, count(distinct (hour, event_type)) as dropped_groups from h where hour + interval 1 hour <= last - interval 10 minute""")
def q_stream_late(spark, sf_dir):
    """Hourly counts with a short watermark, the later half of all events (in two files) before the earlier: rows in, and
    counts of an hour and type dropped as late.  A batch drops what is late by the watermark of the batch before last."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    lo, hi = e.agg(F.date_trunc("hour", F.min("ts")), F.date_trunc("hour", F.max("ts"))).first()
    half = lo + (hi - lo) // datetime.timedelta(hours=1) // 2 * datetime.timedelta(hours=1)
    at, state = new_path(spark, "late"), new_path(spark, "late-state")
    for odd in (0, 1):
        e.where((F.col("ts") >= F.lit(half)) & (F.col("event_id") % 2 == odd)).coalesce(1).write.mode("append").parquet(at)  # one file a batch is the point
    e.where(F.col("ts") < F.lit(half)).coalesce(1).write.mode("append").parquet(at)
    q = S.windowed_counts(S.stream_of(spark, at, e.schema, 1), "10 minutes").writeStream.format("noop").outputMode("append").option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    seen = [p for p in q.recentProgress]
    late = sum(o["numRowsDroppedByWatermark"] for p in seen for o in p["stateOperators"])
    return spark.createDataFrame([(int(sum(p["numInputRows"] for p in seen)), int(late))], "rows_in long, dropped_groups long")
