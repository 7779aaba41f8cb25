"""Operators around the method: joins, aggregates, grouping sets, windows, top-k, as-of, sessions, JSON, sets, sampling."""

from __future__ import annotations

from pyspark.sql import Window as W, functions as F

from ..operators import cliques as CL
from ..operators import matching as MT
from ..sources.tables import load, host
from .registry import query

MONEY = "cast(l_extendedprice as decimal(18, 2))"


@query("q_rollup_split", """
select o_orderstatus, o_orderpriority, count(*) as n, cast(grouping(o_orderstatus) as int) as g1, cast(grouping(o_orderpriority) as int) as g2 from orders group by rollup (o_orderstatus, o_orderpriority)""")
def q_rollup_split(spark, sf_dir):
    return load(spark, sf_dir, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping("o_orderstatus").cast("int").alias("g1"), F.grouping("o_orderpriority").cast("int").alias("g2"))


@query("q_cube", "select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as quantity from lineitem group by cube (l_returnflag, l_linestatus)")
def q_cube(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("q_grouping_sets", "select p_type, p_size % 5 as band, count(*) as n from part group by grouping sets ((p_type), (p_size % 5), ())")
def q_grouping_sets(spark, sf_dir):
    load(spark, sf_dir, "part").select("p_type", (F.col("p_size") % 5).alias("band")).createOrReplaceTempView("_part_bands")
    return spark.sql("select p_type, band, count(*) as n from _part_bands group by grouping sets ((p_type), (band), ())")


@query("q_pivot", """
select o_orderpriority, sum(cast(o_orderstatus = 'F' as int)) as "F", sum(cast(o_orderstatus = 'O' as int)) as "O", sum(cast(o_orderstatus = 'P' as int)) as "P" from orders group by 1""")
def q_pivot(spark, sf_dir):
    p = load(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return p.na.fill(0, ["F", "O", "P"])


@query("q_topk_engine", """
select b, p_partkey, p_retailprice, cast(r as int) as r from (select p_brand as b, p_partkey, p_retailprice, row_number() over (partition by p_brand order by p_retailprice desc, p_partkey) as r from part) where r <= 3""")
def q_topk_engine(spark, sf_dir):
    w = W.partitionBy("b").orderBy(F.desc("p_retailprice"), "p_partkey")
    return load(spark, sf_dir, "part").select(F.col("p_brand").alias("b"), "p_partkey", "p_retailprice").withColumn("r", F.row_number().over(w)).where("r <= 3")


@query("q_sort_limit", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 100")
def q_sort_limit(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(100)


@query("q_windows", """
select o_orderkey, cast(rank() over w as int) as rk, cast(dense_rank() over w as int) as dr, cast(ntile(4) over (partition by o_orderpriority order by o_totalprice, o_orderkey) as int) as nt,
 lag(o_orderkey) over (partition by o_orderpriority order by o_totalprice, o_orderkey) as lg, first_value(o_orderkey) over (partition by o_orderpriority order by o_totalprice, o_orderkey) as fv,
 count(*) over (partition by o_orderpriority order by o_totalprice, o_orderkey rows between 2 preceding and current row) as n3 from orders window w as (partition by o_orderpriority order by o_orderstatus)""")
def q_windows(spark, sf_dir):
    w = W.partitionBy("o_orderpriority").orderBy("o_orderstatus")
    v = W.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(v).alias("nt"), F.lag("o_orderkey").over(v).alias("lg"), F.first("o_orderkey").over(v).alias("fv"), F.count("*").over(v.rowsBetween(-2, 0)).alias("n3"))


@query("q_islands", """
with t as (select *, coalesce(cast(l_returnflag <> lag(l_returnflag) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey) as int), 1) as turn from lineitem),
 g as (select *, sum(turn) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey rows unbounded preceding) as island from t)
select l_orderkey, cast(island as bigint) as island, l_returnflag, count(*) as n from g group by 1, 2, 3""")
def q_islands(spark, sf_dir):
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    t = load(spark, sf_dir, "lineitem").withColumn("turn", F.coalesce((F.col("l_returnflag") != F.lag("l_returnflag").over(w)).cast("int"), F.lit(1)))
    return t.withColumn("island", F.sum("turn").over(w.rowsBetween(W.unboundedPreceding, 0))).groupBy("l_orderkey", "island", "l_returnflag").agg(F.count("*").alias("n"))


@query("q_equi_join", """
select n_name, count(*) as orders, cast(sum(cast(o_totalprice as decimal(18, 2))) as double) as total from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by 1""")
def q_equi_join(spark, sf_dir):
    o, c, n = (load(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    j = o.join(c, o["o_custkey"] == c["c_custkey"]).join(F.broadcast(n), c["c_nationkey"] == n["n_nationkey"])  # 25 nations
    return j.groupBy("n_name").agg(F.count("*").alias("orders"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("total"))


@query("q_semi_anti", """
select 'with' as side, count(*) as n from customer where exists (select 1 from orders where o_custkey = c_custkey) union all select 'without', count(*) from customer where not exists (select 1 from orders where o_custkey = c_custkey)""")
def q_semi_anti(spark, sf_dir):
    c, o = load(spark, sf_dir, "customer"), load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    a = c.join(o, "c_custkey", "left_semi").agg(F.count("*").alias("n")).select(F.lit("with").alias("side"), "n")
    return a.unionByName(c.join(o, "c_custkey", "left_anti").agg(F.count("*").alias("n")).select(F.lit("without").alias("side"), "n"))


@query("q_full_outer", """
with a as (select l_partkey as k, count(*) as lines from lineitem where l_quantity < 5 group by 1), b as (select p_partkey as k, p_size from part where p_size < 25)
select coalesce(a.k, b.k) as k, lines, p_size from a full outer join b on a.k = b.k""")
def q_full_outer(spark, sf_dir):
    a = load(spark, sf_dir, "lineitem").where("l_quantity < 5").groupBy(F.col("l_partkey").alias("k")).agg(F.count("*").alias("lines"))
    return a.join(load(spark, sf_dir, "part").where("p_size < 25").select(F.col("p_partkey").alias("k"), "p_size"), "k", "full_outer")


@query("q_range_join", """
select a.l_orderkey as k, count(*) as n from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_linenumber < b.l_linenumber and b.l_linenumber <= a.l_linenumber + 2 group by 1""")
def q_range_join(spark, sf_dir):
    l = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k"), F.col("l_linenumber").alias("x"))
    return l.join(l.select("k", F.col("x").alias("y")), "k").where("x < y and y <= x + 2").groupBy("k").agg(F.count("*").alias("n"))


@query("q_nested_loop", "select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_nationkey < b.n_nationkey and (a.n_regionkey = b.n_regionkey or left(a.n_name, 1) = left(b.n_name, 1))")
def q_nested_loop(spark, sf_dir):
    n = load(spark, sf_dir, "nation")
    a = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra"), F.substring("n_name", 1, 1).alias("fa"))
    b = n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"), F.substring("n_name", 1, 1).alias("fb"))
    return a.join(F.broadcast(b), (F.col("a") < F.col("b")) & ((F.col("ra") == F.col("rb")) | (F.col("fa") == F.col("fb")))).select("a", "b")  # 25 rows


def as_of(left, right, keys: list[str], at: str, value: str):
    """Each left row with the value of the latest right row at or before it: one union and one window, no range join."""
    both = left.withColumn("_side", F.lit(1)).withColumn(value, F.lit(None).cast(right.schema[value].dataType))
    r = right.select(*keys, at, value).withColumn("_side", F.lit(0))
    w = W.partitionBy(*keys).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, 0)
    u = both.unionByName(r, allowMissingColumns=True)
    return u.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side")


@query("q_asof_events", """
with p as (select user_id, ts, event_id as latest from events where event_type = 'purchase'), c as (select event_id, user_id, ts from events where event_type = 'click')
select event_id, (select max(struct_pack(t := p.ts, e := p.latest)).e from p where p.user_id = c.user_id and p.ts <= c.ts) as latest from c""")
def q_asof_events(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    p = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("latest"))
    c = e.where("event_type = 'click'").select("event_id", "user_id", "ts")
    return as_of(c, p, ["user_id"], "ts", "latest").select("event_id", "latest")


@query("q_session_events", """
with t as (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 30 minute then 0 else 1 end as turn from events),
 s as (select *, sum(turn) over (partition by user_id order by ts, event_id rows unbounded preceding) as session from t)
select user_id, min(ts) as first_ts, count(*) as n from s group by user_id, session""")
def q_session_events(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.min("ts").alias("first_ts"), F.count("*").alias("n")).select("user_id", "first_ts", "n")


@query("q_tumbling_events", "select date_trunc('hour', ts) as hour, event_type, count(*) as n from events group by 1, 2")
def q_tumbling_events(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("hour"), "event_type", "n")


@query("q_json_props", "select cast(json_extract(props, '$.k') as int) as k, count(*) as n from events group by 1")
def q_json_props(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


@query("q_variant_props", "select cast(json_extract(props, '$.k') as bigint) as k, max(event_id) as last_event from events group by 1")
def q_variant_props(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.groupBy(F.try_variant_get(F.parse_json("props"), "$.k", "long").alias("k")).agg(F.max("event_id").alias("last_event"))


@query("q_set_ops", """
select 'both' as op, count(*) as n from (select o_custkey as k from orders where o_orderstatus = 'F' intersect select o_custkey from orders where o_orderstatus = 'O')
union all select 'first', count(*) from (select o_custkey as k from orders where o_orderstatus = 'F' except select o_custkey from orders where o_orderstatus = 'O')
union all select 'either', count(*) from (select o_custkey as k from orders where o_orderstatus = 'F' union select o_custkey from orders where o_orderstatus = 'O')
union all select 'all', count(*) from (select o_custkey as k from orders where o_orderstatus = 'F' except all select o_custkey from orders where o_orderstatus = 'O')""")
def q_set_ops(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    f, k = (o.where(F.col("o_orderstatus") == s).select(F.col("o_custkey").alias("k")) for s in "FO")
    made = {"both": f.intersect(k), "first": f.subtract(k), "either": f.union(k).distinct(), "all": f.exceptAll(k)}
    out = None
    for op, d in made.items():
        d = d.agg(F.count("*").alias("n")).select(F.lit(op).alias("op"), "n")
        out = d if out is None else out.unionByName(d)
    return out


@query("q_aggregates", """
select l_returnflag, count(distinct l_suppkey) as suppliers, mode(l_linenumber) as line_mode, arg_max(l_orderkey, (l_extendedprice, l_orderkey)) as dearest, string_agg(distinct l_linestatus, ',' order by l_linestatus) as statuses,
 quantile_cont(l_quantity, 0.5) as median from lineitem group by 1""")
def q_aggregates(spark, sf_dir):
    l = load(spark, sf_dir, "lineitem")
    return l.groupBy("l_returnflag").agg(
        F.countDistinct("l_suppkey").alias("suppliers"), F.mode("l_linenumber").alias("line_mode"), F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("dearest"),
        F.array_join(F.array_sort(F.collect_set("l_linestatus")), ",").alias("statuses"), F.percentile("l_quantity", 0.5).alias("median"),
    )


@query("q_approx_aggregates")
def q_approx_aggregates(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("orders"), F.percentile_approx("l_extendedprice", 0.9, 1000).alias("p90"))


@query("q_strings", """
select p_partkey, levenshtein(p_name, p_type) as lev, translate(cast(p_partkey as varchar), '0123456789', 'abcdefghij') as key, regexp_extract(p_brand, '(\\d+)', 1) as brand_no, len(regexp_extract_all(p_name, '[aeiou]')) as vowels, upper(left(p_name, 1)) as initial from part""")
def q_strings(spark, sf_dir):
    return load(spark, sf_dir, "part").select(
        "p_partkey", F.levenshtein("p_name", "p_type").cast("long").alias("lev"), F.translate(F.col("p_partkey").cast("string"), "0123456789", "abcdefghij").alias("key"),
        F.regexp_extract("p_brand", r"(\d+)", 1).alias("brand_no"), F.size(F.regexp_extract_all("p_name", F.lit("[aeiou]"), 0)).cast("long").alias("vowels"), F.upper(F.substring("p_name", 1, 1)).alias("initial"),
    )


@query("q_dates", "select date_trunc('month', o_orderdate) as month, count(*) as n, max(date_diff('day', timestamp '1992-01-01', o_orderdate)) as days from orders group by 1")
def q_dates(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    return o.groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01"))).cast("long").alias("days"))


@query("q_arrays", """
with a as (select l_orderkey as k, list(l_partkey % 7 order by l_partkey % 7) as xs from lineitem group by 1)
select k, len(list_distinct(xs)) as kinds, list_sum(list_filter(xs, lambda x: x > 3)) as big, len(list_intersect(xs, [1, 2, 3])) as low from a""")
def q_arrays(spark, sf_dir):
    a = load(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("k")).agg(F.collect_list(F.col("l_partkey") % 7).alias("xs"))
    big = F.filter("xs", lambda x: x > 3)
    total = F.when(F.size(big) > 0, F.aggregate(big, F.lit(0).cast("long"), lambda s, x: s + x))
    return a.select("k", F.size(F.array_distinct("xs")).cast("long").alias("kinds"), total.alias("big"), F.size(F.array_intersect("xs", F.array(*[F.lit(i).cast("long") for i in (1, 2, 3)]))).cast("long").alias("low"))


@query("q_url_parts", "select page_id, lower(regexp_extract(url, '^[a-zA-Z]+://([^/:?#]+)', 1)) as host, regexp_extract(url, '^[a-zA-Z]+://[^/?#]+(/[^?#]*)?', 1) as path from pages")
def q_url_parts(spark, sf_dir):
    return load(spark, sf_dir, "pages").select("page_id", host(F.col("url")).alias("host"), F.coalesce(F.try_parse_url("url", F.lit("PATH")), F.lit("")).alias("path"))


@query("q_sample_pages")
def q_sample_pages(spark, sf_dir):
    """Five pages of each template by hash order, found on ids alone."""
    from ..sources.tables import pages, sample_pages

    return sample_pages(pages(spark, sf_dir), 5).select("engine", "page_id")


@query("q_cliques", """
select n_regionkey, string_agg(cast(n_nationkey as varchar), ',' order by n_nationkey) as clique from nation group by 1""")
def q_cliques(spark, sf_dir):
    """Nations of a region are joined to each other; each region is one maximal clique."""
    import pandas as pd

    n = load(spark, sf_dir, "nation")
    e = n.select("n_regionkey", F.col("n_nationkey").alias("u")).join(n.select("n_regionkey", F.col("n_nationkey").alias("v")), "n_regionkey").where("u < v")

    def run(pdf):
        found = CL.maximal_cliques(list(zip(pdf["u"].tolist(), pdf["v"].tolist())))
        return pd.DataFrame({"n_regionkey": pdf["n_regionkey"].iloc[0], "clique": [",".join(map(str, c)) for c in found]})

    return e.groupBy("n_regionkey").applyInPandas(run, "n_regionkey int, clique string")


@query("q_cliques_k3", """
with e as (select a.s_nationkey as u, b.s_nationkey as v from (select distinct s_nationkey, s_suppkey % 10 as band from supplier) a join (select distinct s_nationkey, s_suppkey % 10 as band from supplier) b on a.band = b.band and a.s_nationkey < b.s_nationkey group by 1, 2)
select x.u, x.v, y.v as w from e x join e y on x.v = y.u join e z on z.u = x.u and z.v = y.v""")
def q_cliques_k3(spark, sf_dir):
    """Triangles of nations with suppliers in a common band; edges are distinct nation pairs, few however many suppliers."""
    s = load(spark, sf_dir, "supplier").select("s_nationkey", (F.col("s_suppkey") % 10).alias("band")).distinct()
    e = s.select("band", F.col("s_nationkey").alias("u")).join(s.select("band", F.col("s_nationkey").alias("v")), "band").where("u < v").select("u", "v").distinct()
    y, z = e.select(F.col("u").alias("v"), F.col("v").alias("w")), e.select("u", F.col("v").alias("w"))
    return e.join(y, "v").join(z, ["u", "w"]).select("u", "v", "w")


@query("q_stable_match")
def q_stable_match(spark, sf_dir):
    """Customers' nations matched with suppliers' nations of their region by a score without ties."""
    n = load(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_regionkey").alias("k"), F.col("n_nationkey").alias("a")), n.select(F.col("n_regionkey").alias("k"), (F.col("n_nationkey") + 100).alias("b"))
    s = a.join(b, "k").withColumn("score", F.pmod(F.col("a") * 37 + F.col("b") * 91 + F.col("a") * F.col("b"), F.lit(997)) / 997.0)
    from ..sources.scratch import checkpoints

    checkpoints(spark)
    return MT.mutual_best(s, 0.1, ["k"]).select("k", "a", "b", F.round("score", 6).alias("score"))


@query("q_path_prefixes", """
with recursive p(page_id, rest, depth) as (
 select page_id, regexp_extract(url, '^[a-zA-Z]+://[^/?#]+(/[^?#]*)?', 1), 0 from pages union all select page_id, regexp_replace(rest, '/[^/]*$', ''), depth + 1 from p where rest <> '' and depth < 20)
select page_id, rest as prefix, cast(depth as int) as depth from p where rest <> ''""")
def q_path_prefixes(spark, sf_dir):
    """All leading parts of each url's path, by a recursive query."""
    load(spark, sf_dir, "pages").select("page_id", F.coalesce(F.try_parse_url("url", F.lit("PATH")), F.lit("")).alias("path")).createOrReplaceTempView("_page_paths")
    return spark.sql("""with recursive p(page_id, rest, depth) as (
      select page_id, path, 0 from _page_paths union all select page_id, regexp_replace(rest, '/[^/]*$', ''), depth + 1 from p where rest <> '' and depth < 20)
      select page_id, rest as prefix, depth from p where rest <> ''""")
