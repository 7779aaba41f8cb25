"""The distance formulas over order lines: customer = section, order = record, order line = content line."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from ..config import Config
from ..functions import distances as D
from ..functions import paths as P
from ..sources.tables import load
from .registry import query

C = Config()
TYPE = "case l_returnflag || l_linestatus when 'AF' then 1 when 'NF' then 2 when 'NO' then 3 when 'RF' then 4 else 5 end"
HALF = "(a.t, b.t) in ((1, 3), (3, 1), (2, 3), (3, 2), (5, 6), (6, 5), (1, 6), (6, 1), (1, 8), (8, 1))"
LINE_SQL = f"""l as (select l_orderkey as ok, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey) as i,
  cast({TYPE} as int) as t, l_linenumber * 10 as x, l_returnflag as f, l_linestatus as s, l_linenumber, l_partkey, l_suppkey from lineitem)"""
TYPE_SQL = f"case when a.t = b.t then 0 when {HALF} then 0.5 else 1.0 end"
POS_SQL = "least(1.0, 0.127 * ln(1 + abs(a.x - b.x)))"
ATTR_SQL = "1 - ((case when a.f in (b.f, b.s) then 1 else 0 end) + (case when a.s in (b.f, b.s) and a.s <> a.f then 1 else 0 end)) / 2.0"
DIST_SQL = f"(({TYPE_SQL}) + ({POS_SQL}) + ({ATTR_SQL})) / 3.0"


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """ok, i, line struct."""
    l = load(spark, sf_dir, "lineitem")
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    line = F.struct(F.expr(f"cast({TYPE} as int)").alias("type"), (F.col("l_linenumber") * 10).alias("x"), F.array("l_returnflag", "l_linestatus").alias("attrs"))
    return l.select(F.col("l_orderkey").alias("ok"), F.row_number().over(w).alias("i"), line.alias("line"))


def records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """ok, record: an order's lines in order; an order has a handful."""
    return lines(spark, sf_dir).groupBy("ok").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "line"))), lambda x: x["line"]).alias("record"))


#: Sections of up to so many records are an array in one row; larger ones are compared by a join of their different records.
ROW_RECORDS = 64
#: Into how many parts one side of that join is dealt, so that no section meets in one task.
PARTS = 16


def keyed_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """ck, ok, record, f (its features): the orders that have lines, by customer."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("ok"), F.col("o_custkey").alias("ck"))
    return records(spark, sf_dir).withColumn("f", D.record_features(F.col("record"))).join(o, "ok")


def _sizes(keyed: DataFrame) -> DataFrame:
    return keyed.groupBy("ck").agg(F.count("*").alias("n_records"))


def inter_of_large(keyed: DataFrame, parts: int = PARTS) -> DataFrame:
    """ck, inter: the mean distance of all pairs of a section's records, by its different records and how often each
    comes; one side is dealt over ``parts`` and meets a copy of the other."""
    n = _sizes(keyed)
    kinds = keyed.groupBy("ck", "f").agg(F.count("*").alias("n")).withColumn("h", F.hash("f"))
    a = kinds.select("ck", F.col("f").alias("a"), F.col("n").alias("na"), F.col("h").alias("ha"), F.pmod("h", F.lit(parts)).cast("long").alias("part"))
    b = kinds.select("ck", F.col("f").alias("b"), F.col("n").alias("nb"), F.col("h").alias("hb"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))).alias("part"))
    d = F.sum(F.col("na") * F.col("nb") * D.features_distance(F.col("a"), F.col("b")))
    sums = a.join(b, ["ck", "part"]).where("ha < hb or (ha = hb and a < b)").groupBy("ck").agg(d.alias("d"))  # equal records are at distance 0
    return n.join(sums, "ck", "left").select("ck", F.coalesce(F.col("d") / (F.col("n_records") * (F.col("n_records") - 1) / 2), F.lit(0.0)).alias("inter"))


def measures(spark: SparkSession, sf_dir: str, most: int = ROW_RECORDS) -> DataFrame:
    """ck, n_records, inter, diversity (mean of its records) of every customer's section, whatever its size."""
    keyed = keyed_records(spark, sf_dir).withColumn("d", D.record_diversity(F.col("record"))).drop("record")
    size = _sizes(keyed)
    small = keyed.join(size.where(F.col("n_records") <= most), "ck").groupBy("ck").agg(F.count("*").alias("n_records"), F.avg("d").alias("diversity"), F.array_sort(F.collect_list(F.struct("ok", "f"))).alias("fs"))
    few = small.withColumn("fs", F.transform("fs", lambda x: x["f"])).select("ck", "n_records", "diversity", D.inter_features(F.col("fs")).alias("inter"))
    large = keyed.join(size.where(F.col("n_records") > most).select("ck"), "ck")
    each = large.groupBy("ck").agg(F.count("*").alias("n_records"), F.avg("d").alias("diversity"))
    return few.unionByName(each.join(inter_of_large(large), "ck"))


@query("q_path_distance", """
select l_orderkey, l_linenumber, l_partkey, l_suppkey,
  round(case when greatest(a1 + a2 + a3, b1 + b2 + b3) = 0 then 0.0 else (abs(a1 - b1) + abs(a2 - b2) + abs(a3 - b3)) / cast(greatest(a1 + a2 + a3, b1 + b2 + b3) as double) end, 6) as distance
from (select *, l_linenumber as a1, l_partkey % 5 as a2, l_suppkey % 3 as a3, l_linenumber % 3 as b1, l_suppkey % 4 as b2, l_partkey % 2 as b3 from lineitem)""")
def q_path_distance(spark, sf_dir):
    l = load(spark, sf_dir, "lineitem")
    ints = lambda *c: F.array(*[F.expr(x).cast("int") for x in c])
    d = P.skip_distance(ints("l_linenumber", "l_partkey % 5", "l_suppkey % 3"), ints("l_linenumber % 3", "l_suppkey % 4", "l_partkey % 2"))
    return l.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(d, 6).alias("distance"))


def _neighbours(spark, sf_dir, distance):
    w = W.partitionBy("ok").orderBy("i")
    x = lines(spark, sf_dir).withColumn("b", F.lead("line").over(w)).where("b is not null")
    return x.select("ok", "i", F.round(distance(F.col("line"), F.col("b")), 6).alias("distance"))


def _neighbour_sql(d: str) -> str:
    return f"with {LINE_SQL} select a.ok, a.i, round(cast({d} as double), 6) as distance from l a join l b on a.ok = b.ok and b.i = a.i + 1"


@query("q_line_type_distance", _neighbour_sql(TYPE_SQL))
def q_line_type_distance(spark, sf_dir):
    return _neighbours(spark, sf_dir, lambda a, b: D.line_type_distance(a["type"], b["type"]))


@query("q_line_pos_distance", _neighbour_sql(POS_SQL))
def q_line_pos_distance(spark, sf_dir):
    return _neighbours(spark, sf_dir, lambda a, b: D.line_pos_distance(a["x"], b["x"]))


@query("q_line_attr_distance", _neighbour_sql(ATTR_SQL))
def q_line_attr_distance(spark, sf_dir):
    return _neighbours(spark, sf_dir, lambda a, b: D.line_attr_distance(a["attrs"], b["attrs"]))


@query("q_line_distance", _neighbour_sql(DIST_SQL))
def q_line_distance(spark, sf_dir):
    return _neighbours(spark, sf_dir, D.line_distance_col)


@query("q_record_diversity", f"""
with {LINE_SQL}, d as (select a.ok, avg({DIST_SQL}) as d from l a join l b on a.ok = b.ok and a.i < b.i group by 1)
select ok, round(coalesce(d.d, 0.0), 6) as diversity from (select distinct ok from l) left join d using (ok)""")
def q_record_diversity(spark, sf_dir):
    return records(spark, sf_dir).select("ok", F.round(D.record_diversity(F.col("record")), 6).alias("diversity"))


BLOCK_SQL = """r as (select ok, count(*) as n, string_agg(cast(t as varchar), '' order by i) as ts, min(x) as lx,
    string_agg(f || s, '' order by i) as fs from l group by ok),
  sh as (select l.ok, string_agg(chr(cast(48 + (l.x - r.lx) // 10 as int)), '' order by i) as shape,
    string_agg(chr(cast(65 + 2 * (ascii(l.f) - 65) + (case l.s when 'F' then 0 else 1 end) as int)), '' order by i) as ats from l join r using (ok) group by 1),
  rec as (select r.*, shape, ats, ck from r join sh using (ok) join (select o_orderkey as ok, o_custkey as ck from orders) using (ok))"""
BLOCK_PARTS = {
    "type": "levenshtein(a.ts, b.ts) / cast(greatest(a.n, b.n) as double)", "shape": "levenshtein(a.shape, b.shape) / cast(greatest(a.n, b.n) as double)",
    "pos": "least(1.0, 0.127 * ln(1 + abs(a.lx - b.lx)))", "attr": "levenshtein(a.ats, b.ats) / cast(greatest(a.n, b.n) as double)",
}
RECORD_SQL = "(" + " + ".join(BLOCK_PARTS.values()) + ") / 4.0"


@query("q_block_distances", f"""
with {LINE_SQL}, {BLOCK_SQL}
select a.ck, a.ok as ok, b.ok as next_ok, round({BLOCK_PARTS['type']}, 6) as type_d, round({BLOCK_PARTS['shape']}, 6) as shape_d,
  round({BLOCK_PARTS['pos']}, 6) as pos_d, round({BLOCK_PARTS['attr']}, 6) as attr_d
from (select *, lead(ok) over (partition by ck order by ok) as nk from rec) a join rec b on b.ok = a.nk""")
def q_block_distances(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("ok"), F.col("o_custkey").alias("ck"))
    w = W.partitionBy("ck").orderBy("ok")
    r = records(spark, sf_dir).join(o, "ok").withColumn("next_ok", F.lead("ok").over(w)).withColumn("b", F.lead("record").over(w)).where("next_ok is not null")
    a, b = F.col("record"), F.col("b")
    parts = {"type_d": D.block_type_distance(a, b), "shape_d": D.block_shape_distance(a, b), "pos_d": D.block_pos_distance(a, b), "attr_d": D.block_attr_distance(a, b)}
    return r.select("ck", "ok", "next_ok", *[F.round(c, 6).alias(n) for n, c in parts.items()])


PAIRS_SQL = f"p as (select a.ck, avg({RECORD_SQL}) as d from rec a join rec b on a.ck = b.ck and a.ok < b.ok group by 1)"


@query("q_inter_record", f"""
with {LINE_SQL}, {BLOCK_SQL}, {PAIRS_SQL}
select ck, n_records, round(coalesce(d, 0.0), 6) as inter_record from (select ck, count(*) as n_records from rec group by 1) left join p using (ck)""")
def q_inter_record(spark, sf_dir):
    return measures(spark, sf_dir).select("ck", "n_records", F.round("inter", 6).alias("inter_record"))


COHESION_SQL = f"""
with {LINE_SQL}, {BLOCK_SQL}, {PAIRS_SQL},
dv as (select a.ok, avg({DIST_SQL}) as d from l a join l b on a.ok = b.ok and a.i < b.i group by 1),
m as (select ck, avg(coalesce(dv.d, 0.0)) as dv from rec left join dv using (ok) group by 1)"""


@query("q_cohesion", f"{COHESION_SQL} select ck, round(m.dv / (1 + coalesce(p.d, 0.0)), 6) as cohesion from m left join p using (ck)")
def q_cohesion(spark, sf_dir):
    return measures(spark, sf_dir).select("ck", F.round(F.col("diversity") / (1 + F.col("inter")), 6).alias("cohesion"))


@query("wl_kernels_lineitem", f"""{COHESION_SQL}
select count(*) as sections, round(avg(m.dv), 5) as diversity, round(avg(coalesce(p.d, 0.0)), 5) as inter_record, round(avg(m.dv / (1 + coalesce(p.d, 0.0))), 5) as cohesion,
 count(case when coalesce(p.d, 0.0) > 1.8 * 0.1 then 1 end) as spread from m left join p using (ck)""")
def wl_kernels_lineitem(spark, sf_dir):
    """All customers' sections at once: mean diversity, inter-record distance and cohesion, and how many sections have
    records too far apart for the smallest limit that W allows."""
    m = measures(spark, sf_dir)
    mean = lambda c: F.round(F.avg(c), 5)
    spread = F.sum((F.col("inter") > C.w * C.tau_floor).cast("long"))
    return m.agg(F.count("*").alias("sections"), mean(F.col("diversity")).alias("diversity"), mean(F.col("inter")).alias("inter_record"), mean(F.col("diversity") / (1 + F.col("inter"))).alias("cohesion"), spread.alias("spread"))


@query("q_avg_distance_to", f"""
with {LINE_SQL}, {BLOCK_SQL}
select b.ck, round(avg({RECORD_SQL}), 6) as distance
from (select *, row_number() over (partition by ck order by ok) as n1 from rec) a join rec b on a.ck = b.ck and a.n1 = 1 group by 1""")
def q_avg_distance_to(spark, sf_dir):
    """The first order of each customer against all of them."""
    r = keyed_records(spark, sf_dir)
    first = r.groupBy("ck").agg(F.min(F.struct("ok", "f")).alias("first")).select("ck", F.col("first.f").alias("first"))
    return r.join(first, "ck").groupBy("ck").agg(F.round(F.avg(D.features_distance(F.col("first"), F.col("f"))), 6).alias("distance"))


CONV = "cast(case role when 'user' then 1 when 'assistant' then 2 when 'system' then 4 else 5 end as int)"


MERGE_SQL = f"""
with l0 as (select conv_id as ck, row_number() over (partition by conv_id order by turn, role, text) - 1 as i, {CONV} as t, cast(10 * {CONV} as int) as x, role as f, count(*) over (partition by conv_id) as n from conversations where conv_id is not null),
l as (select * from l0),
k as (select distinct ck, n, unnest(range(1, n + 1)) as k from l),
g as (select l.*, k.k, least(i // k.k, greatest(l.n // k.k, 1) - 1) as g from l join k using (ck)),
dv as (select a.ck, a.k, a.g, avg(((case when a.t = b.t then 0 when {HALF} then 0.5 else 1.0 end) + least(1.0, 0.127 * ln(1 + abs(a.x - b.x))) + (case when a.f = b.f then 0.0 else 1.0 end)) / 3.0) as d
  from g a join g b on a.ck = b.ck and a.k = b.k and a.g = b.g and a.i < b.i group by 1, 2, 3),
lo as (select ck, k, g, min(x) as lx from g group by 1, 2, 3),
r as (select g.ck, g.k, g.g, count(*) as n, string_agg(cast(t as varchar), '' order by i) as ts, min(lx) as lx, string_agg(chr(cast(48 + (x - lx) // 10 as int)), '' order by i) as shape from g join lo using (ck, k, g) group by 1, 2, 3),
p as (select a.ck, a.k, avg((2 * levenshtein(a.ts, b.ts) / cast(greatest(a.n, b.n) as double) + levenshtein(a.shape, b.shape) / cast(greatest(a.n, b.n) as double) + least(1.0, 0.127 * ln(1 + abs(a.lx - b.lx)))) / 4.0) as d from r a join r b on a.ck = b.ck and a.k = b.k and a.g < b.g group by 1, 2),
c as (select r.ck, r.k, round(avg(coalesce(dv.d, 0.0)) / (1 + coalesce(max(p.d), 0.0)), 6) as cohesion from r left join dv using (ck, k, g) left join p on p.ck = r.ck and p.k = r.k group by 1, 2),
best as (select ck, cast(arg_min(k, (-cohesion, k)) as int) as k, max(cohesion) as cohesion from c group by ck)"""


@query("q_merge_k", f"{MERGE_SQL} select * from best")
def q_merge_k(spark, sf_dir):
    """Which number of consecutive turns as one record makes a conversation most cohesive."""
    return best_merges(spark, sf_dir)


def best_merges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """ck, k, cohesion of every conversation, for the best of all k."""
    c = load(spark, sf_dir, "conversations").where("conv_id is not null")
    w = W.partitionBy("conv_id").orderBy("turn", "role", "text")
    line = F.struct(F.expr(CONV).alias("type"), F.expr(f"cast(10 * {CONV} as int)").alias("x"), F.array("role").alias("attrs"))
    c = c.select(F.col("conv_id").alias("ck"), F.row_number().over(w).alias("i"), line.alias("line"))
    s = c.groupBy("ck").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "line"))), lambda x: x["line"]).alias("ls"))
    n, k = F.size("ls"), F.col("k")
    s = s.withColumn("k", F.explode(F.sequence(F.lit(1), n)))
    last = F.greatest(F.floor(n / k).cast("int"), F.lit(1)) - 1
    merged = F.transform(F.sequence(F.lit(0), last), lambda g: F.slice("ls", g * k + 1, F.when(g == last, n - g * k).otherwise(k)))
    s = s.select("ck", "k", merged.alias("records")).withColumn("fs", F.transform("records", D.record_features))
    s = s.select("ck", "k", F.round(D.mean_diversity_col(F.col("records")) / (1 + D.inter_features(F.col("fs"))), 6).alias("cohesion"))
    best = F.max(F.struct("cohesion", (-F.col("k")).alias("m")))
    return s.groupBy("ck").agg(best.alias("b")).select("ck", (-F.col("b.m")).cast("int").alias("k"), F.col("b.cohesion").alias("cohesion"))


@query("wl_conversations", f"{MERGE_SQL} select k, count(*) as conversations, round(avg(cohesion), 5) as cohesion from best group by 1")
def wl_conversations(spark, sf_dir):
    """How many conversations are most cohesive with every k turns as one record."""
    return best_merges(spark, sf_dir).groupBy("k").agg(F.count("*").alias("conversations"), F.round(F.avg("cohesion"), 5).alias("cohesion"))


def label_sums(v: DataFrame) -> DataFrame:
    """label, n, sums and the sum of squares of each component's values, in double precision."""
    x = v.select("label", F.posexplode(F.col("embedding").cast("array<double>")).alias("i", "x"))
    return x.groupBy("label", "i").agg(F.sum("x").alias("s"), F.sum(F.col("x") * F.col("x")).alias("q"))


@query("wl_embeddings", """
with v as (select label, vec_id, embedding::double[] as e from embeddings where label is not null and embedding is not null),
d as (select a.label, a.label = b.label as same, avg(1 - list_dot_product(a.e, b.e)) as d from v a join v b on a.vec_id <> b.vec_id group by 1, 2)
select label, round(max(case when same then d end), 5) as inter_record, round(max(case when not same then d end), 5) as to_others from d group by 1""")
def wl_embeddings(spark, sf_dir):
    """Each label's vectors as a section: their mean distance among themselves and to all others, from vector sums."""
    v = load(spark, sf_dir, "embeddings").where("label is not null and embedding is not null")
    own = label_sums(v)
    all_ = own.groupBy("i").agg(F.sum("s").alias("t"))
    d = own.join(all_, "i").groupBy("label").agg((F.sum(F.col("s") * F.col("s")) - F.sum("q")).alias("own"), F.sum(F.col("s") * (F.col("t") - F.col("s"))).alias("rest"))
    n = v.groupBy("label").agg(F.count("*").alias("n")).crossJoin(F.broadcast(v.agg(F.count("*").alias("total"))))  # one row
    n, total = n.join(d, "label"), F.col("total")
    return n.select("label", F.round(1 - F.try_divide("own", F.col("n") * (F.col("n") - 1)), 5).alias("inter_record"), F.round(1 - F.try_divide("rest", F.col("n") * (total - F.col("n"))), 5).alias("to_others"))


@query("q_embedding_inter", """
with v as (select label, vec_id, embedding as e, row_number() over (partition by label order by vec_id) as n from embeddings where label is not null and embedding is not null)
select a.label, round(avg(1 - list_dot_product(a.e::double[], b.e::double[])), 5) as inter_record from v a join v b on a.label = b.label and a.n < b.n group by 1""")
def q_embedding_inter(spark, sf_dir):
    """The mean pair distance with vectors as records, over all pairs of a label without making them: the dot products
    of all pairs add up to half of what the squared sum of the vectors has beyond the sum of their squares."""
    v = load(spark, sf_dir, "embeddings").where("label is not null and embedding is not null")
    d = label_sums(v).groupBy("label").agg((F.sum(F.col("s") * F.col("s")) - F.sum("q")).alias("dots"))
    n = v.groupBy("label").agg(F.count("*").alias("n")).where("n > 1")
    return n.join(d, "label").select("label", F.round(1 - F.col("dots") / (F.col("n") * (F.col("n") - 1)), 5).alias("inter_record"))
