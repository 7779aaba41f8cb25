"""The experiments over the generated corpus: tables of sections and records, variants, hidden sections, error causes."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..config import VARIANTS, Config
from ..operators import accuracy as A
from ..sources.scratch import kept
from . import pipeline as P
from . import workloads as W
from .registry import query

def split_of():
    return F.when(F.col("query") < W.SAMPLES, "sample").otherwise("test")


def pages(spark: SparkSession, sf_dir: str, engines: int = W.ENGINES) -> DataFrame:
    return W.gallery(spark, sf_dir, engines).withColumn("engine", F.col("engine").cast("string"))


def extracted(spark: SparkSession, sf_dir: str, c: Config = Config(), engines: int = W.ENGINES, of: DataFrame | None = None) -> DataFrame:
    """engine, query, section_no, record_no, label, origin, title, content of all pages by models of the samples."""
    p = kept(P.by_engine(pages(spark, sf_dir, engines) if of is None else of))
    r = kept(P.extract(p, P.induce(p.where("split = 'sample'"), c), c))  # scorers read it more than once
    return r.withColumn("query", (F.col("page_id") % W.QUERIES).cast("int")).withColumn("engine", F.col("engine").cast("int"))


def judged(spark: SparkSession, sf_dir: str, c: Config = Config()) -> DataFrame:
    """Every true and extracted section with its partner and verdict."""
    return A.verdicts(A.align(extracted(spark, sf_dir, c), kept(W.gold_records(spark, sf_dir))), c)


def sections_table(spark: SparkSession, sf_dir: str, c: Config = Config(), multi: bool = False) -> DataFrame:
    j = judged(spark, sf_dir, c)
    return A.section_table(j.where(F.col("engine") < W.MULTI) if multi else j, split_of())


@query("wl_t1_all")
def wl_t1_all(spark, sf_dir):
    return sections_table(spark, sf_dir)


@query("wl_t2_multi")
def wl_t2_multi(spark, sf_dir):
    return sections_table(spark, sf_dir, multi=True)


@query("wl_t3_records")
def wl_t3_records(spark, sf_dir):
    return A.record_table(judged(spark, sf_dir), split_of())


def _variant(name: str) -> None:
    c = Config().but(**VARIANTS[name])

    @query(name)
    def run(spark, sf_dir):
        return sections_table(spark, sf_dir, c).withColumn("variant", F.lit(name))

    run.__name__ = name


for _name in VARIANTS:
    if _name != "full":
        _variant(_name)


@query("wl_ablation")
def wl_ablation(spark, sf_dir):
    """The section table of every part left out, one after another."""
    out = None
    for name in ("full", "bl_no_reconcile", "bl_no_granularity", "bl_no_family", "bl_patterns_only", "bl_markers_only"):
        t = sections_table(spark, sf_dir, Config().but(**VARIANTS[name])).withColumn("variant", F.lit(name))
        out = t if out is None else out.unionByName(t)
    return out


@query("wl_granularity")
def wl_granularity(spark, sf_dir):
    """The section table of pages that show records as a grid, with and without the granularity checks."""
    p = kept(W.grid_gallery(spark, sf_dir).withColumn("engine", F.col("engine").cast("string")))
    gold = kept(W.gold_records(spark, sf_dir).where(F.col("engine").isin(list(W.GRID))))
    out = None
    for name in ("full", "bl_no_granularity"):
        c = Config().but(**VARIANTS[name])
        t = A.section_table(A.verdicts(A.align(extracted(spark, sf_dir, c, of=p), gold), c), split_of()).withColumn("variant", F.lit(name))
        out = t if out is None else out.unionByName(t)
    return out


@query("wl_robustness")
def wl_robustness(spark, sf_dir):
    """Sample less test, in points."""
    t = sections_table(spark, sf_dir).where("split <> 'Total'")
    names = ["recall_perfect", "recall_total", "precision_perfect", "precision_total"]
    p = t.groupBy().pivot("split", ["sample", "test"]).agg(*[F.max(n).alias(n) for n in names])
    return p.select(*[F.round(F.col(f"sample_{n}") - F.col(f"test_{n}"), 6).alias(n) for n in names])


@query("wl_hidden")
def wl_hidden(spark, sf_dir):
    """Sections never shown on sample pages, and how many are found with and without families."""
    gold = W.gold_sections(spark, sf_dir).where((F.col("engine") < W.MULTI) & (F.col("engine") % 3 == 0))
    seen = gold.where(F.col("query") < W.SAMPLES).select("engine", "header").distinct()
    hidden = gold.where(F.col("query") >= W.SAMPLES).join(seen, ["engine", "header"], "left_anti").select("engine", "query", "section_ix")
    out = None
    for name in ("full", "bl_no_family"):
        j = judged(spark, sf_dir, Config().but(**VARIANTS[name])).join(hidden, ["engine", "query", "section_ix"])
        t = j.agg(F.count("*").alias("hidden"), F.sum(F.col("perfect").cast("long")).alias("perfect"), F.sum(F.col("part").cast("long")).alias("partial"), F.count("section_no").alias("met")).withColumn("variant", F.lit(name))
        out = t if out is None else out.unionByName(t)
    return out


@query("wl_error_causes")
def wl_error_causes(spark, sf_dir):
    """Extracted sections that are no true section: made of a true section's missing records, or of something else."""
    x = extracted(spark, sf_dir)
    gold = kept(W.gold_records(spark, sf_dir))
    j = A.verdicts(A.align(x, gold))
    false = j.where("section_ix is null").select("engine", "query", "section_no")
    held = x.join(false, ["engine", "query", "section_no"]).join(gold.select("engine", "query", "content").distinct().withColumn("true", F.lit(1)), ["engine", "query", "content"], "left")
    per = held.groupBy("engine", "query", "section_no").agg(F.count("true").alias("true_records"), F.count("*").alias("records"))
    kinds = per.select(F.when(F.col("true_records") > 0, "records of another section").otherwise("no true record").alias("cause"))
    lost = j.where("section_no is null and section_ix is not null").select(F.lit("section not found").alias("cause"))
    part = j.where("part").select(F.when(F.col("n_found") > F.col("shared"), "partly right, with false records").otherwise("partly right, records missing").alias("cause"))
    return kinds.unionByName(lost).unionByName(part).groupBy("cause").agg(F.count("*").alias("n"))


@query("wl_timing")
def wl_timing(spark, sf_dir):
    """Seconds an engine to learn and a page to extract, one after another on this machine's cores."""
    p = kept(P.by_engine(pages(spark, sf_dir)))
    t0 = time.time()
    learnt = kept(P.induce(p.where("split = 'sample'")))
    engines = learnt.agg(F.sum("n_pages").alias("pages"), F.count("*").alias("engines")).first()
    t1 = time.time()
    n = P.extract(p, learnt).count()
    t2 = time.time()
    rows = [("induce", int(engines["engines"]), (t1 - t0) / max(1, engines["engines"])), ("extract", W.ENGINES * W.QUERIES, (t2 - t1) / (W.ENGINES * W.QUERIES))]
    return spark.createDataFrame([(k, m, s, int(n)) for k, m, s in rows], "step string, items long, seconds_each double, records long")


def gold_spans(spark: SparkSession, sf_dir: str, p: DataFrame) -> DataFrame:
    """engine, page_id, section_ix, lo, hi: the lines of every true section, found by its records' titles."""
    gold = W.gold_records(spark, sf_dir).select(F.col("engine").cast("string").alias("engine"), (F.col("engine") * W.QUERIES + F.col("query")).cast("long").alias("page_id"), "section_ix", F.col("title").alias("text"))
    lines = P.render_lines(p).select("engine", "page_id", "line_no", "text")
    each = F.when(F.col("engine").cast("int") % 5 == 0, 3).otherwise(2)  # lines a record: title, text and some a price
    return gold.join(lines, ["engine", "page_id", "text"]).groupBy("engine", "page_id", "section_ix").agg(F.min("line_no").alias("lo"), (F.max("line_no") + F.max(each) - 1).alias("hi"))


@query("wl_marker_share")
def wl_marker_share(spark, sf_dir):
    """Share of the true sections, over all pages, that have a marker right before and right after their records."""
    p = kept(pages(spark, sf_dir))
    m = P.stage_sections(p, stage="markers").select("engine", "page_id", F.col("lo").alias("m_lo"), F.col("hi").alias("m_hi"))
    x = gold_spans(spark, sf_dir, p).join(m, ["engine", "page_id"], "left")
    x = x.groupBy("engine", "page_id", "section_ix").agg(F.coalesce(F.bool_or(F.col("lo") == F.col("m_lo")), F.lit(False)).alias("left"), F.coalesce(F.bool_or(F.col("hi") == F.col("m_hi")), F.lit(False)).alias("right"))
    share = lambda c: F.round(100 * F.avg(c.cast("int")), 4)
    left, right = F.col("left"), F.col("right")
    return x.agg(F.count("*").alias("sections"), share(left).alias("left_share"), share(right).alias("right_share"), share(left | right).alias("explicit_share"), share(left & right).alias("both_share"))


GOLD_SQL = """ty as (select p_type, row_number() over (order by p_type) - 1 as t from (select distinct p_type from part)),
  p as (select part.*, ty.t, cast(regexp_extract(p_brand, '(\\d+)', 1) as int) % 5 as b, p_size % 10 as q from part join ty using (p_type)),
  e as (select unnest(range(0, 119)) as engine),
  m as (select engine, q as query, t, p_type as header, row_number() over (partition by engine, q, t order by p_partkey) as no, p.* from e join p on p.b = engine % 5 where engine < 38
      and (7 * engine + 3 * q + t) % 5 <> 0 and not (engine % 3 = 0 and t = engine % 6 and q < 5)),
  s as (select engine, q as query, 0 as t, null as header, row_number() over (partition by engine, q order by p_partkey) as no, p.* exclude (t) from e join p on p.b = engine % 5 where engine >= 38),
  r as (select engine, query, t, header, no, p_partkey, p_name, p_brand, p_retailprice from m where no <= 5 + engine % 4 union all select engine, query, t, header, no, p_partkey, p_name, p_brand, p_retailprice from s where no <= 5 + engine % 4),
  g as (select *, dense_rank() over (partition by engine, query order by t) - 1 as section_ix, translate(cast(p_partkey as varchar), '0123456789', 'abcdefghij') as key from r)"""


@query("q_gallery_gold_sections", f"with {GOLD_SQL} select cast(engine as int) as engine, cast(query as int) as query, cast(section_ix as int) as section_ix, header, count(*) as n_records from g group by 1, 2, 3, 4")
def q_gallery_gold_sections(spark, sf_dir):
    return W.gold_sections(spark, sf_dir)


@query("q_gallery_gold_records", f"""with {GOLD_SQL}
select cast(engine as int) as engine, cast(query as int) as query, cast(section_ix as int) as section_ix, cast(no - 1 as int) as record_no, p_partkey, p_name || ' ' || key as title,
  p_name || ' ' || key || ' ' || key || ' ' || translate(p_brand, '0123456789', 'abcdefghij') || case when engine % 5 = 0 then ' Price $' || cast(cast(p_retailprice as decimal(12, 2)) as varchar) else '' end as content from g""")
def q_gallery_gold_records(spark, sf_dir):
    return W.gold_records(spark, sf_dir)


@query("wl_multi_share", f"""with {GOLD_SQL}, c as (select engine, query, count(distinct section_ix) as n from g group by 1, 2)
select count(*) as engines, sum(cast(most > 1 as int)) as several, round(100.0 * sum(cast(most > 1 as int)) / count(*), 6) as share from (select engine, max(n) as most from c group by 1)""")
def wl_multi_share(spark, sf_dir):
    g = W.gold_sections(spark, sf_dir).groupBy("engine", "query").agg(F.count("*").alias("n")).groupBy("engine").agg(F.max("n").alias("most"))
    several = F.sum((F.col("most") > 1).cast("int"))
    return g.agg(F.count("*").alias("engines"), several.alias("several"), F.round(100.0 * several / F.count("*"), 6).alias("share"))


@query("q_t1_actual", f"""with {GOLD_SQL}, c as (select distinct engine, query, section_ix from g)
select case when query < 5 then 'sample' else 'test' end as split, count(*) as actual from c group by 1 union all select 'Total', count(*) from c""")
def q_t1_actual(spark, sf_dir):
    """The true side of the section table."""
    g = W.gold_sections(spark, sf_dir).withColumn("split", split_of()).rollup("split").agg(F.count("*").alias("actual"), F.grouping("split").alias("_g"))
    return g.select(F.when(F.col("_g") == 1, "Total").otherwise(F.col("split")).alias("split"), "actual")


def gold_found(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every true record with the extracted section that has it, content and all; null where none has."""
    x = extracted(spark, sf_dir).select("engine", "query", "content", "section_no", "label").dropDuplicates(["engine", "query", "content"])
    return W.gold_records(spark, sf_dir).join(x, ["engine", "query", "content"], "left")


@query("q_gold_sections_found", f"""with {GOLD_SQL}
select cast(engine as int) as engine, cast(query as int) as query, cast(section_ix as int) as section_ix, count(*) as n_records, true as found, true as kept_together, header as label from g group by engine, query, section_ix, header""")
def q_gold_sections_found(spark, sf_dir):
    """Every true section against what is extracted: whether more than the partial share of its records is there, all of
    them in one section, and the header that names it where it has one.  The SQL knows the truth alone."""
    m = gold_found(spark, sf_dir).join(W.gold_sections(spark, sf_dir).select("engine", "query", "section_ix", "header"), ["engine", "query", "section_ix"])
    s = m.groupBy("engine", "query", "section_ix", "header").agg(F.count("*").alias("n_records"), (F.count("section_no") > Config().partial * F.count("*")).alias("found"), (F.countDistinct("section_no") == 1).alias("kept_together"), F.max("label").alias("label"))
    return s.select("engine", "query", "section_ix", "n_records", "found", "kept_together", F.when(F.col("header").isNotNull(), F.col("label")).alias("label"))


@query("q_gold_records_found", f"""with {GOLD_SQL}
select cast(engine as int) as engine, case when query < 5 then 'sample' else 'test' end as split, count(*) as actual, true as recalled, true as precise from g group by 1, 2""")
def q_gold_records_found(spark, sf_dir):
    """Of every engine and split: true records, and whether at least 90 % of them are extracted and at least 90 % of what
    is extracted is true.  The SQL knows the truth alone."""
    x = extracted(spark, sf_dir).select("engine", "query", "content").distinct().withColumn("x", F.lit(1))
    g = W.gold_records(spark, sf_dir).select("engine", "query", "content").withColumn("g", F.lit(1))
    t = g.join(x, ["engine", "query", "content"], "full_outer").withColumn("split", split_of()).groupBy("engine", "split").agg(F.sum("g").alias("actual"), F.sum("x").alias("got"), F.sum(F.col("g") * F.col("x")).alias("both"))
    return t.select("engine", "split", "actual", (F.col("both") >= 0.9 * F.col("actual")).alias("recalled"), (F.col("both") >= 0.9 * F.col("got")).alias("precise"))


SCORED_SQL = """l as (select l_orderkey as k, l_returnflag as section_ix, l_linestatus as section_no, l_quantity > 5 as seen from lineitem),
  gold as (select k, section_ix, count(*) as n_gold from l group by 1, 2),
  found as (select k, section_no, count(*) as n_found from l where seen group by 1, 2),
  met as (select k, section_no, section_ix, count(*) as shared from l where seen group by 1, 2, 3),
  ranked as (select *, row_number() over (partition by k, section_no order by shared desc, section_ix nulls first) as a, row_number() over (partition by k, section_ix order by shared desc, section_no nulls first) as b from met),
  pairs as (select k, section_no, section_ix, shared from ranked where a = 1 and b = 1),
  aligned as (select * from (select * from gold left join pairs using (k, section_ix)) full join found using (k, section_no)),
  judged as (select *, coalesce(shared = n_gold and n_found = n_gold, false) as perfect, coalesce(shared > cast(0.6 as double) * n_gold and not (shared = n_gold and n_found = n_gold), false) as part,
    count(n_gold) over (partition by k) > 1 as several, case when k % 10 < 5 then 'sample' else 'test' end as split from aligned)"""


def judged_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as pages, ten an engine, and their lines as records: a true section is the lines of one return flag, an
    extracted one those of one status with a quantity above 5.  Each section with its partner and verdict."""
    l = W.table(spark, sf_dir, "lineitem").select(
        F.expr(f"l_orderkey div {W.QUERIES}").alias("engine"), (F.col("l_orderkey") % W.QUERIES).cast("int").alias("query"),
        F.col("l_returnflag").alias("section_ix"), F.col("l_linestatus").alias("section_no"), "l_quantity",
    ).repartition(*A.KEYS)  # what follows is by page
    seen = F.count_if(F.col("l_quantity") > 5)
    return A.verdicts(A.align_cells(l.groupBy(*A.KEYS, "section_ix", "section_no").agg(seen.alias("shared"), (F.count("*") - seen).alias("missed"))))


@query("q_scorer_t1", f"""with {SCORED_SQL},
t as (select unnest(case when several then ['T1 ' || split, 'T1 total', 'T2 ' || split, 'T2 total'] else ['T1 ' || split, 'T1 total'] end) as split, n_gold, n_found, perfect, part from judged),
c as (select split, count(n_gold) as actual, count(n_found) as extracted, count(*) filter (perfect) as perfect, count(*) filter (part) as partial from t group by 1)
select split, actual, extracted, perfect, partial, round(100.0 * perfect / nullif(actual, 0), 6) as recall_perfect, round(100.0 * (perfect + partial) / nullif(actual, 0), 6) as recall_total,
 round(100.0 * perfect / nullif(extracted, 0), 6) as precision_perfect, round(100.0 * (perfect + partial) / nullif(extracted, 0), 6) as precision_total from c""")
def q_scorer_t1(spark, sf_dir):
    """The section table over orders: T1 of all, T2 of those with several true sections."""
    several = F.count("n_gold").over(Window.partitionBy(*A.KEYS)) > 1
    j = kept(judged_orders(spark, sf_dir).select("query", "n_gold", "n_found", "perfect", "part", several.alias("several")))
    named = lambda t, of: A.section_table(of, split_of()).withColumn("split", F.concat(F.lit(f"{t} "), F.lower("split")))
    return named("T1", j).unionByName(named("T2", j.where("several")))


@query("q_scorer_t3", f"""with {SCORED_SQL},
t as (select unnest(['T3 ' || split, 'T3 total']) as split, n_gold, n_found, shared from judged where perfect or part),
c as (select split, cast(sum(n_gold) as bigint) as actual, cast(sum(n_found) as bigint) as extracted, cast(sum(shared) as bigint) as correct from t group by 1)
select split, actual, extracted, correct, round(100.0 * correct / nullif(actual, 0), 6) as recall, round(100.0 * correct / nullif(extracted, 0), 6) as "precision" from c""")
def q_scorer_t3(spark, sf_dir):
    """The record table over orders."""
    return A.record_table(judged_orders(spark, sf_dir), split_of()).withColumn("split", F.concat(F.lit("T3 "), F.lower("split")))


@query("q_extract_sections")
def q_extract_sections(spark, sf_dir):
    return extracted(spark, sf_dir).groupBy("engine", "query", "section_no").agg(F.max("label").alias("label"), F.max("origin").alias("origin"), F.count("*").alias("n_records"))


@query("q_extract_records")
def q_extract_records(spark, sf_dir):
    return extracted(spark, sf_dir).select("engine", "query", "section_no", "record_no", "title", "href", "content")


@query("q_models")
def q_models(spark, sf_dir):
    """What is learnt of each engine: rules, families, matches."""
    p = pages(spark, sf_dir)
    return P.induce(p.where("split = 'sample'")).select("engine", "n_rules", "n_families", "n_pages", "edges", "cliques", F.get_json_object("families", "$[*].kind").alias("family_kinds"))


@query("q_family_type1")
def q_family_type1(spark, sf_dir):
    m = P.induce(pages(spark, sf_dir).where("split = 'sample'"))
    f = m.select("engine", F.explode(F.from_json("families", "array<struct<kind:int,seps:array<string>,members:array<array<string>>>>")).alias("f"))
    return f.groupBy("f.kind").agg(F.count("*").alias("families"), F.countDistinct("engine").alias("engines"), F.sum(F.size("f.members")).alias("members"))


def _stage(name: str, stage: str) -> None:
    @query(name)
    def run(spark, sf_dir):
        return P.stage_sections(pages(spark, sf_dir).where("split = 'sample'"), stage=stage)


#: Queries whose SQL holds where sections have several records, as they have from sf0.01 on.
NEEDS_RECORDS = {"q_gold_sections_found", "q_gold_records_found"}

_stage("q_pattern_sections", "patterns")
_stage("q_marker_sections", "markers")
_stage("q_final_sections", "final")


@query("q_page_lines")
def q_page_lines(spark, sf_dir):
    return P.render_lines(pages(spark, sf_dir)).groupBy("engine", "split").agg(F.count("*").alias("n_lines"), F.countDistinct("page_id").alias("n_pages"), F.countDistinct("c_sig").alias("paths"))


@query("wl_labels_pr", """
with j as (select l.quality as y, cast(d.n_chars >= 500 as int) as p from labels l join documents d using (doc_id) where l.quality is not null)
select sum(cast(y = 1 and p = 1 as int)) as tp, sum(cast(y = 0 and p = 1 as int)) as fp, sum(cast(y = 1 and p = 0 as int)) as fn, sum(cast(y = 0 and p = 0 as int)) as tn,
 round(100.0 * sum(cast(y = 1 and p = 1 as int)) / sum(p), 6) as "precision", round(100.0 * sum(cast(y = 1 and p = 1 as int)) / sum(y), 6) as recall from j""")
def wl_labels_pr(spark, sf_dir):
    d = W.table(spark, sf_dir, "documents").select("doc_id", (F.col("n_chars") >= 500).cast("int").alias("p"))
    j = W.table(spark, sf_dir, "labels").where("quality is not null").select("doc_id", F.col("quality").alias("y")).join(d, "doc_id")
    n = lambda y, p: F.sum(((F.col("y") == y) & (F.col("p") == p)).cast("int"))
    return j.agg(n(1, 1).alias("tp"), n(0, 1).alias("fp"), n(1, 0).alias("fn"), n(0, 0).alias("tn"), F.round(100.0 * n(1, 1) / F.sum("p"), 6).alias("precision"), F.round(100.0 * n(1, 1) / F.sum("y"), 6).alias("recall"))
