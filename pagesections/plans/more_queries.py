"""Trees, patterns, variants of the method, brute force, costs, sinks, and the remaining operators."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window as W, functions as F

from ..config import Config
from ..functions import distances as D
from ..functions import paths as P
from ..functions import tree_columns as TC
from ..functions import treedist
from ..operators import induce, partition, patterns
from ..operators import markers as M
from ..operators.page import Page
from ..sources.pagesource import read_html
from ..sources.scratch import new_path
from ..sources.tables import load
from . import experiments as X
from . import kernels, pipeline
from .registry import ORACLES, query


def _star(n):
    return F.concat(F.lit('["ul"'), F.repeat(F.lit(',["li"]'), n), F.lit("]"))


@query("q_tree_distance", """
select a.n_nationkey as a, b.n_nationkey as b, round(abs(a.n_nationkey % 7 - b.n_regionkey) / cast(greatest(a.n_nationkey % 7, b.n_regionkey) + 1 as double), 6) as distance, true as bound_holds
from nation a join nation b on a.n_regionkey = b.n_regionkey""")
def q_tree_distance(spark, sf_dir):
    """Lists with different numbers of items, where the distance is the difference over the larger tree."""
    n = load(spark, sf_dir, "nation")
    a = n.select("n_regionkey", F.col("n_nationkey").alias("a"), _star(F.col("n_nationkey") % 7).alias("x"))
    b = n.select("n_regionkey", F.col("n_nationkey").alias("b"), _star(F.col("n_regionkey")).alias("y"))
    d, low = TC.tree_distance_col(F.col("x"), F.col("y")), TC.tree_lower_bound_col(F.col("x"), F.col("y"))
    return a.join(b, "n_regionkey").withColumn("d", d).select("a", "b", F.round("d", 6).alias("distance"), (low <= F.col("d") + 1e-9).alias("bound_holds"))


def _shelf(rows, each):
    """A list of ``rows`` lists of ``each`` items."""
    return F.concat(F.lit('["ul"'), F.repeat(F.concat(F.lit(',["li"'), F.repeat(F.lit(',["b"]'), each), F.lit("]")), rows), F.lit("]"))


@query("q_deep_trees", """
with t as (select n_nationkey as k, n_regionkey as r, cast(n_nationkey % 6 + 1 as int) as rows, cast(n_regionkey % 4 + 1 as int) as each from nation)
select a.k as a, b.k as b, round(abs(a.rows - b.rows) * (a.each + 1) / cast(greatest(a.rows, b.rows) * (a.each + 1) + 1 as double), 6) as ordered,
 round(abs(a.rows - b.rows) * (a.each + 1) / cast(greatest(a.rows, b.rows) * (a.each + 1) + 1 as double), 6) as topdown from t a join t b on a.r = b.r""")
def q_deep_trees(spark, sf_dir):
    """Lists of lists that differ in whole lists, where both variants of the tree distance are what is too many."""
    n = load(spark, sf_dir, "nation").select("n_regionkey", F.col("n_nationkey").alias("k"), _shelf((F.col("n_nationkey") % 6 + 1).cast("int"), (F.col("n_regionkey") % 4 + 1).cast("int")).alias("t"))
    b = n.select("n_regionkey", F.col("k").alias("b"), F.col("t").alias("u"))
    d = lambda v: F.round(TC.tree_distance_col(F.col("t"), F.col("u"), v), 6).alias(v)
    return n.withColumnRenamed("k", "a").join(b, "n_regionkey").select("a", "b", d("ordered"), d("topdown"))


@query("q_record_distance", f"""with {kernels.LINE_SQL}
select a.ok, a.i, round(0.2 * abs(a.i - b.i) / cast(greatest(a.i, b.i) + 1 as double) + 0.2 * (case when a.t = b.t then 0 else 1 end) + 0.2 * ({kernels.POS_SQL})
 + 0.2 * (case when least(a.f, a.s) = least(b.f, b.s) and greatest(a.f, a.s) = greatest(b.f, b.s) then 0 else 1 end), 6) as distance
from l a join l b on a.ok = b.ok and b.i = a.i + 1""")
def q_record_distance(spark, sf_dir):
    """Neighbouring order lines as records of one line, whose tree is a list as long as the line's number: all five terms."""
    w = W.partitionBy("ok").orderBy("i")
    x = kernels.lines(spark, sf_dir).select("ok", "i", F.array("line").alias("a"), F.concat(F.lit("["), _star(F.col("i")), F.lit("]")).alias("f"))
    x = x.withColumn("b", F.lead("a").over(w)).withColumn("g", F.lead("f").over(w)).where("b is not null")
    d = D.record_distance_col(F.col("a"), F.col("b"), forest=TC.forest_distance_col(F.col("f"), F.col("g")))
    return x.select("ok", "i", F.round(d, 6).alias("distance"))


@query("q_forest_distance", """
select n_nationkey, case when greatest(n_nationkey % 4, n_regionkey) = 0 then 0.0 else round(abs(n_nationkey % 4 - n_regionkey) / cast(greatest(n_nationkey % 4, n_regionkey) as double), 6) end as distance from nation""")
def q_forest_distance(spark, sf_dir):
    """Forests of equal one-node trees: the difference over the longer list."""
    many = lambda n: F.concat(F.lit("["), F.array_join(F.array_repeat(F.lit('["tr"]'), n.cast("int")), ","), F.lit("]"))
    return load(spark, sf_dir, "nation").select("n_nationkey", F.round(TC.forest_distance_col(many(F.col("n_nationkey") % 4), many(F.col("n_regionkey"))), 6).alias("distance"))


@query("q_tag_paths", """
select n_nationkey, 'HTML/BODY/TABLE/TR' as c_sig, n_nationkey + 1 as skips, round(abs(n_nationkey - n_regionkey) / cast(greatest(n_nationkey, n_regionkey) + 1 as double), 6) as distance from nation""")
def q_tag_paths(spark, sf_dir):
    """Paths in text form, made compact and compared."""
    path = lambda n: F.concat(F.lit("<HTML>C<HEAD>S<BODY>C<TABLE>C"), F.repeat(F.lit("<TR>S"), n), F.lit("<TR>C"))
    a, b = (P.compact_col(P.tag_path(path(F.col(c)))) for c in ("n_nationkey", "n_regionkey"))
    total = F.aggregate(P.skips(F.col("a")), F.lit(0), lambda s, v: s + v)
    t = load(spark, sf_dir, "nation").select("n_nationkey", a.alias("a"), b.alias("b"))
    return t.select("n_nationkey", P.signature(F.col("a")).alias("c_sig"), total.alias("skips"), F.round(P.path_distance_col(F.col("a"), F.col("b")), 6).alias("distance"))


@query("q_repeated_patterns", """
with l as (select conv_id, turn, role, row_number() over (partition by conv_id order by turn, role, text) as i from conversations where conv_id is not null),
p as (select conv_id, 1 as len, role as pattern from l union all
 select a.conv_id, 2, a.role || ',' || b.role from l a join l b on a.conv_id = b.conv_id and b.i = a.i + 1 union all
 select a.conv_id, 3, a.role || ',' || b.role || ',' || c.role from l a join l b on a.conv_id = b.conv_id and b.i = a.i + 1 join l c on a.conv_id = c.conv_id and c.i = a.i + 2)
select conv_id, cast(len as int) as len, pattern, count(*) as n from p group by 1, 2, 3 having count(*) >= 2""")
def q_repeated_patterns(spark, sf_dir):
    """Sequences of up to three roles that a conversation has at least twice."""
    w = W.partitionBy("conv_id").orderBy("turn", "role", "text")
    c = load(spark, sf_dir, "conversations").where("conv_id is not null").select("conv_id", F.row_number().over(w).alias("i"), "role")
    return patterns.pattern_counts(c, ["conv_id"], "i", "role", 2, 3)


@query("q_udaf_cohesion", ORACLES["q_cohesion"])
def q_udaf_cohesion(spark, sf_dir):
    """The cohesion of each section by a grouped-aggregate function over its records' diversities."""
    r = kernels.keyed_records(spark, sf_dir).select("ck", D.record_diversity(F.col("record")).alias("diversity"))
    each = r.join(kernels.measures(spark, sf_dir).select("ck", "inter"), "ck")

    @F.pandas_udf("double")
    def cohesion(diversity: pd.Series, inter: pd.Series) -> float:
        return float(diversity.mean() / (1 + inter.iloc[0]))

    return each.groupBy("ck").agg(cohesion("diversity", "inter").alias("cohesion")).select("ck", F.round("cohesion", 6).alias("cohesion"))


@query("q_sample_by")
def q_sample_by(spark, sf_dir):
    """A seeded share of the documents of two languages."""
    return load(spark, sf_dir, "documents").sampleBy("lang", {"en": 0.1, "fr": 0.5}, seed=7).groupBy("lang").count()


@query("q_sections_json")
def q_sections_json(spark, sf_dir):
    """Each page's sections with their records as one JSON text."""
    x = X.extracted(spark, sf_dir)
    rec = F.struct("record_no", "title", "href")
    s = x.groupBy("engine", "query", "section_no", "label").agg(F.array_sort(F.collect_list(rec)).alias("records"))
    p = s.groupBy("engine", "query").agg(F.array_sort(F.collect_list(F.struct("section_no", "label", "records"))).alias("sections"))
    return p.select("engine", "query", F.to_json("sections").alias("sections"))


@query("q_sinks", """
select 'json' as sink, count(*) as n, count(distinct p_partkey) as keys from part union all select 'text', count(*), count(distinct p_partkey) from part
union all select 'partitioned', count(*), count(distinct p_partkey) from part union all select 'bucketed', count(*), count(distinct p_partkey) from part""")
def q_sinks(spark, sf_dir):
    """Parts written as JSON, text, partitioned and bucketed Parquet, and counted as read back."""
    p = load(spark, sf_dir, "part")
    at = {k: new_path(spark, k) for k in ("json", "text", "partitioned", "bucketed")}
    p.write.json(at["json"])
    p.select(F.concat_ws("\t", "p_partkey", "p_name")).write.text(at["text"])
    p.repartition("p_type").write.partitionBy("p_type").parquet(at["partitioned"])
    name = "t_" + at["bucketed"].rsplit("-", 1)[1]
    p.write.bucketBy(8, "p_partkey").sortBy("p_partkey").option("path", at["bucketed"]).saveAsTable(name)
    buckets = len({r["f"] for r in spark.table(name).select(F.regexp_extract(F.input_file_name(), r"_(\d{5})\.c000", 1).alias("f")).distinct().collect()})
    spark.sql(f"drop table {name}")  # its files stay: they were written to a path of ours
    if not 1 <= buckets <= 8:
        raise ValueError(f"{buckets} buckets")
    back = {
        "json": spark.read.schema(p.schema).json(at["json"]).select("p_partkey"),
        "text": spark.read.text(at["text"]).select(F.split("value", "\t")[0].cast("long").alias("p_partkey")),
        "partitioned": spark.read.parquet(at["partitioned"]).select("p_partkey"), "bucketed": spark.read.parquet(at["bucketed"]).select("p_partkey"),
    }
    out = None
    for k, d in back.items():
        d = d.agg(F.count("*").alias("n"), F.countDistinct("p_partkey").alias("keys")).select(F.lit(k).alias("sink"), "n", "keys")
        out = d if out is None else out.unionByName(d)
    return out


SOURCES = ("json", "text", "html files")


@query("q_sources", " union all ".join(f"select '{x}' as source, count(*) as n, sum(strlen(html)) as bytes, count(distinct html) as pages from pages where html is not null" for x in SOURCES))
def q_sources(spark, sf_dir):
    """Pages as JSON, as one text separated by zero bytes, and as an archive of html files, each read back by its source."""
    p = load(spark, sf_dir, "pages").where("html is not null").select("page_id", "html")
    at = {k: new_path(spark, k.replace(" ", "-")) for k in SOURCES}
    p.write.json(at["json"])
    end = p.select("html").write.option("lineSep", "\0")
    end.text(at["text"])
    end.option("maxRecordsPerFile", 1).text(at["html files"])
    back = {
        "json": spark.read.schema(p.schema).json(at["json"]).select("html"),
        "text": spark.read.option("lineSep", "\0").text(at["text"]).select(F.col("value").alias("html")),
        "html files": read_html(spark, at["html files"], "part-*").select(F.rtrim("html", F.lit("\0")).alias("html")),
    }
    out = None
    for k, d in back.items():
        d = d.agg(F.count("*").alias("n"), F.sum(F.octet_length("html")).alias("bytes"), F.countDistinct("html").alias("pages")).select(F.lit(k).alias("source"), "n", "bytes", "pages")
        out = d if out is None else out.unionByName(d)
    return out


@query("bl_brute_force")
def bl_brute_force(spark, sf_dir):
    """Sections of up to ten lines on sample pages: how often the chosen partition is as cohesive as the best of all."""
    c = Config()

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = []
        ps = [Page(r.page_id, r.html, list(r.query_terms), c) for r in pdf.sort_values("page_id").itertuples()]
        marks = M.marker_lines(ps, c)
        for p in ps:
            for s in M.marker_sections(p, marks[p.id]):
                best = partition.exhaustive(p, s.lo, s.hi)
                if best:
                    rows.append((pdf["engine"].iloc[0], p.id, s.lo, p.cohesion(partition.choose(p, s.lo, s.hi)[0]), best[1]))
        return pd.DataFrame(rows, columns=["engine", "page_id", "lo", "chosen", "best"])

    r = pipeline.by_engine(X.pages(spark, sf_dir).where("split = 'sample'")).groupBy("engine").applyInPandas(run, "engine string, page_id long, lo int, chosen double, best double")
    return r.agg(F.count("*").alias("sections"), F.sum((F.col("chosen") >= F.col("best") - 1e-9).cast("long")).alias("best_found"), F.round(F.avg(F.col("chosen") / F.greatest("best", F.lit(1e-12))), 6).alias("share_of_best"))


def _variant(name: str, **changes) -> None:
    @query(name)
    def run(spark, sf_dir):
        return X.sections_table(spark, sf_dir, Config(**changes)).withColumn("variant", F.lit(name))


_variant("v_pairing_ring", pairing="ring")
_variant("v_pairing_anchor", pairing="anchor")
_variant("v_pattern_type_only", pattern_key="type")
_variant("v_topdown_trees", tree="topdown")
_variant("v_graded_attrs", attr_graded=True)
_variant("v_keep_cliques", clique_overlap="keep")
_variant("v_strict_partial", partial_rule="strict")
_variant("v_join_across", join_across_markers=True)
_variant("v_shared_rights", family_rights="shared")


@query("wl_parameter_w")
def wl_parameter_w(spark, sf_dir):
    """The section table's totals as the distance threshold moves."""
    out = None
    for w in (1.0, 1.8, 3.0):
        t = X.sections_table(spark, sf_dir, Config(w=w)).where("split = 'Total'").withColumn("w", F.lit(w))
        out = t if out is None else out.unionByName(t)
    return out


@query("wl_cost")
def wl_cost(spark, sf_dir):
    """Candidate line pairs, mutual matches, record pairs compared and tree distances computed or spared by their lower
    bound, section matches and cliques over the sample pages."""
    p = X.pages(spark, sf_dir).where("split = 'sample'")
    pairs = M.match_pairs(pipeline.render_lines(p))
    marks = M.tentative_markers(pairs)
    m = pipeline.induce(p).agg(F.sum("edges").alias("edges"), F.sum("cliques").alias("cliques"), F.sum("n_rules").alias("rules"), F.sum("n_families").alias("families"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        treedist.reset_cost()
        ps = [Page(r.page_id, r.html, list(r.query_terms)) for r in pdf.sort_values("page_id").itertuples()]
        induce.induce_pages(ps)
        return pd.DataFrame([(sum(len(q._near) for q in ps), sum(len(q._inter) for q in ps), *(treedist.COST[k] for k in ("forests", "trees", "spared")))], columns=["record_pairs", "partitions", "forests", "trees", "spared"])

    names = ["record_pairs", "partitions", "forests", "trees", "spared"]
    work = pipeline.by_engine(p).groupBy("engine").applyInPandas(run, ", ".join(f"{n} long" for n in names)).agg(*[F.sum(n).alias(n) for n in names])
    a = pairs.agg(F.count("*").alias("candidate_pairs"))
    b = marks.agg(F.count("*").alias("marker_lines"), F.sum("votes").alias("votes"))
    rows = a
    for more in (b, m, work):
        rows = rows.unionByName(more, allowMissingColumns=True)
    return rows.agg(*[F.max(x).alias(x) for x in rows.columns])
