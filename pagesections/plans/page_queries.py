"""Queries over the raw pages and over documents as lines: cleaning, markers, segments, cases, false markers."""

from __future__ import annotations

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from ..config import VARIANTS, Config
from ..operators import markers as M
from ..operators import reconcile as RC
from ..sources import tables as T
from ..sources.scratch import kept
from . import pipeline
from .registry import query

#: Passages that a task holds at once.
PASSAGE_BYTES = 16 << 20
CLEAN_SQL = "trim(regexp_replace(regexp_replace({}, '\\d+', '', 'g'), '\\s+', ' ', 'g'), ' ')"
NAV_SQL = "array_to_string(regexp_extract_all(regexp_extract(html, '(?s)<nav[^>]*>(.*?)</nav>', 1), '<a[^>]*>([^<]*)</a>', 1), '|')"
#: Texts between tags, in order, without scripts: a page's tokens without a renderer.  The path of a text is the tag
#: before it, with how many tags and how many texts of that tag come before as skips.
TOKENS_SQL = f"""tk as (select page_id, {NAV_SQL} as engine, unnest(range(0, len(parts))) as n, unnest(parts) as part, unnest(list_prepend('', tags)) as tag from
    (select page_id, html, string_split_regex(h, '<[^>]*>') as parts, regexp_extract_all(h, '<[^>]*>') as tags from (select *, regexp_replace(html, '(?s)<script.*?</script>|<!--.*?-->', '', 'g') as h from pages where html is not null))),
  ln as (select engine, page_id, n, row_number() over (partition by page_id order by n) - 1 as line_no, {CLEAN_SQL.format('part')} as clean, sig, row_number() over (partition by page_id, sig order by n) as q, dense_rank() over (partition by engine order by page_id) as pn
    from (select *, lower(regexp_extract(tag, '^</?([a-zA-Z0-9]+)', 1)) as sig from tk) where trim(regexp_replace(part, '\\s+', ' ', 'g'), ' ') <> '')"""


def token_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """engine, page_id, line_no, clean, c_sig, skips of the texts between a page's tags."""
    p = T.load(spark, sf_dir, "pages").where("html is not null").withColumn("h", F.regexp_replace("html", r"(?s)<script.*?</script>|<!--.*?-->", ""))
    tags = F.concat(F.array(F.lit("")), F.regexp_extract_all("h", F.lit("<[^>]*>"), 0))
    t = p.select("page_id", T.nav_text(F.col("html")).alias("engine"), F.posexplode(F.arrays_zip(F.split("h", "<[^>]*>").alias("part"), tags.alias("tag"))).alias("n", "x"))
    t = t.select("page_id", "engine", "n", F.col("x.part").alias("part"), F.lower(F.regexp_extract("x.tag", "^</?([a-zA-Z0-9]+)", 1)).alias("c_sig")).where(F.trim(F.regexp_replace("part", r"\s+", " ")) != "")
    w = W.partitionBy("page_id").orderBy("n")
    q = F.row_number().over(W.partitionBy("page_id", "c_sig").orderBy("n"))
    return t.select("engine", "page_id", (F.row_number().over(w) - 1).alias("line_no"), M.clean_col(F.col("part")).alias("clean"), "c_sig", F.array(F.col("n"), q).alias("skips"))


@query("q_clean_lines", f"""
select doc_id, cast(n as int) as line_no, {CLEAN_SQL.format('line')} as clean from
  (select doc_id, unnest(range(0, len(string_split(text, chr(10))))) as n, unnest(string_split(text, chr(10))) as line from documents where text is not null)
where {CLEAN_SQL.format('line')} <> ''""")
def q_clean_lines(spark, sf_dir):
    d = T.load(spark, sf_dir, "documents").where("text is not null").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
    return d.select("doc_id", "line_no", M.clean_col(F.col("line")).alias("clean")).where("clean <> ''")


@query("q_nav_links", """
select page_id, cast(unnest(range(0, len(links))) as int) as n, unnest(links) as link
from (select page_id, regexp_extract_all(regexp_extract(html, '(?s)<nav[^>]*>(.*?)</nav>', 1), '<a[^>]*>([^<]*)</a>', 1) as links from pages)""")
def q_nav_links(spark, sf_dir):
    nav = F.regexp_extract("html", r"(?s)<nav[^>]*>(.*?)</nav>", 1)
    return T.load(spark, sf_dir, "pages").select("page_id", F.posexplode(F.regexp_extract_all(nav, F.lit(r"<a[^>]*>([^<]*)</a>"), 1)).alias("n", "link"))


@query("q_page_headings", "select page_id, regexp_extract(html, '<h1[^>]*>([^<]*)</h1>', 1) as heading, regexp_extract(html, '<title[^>]*>([^<]*)</title>', 1) as title from pages")
def q_page_headings(spark, sf_dir):
    return T.load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("html", "<h1[^>]*>([^<]*)</h1>", 1).alias("heading"), F.regexp_extract("html", "<title[^>]*>([^<]*)</title>", 1).alias("title"))


@query("q_template_engines", f"select sha256({NAV_SQL}) as engine, count(*) as n_pages, min(page_id) as first_page, count(distinct page_id % 60) as residues from pages group by 1")
def q_template_engines(spark, sf_dir):
    p = T.pages(spark, sf_dir)
    return p.groupBy("engine").agg(F.count("*").alias("n_pages"), F.min("page_id").alias("first_page"), F.countDistinct(F.col("page_id") % 60).alias("residues"))


@query("q_host_engines", "select lower(regexp_extract(url, '^[a-zA-Z]+://([^/:?#]+)', 1)) as engine, count(*) as n_pages from pages group by 1")
def q_host_engines(spark, sf_dir):
    return T.load(spark, sf_dir, "pages").groupBy(T.host(F.col("url")).alias("engine")).agg(F.count("*").alias("n_pages"))


@query("q_rendered_titles", "select page_id, trim(regexp_replace(replace(replace(replace(regexp_extract(html, '<h1[^>]*>([^<]*)</h1>', 1), '&quot;', '\"'), '&middot;', '·'), '&amp;', '&'), '\\s+', ' ', 'g'), ' ') as heading from pages")
def q_rendered_titles(spark, sf_dir):
    """The heading line of each rendered page."""
    lines = pipeline.render_lines(T.pages(spark, sf_dir, "host").withColumn("query_terms", F.array().cast("array<string>")))
    return lines.where("c_sig like '%/h1'").select("page_id", F.col("text").alias("heading"))


@query("q_line_types")
def q_line_types(spark, sf_dir):
    """How many lines of each type the rendered pages have, and how far right they begin."""
    lines = pipeline.render_lines(T.pages(spark, sf_dir))
    return lines.groupBy("type_code").agg(F.count("*").alias("n"), F.max("x").alias("max_x"), F.countDistinct("c_sig").alias("paths"))


def _markers(lines: DataFrame, c: Config = Config()) -> DataFrame:
    return M.tentative_markers(M.match_pairs(lines, c), c)


MARKER_SQL = f"""with {TOKENS_SQL},
  pr as (select a.engine, a.page_id as pa, a.line_no as la, b.page_id as pb, b.line_no as lb, (abs(a.n - b.n) + abs(a.q - b.q)) / cast(greatest(a.n + a.q, b.n + b.q) as double) as d
    from ln a join ln b on a.engine = b.engine and a.clean = b.clean and a.sig = b.sig and a.page_id < b.page_id where a.clean <> ''),
  rk as (select *, row_number() over (partition by engine, pa, pb, la order by d, abs(la - lb), lb) as ra, row_number() over (partition by engine, pa, pb, lb order by d, abs(la - lb), la) as rb from pr),
  best as (select * from rk where ra = 1 and rb = 1),
  mk as (select engine, page_id, line_no, count(*) as votes from (select engine, pa as page_id, la as line_no from best union all select engine, pb, lb from best) group by 1, 2, 3)"""
RING_SQL = MARKER_SQL.replace("where a.clean <> ''", "where a.clean <> '' and b.pn = a.pn + 1")


@query("q_marker_lines", f"{MARKER_SQL} select page_id, cast(line_no as int) as line_no, votes from mk")
def q_marker_lines(spark, sf_dir):
    """Each template's pages against all others of it, by the different places of their lines."""
    return M.marker_votes(token_lines(spark, sf_dir)).select("page_id", "line_no", "votes")


@query("q_one_way_markers", f"""{RING_SQL.replace('ra = 1 and rb = 1', 'ra = 1')} select page_id, cast(line_no as int) as line_no, votes from mk""")
def q_one_way_markers(spark, sf_dir):
    """One-directional best lines, each page against the next."""
    c = Config(one_way=True, pairing="ring")
    return _markers(token_lines(spark, sf_dir), c).select("page_id", "line_no", "votes")


@query("q_segments", f"""{RING_SQL},
  s as (select ln.engine, ln.page_id, ln.line_no, mk.line_no is not null as is_marker from ln left join mk on ln.page_id = mk.page_id and ln.line_no = mk.line_no and ln.engine = mk.engine),
  tn as (select *, coalesce(cast(is_marker <> lag(is_marker) over (partition by engine, page_id order by line_no) as int), 1) as turn from s),
  sg as (select *, sum(turn) over (partition by engine, page_id order by line_no) as segment from tn),
  rn as (select engine, page_id, segment, is_marker, cast(min(line_no) as int) as lo, cast(max(line_no) as int) as hi, count(*) as n_lines from sg group by 1, 2, 3, 4)
select page_id, is_marker, lo, hi, n_lines, lag(hi) over (partition by engine, page_id order by segment) as lbm, lead(lo) over (partition by engine, page_id order by segment) as rbm from rn""")
def q_segments(spark, sf_dir):
    """Runs of marker and of other lines with the lines next to them; each page is compared with the next, so the work
    follows the number of pages."""
    lines = token_lines(spark, sf_dir)
    return M.segments(lines, _markers(lines, Config(pairing="ring"))).select("page_id", "is_marker", "lo", "hi", "n_lines", "lbm", "rbm")


@query("q_page_pairs", f"""
with p as (select {NAV_SQL} as engine, page_id, row_number() over (partition by {NAV_SQL} order by page_id) as n from pages)
select a.page_id, b.page_id as other from p a join p b on a.engine = b.engine and b.n = a.n + 1""")
def q_page_pairs(spark, sf_dir):
    """Ring pairing of each template's pages."""
    p = T.load(spark, sf_dir, "pages").select(T.nav_text(F.col("html")).alias("engine"), "page_id")
    return M.page_pairs(p, "ring").select("page_id", "other")


@query("q_documents_repeats", f"""
with l as (select source, doc_id, {CLEAN_SQL.format('line')} as clean from (select source, doc_id, unnest(string_split(text, chr(10))) as line from documents where text is not null))
select source, clean, count(distinct doc_id) as n_docs, count(*) as n_lines from l where clean <> '' group by 1, 2 having count(distinct doc_id) >= 2""")
def q_documents_repeats(spark, sf_dir):
    """Lines that several documents of a source share, up to numbers: its boilerplate."""
    d = T.load(spark, sf_dir, "documents").where("text is not null").select("source", "doc_id", F.explode(F.split("text", "\n")).alias("line"))
    l = d.select("source", "doc_id", M.clean_col(F.col("line")).alias("clean")).where("clean <> ''")
    each = l.groupBy("source", "clean", "doc_id").agg(F.count("*").alias("n"))
    return each.groupBy("source", "clean").agg(F.count("*").alias("n_docs"), F.sum("n").alias("n_lines")).where("n_docs >= 2")


#: Line numbers of an order are below this.
LINES = 1_000_000
INTERVALS_SQL = """ps as (select l_orderkey as k, l_returnflag as ps_id, min(l_linenumber) as lo, max(l_linenumber) as hi from lineitem group by 1, 2),
ms as (select l_orderkey as k, l_linestatus as ms_id, min(l_linenumber) as lo, max(l_linenumber) as hi from lineitem where l_quantity > 5 group by 1, 2),
met as materialized (select ps.k, ps_id, ms_id, case when ps.lo = ms.lo and ps.hi = ms.hi then 'EXACT' when ps.lo <= ms.lo and ps.hi >= ms.hi then 'PS_COVERS' when ms.lo <= ps.lo and ms.hi >= ps.hi then 'MS_COVERS' else 'CROSSING' end as "case" from ps join ms on ps.k = ms.k and ps.lo <= ms.hi and ms.lo <= ps.hi)"""


@query("q_overlap_cases", f"""with {INTERVALS_SQL}
select * from met
union all select ps.k, ps.ps_id, null, 'DISJOINT' from ps left join (select distinct k, ps_id from met) m on m.k = ps.k and m.ps_id = ps.ps_id where m.k is null
union all select ms.k, null, ms.ms_id, 'DISJOINT' from ms left join (select distinct k, ms_id from met) m on m.k = ms.k and m.ms_id = ms.ms_id where m.k is null""")
def q_overlap_cases(spark, sf_dir):
    l = T.load(spark, sf_dir, "lineitem")
    span = [F.min("l_linenumber").alias("lo"), F.max("l_linenumber").alias("hi")]
    ps = l.groupBy(F.col("l_orderkey").alias("k"), F.col("l_returnflag").alias("ps_id")).agg(*span)
    ms = l.where("l_quantity > 5").groupBy(F.col("l_orderkey").alias("k"), F.col("l_linestatus").alias("ms_id")).agg(*span)
    return RC.classify(ps, ms, ["k"]).select("k", "ps_id", "ms_id", "case")


@query("q_false_markers", """
with o as (select o_custkey as page_id, o_orderkey as rec, o_orderstatus as section_id from orders),
l as (select o.page_id, o.section_id, o.rec, l_returnflag as clean from lineitem join o on l_orderkey = rec),
sz as (select page_id, section_id, count(distinct rec) as n from o group by 1, 2),
f as (select distinct l.page_id, clean from l join sz using (page_id, section_id) group by l.page_id, section_id, clean, n having count(distinct rec) = n)
select l.clean, count(*) as kept from l left join f on f.page_id = l.page_id and f.clean = l.clean where f.page_id is null group by 1""")
def q_false_markers(spark, sf_dir):
    """Flags as line texts, orders as records, a customer's orders of one status as a section: which lines stay markers."""
    o = T.load(spark, sf_dir, "orders").select(F.lit("all").alias("engine"), F.col("o_custkey").alias("page_id"), F.col("o_orderkey").alias("record_no"), F.col("o_orderstatus").alias("section_id"))
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_returnflag")  # an order's lines, few
    l = T.load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("record_no"), F.col("l_returnflag").alias("clean"), (F.col("l_orderkey") * LINES + F.row_number().over(w)).alias("line_no"))
    lines = l.join(o, "record_no").select("engine", "page_id", "line_no", "clean")
    records = o.withColumn("lo", F.col("record_no") * LINES).withColumn("hi", F.col("record_no") * LINES + LINES - 1)
    stay = M.drop_record_repeats(lines.select("engine", "page_id", "line_no"), lines, records)
    return stay.join(lines, ["engine", "page_id", "line_no"]).groupBy("clean").agg(F.count("*").alias("kept"))


@query("wl_benchmark_repeats", """
select b.item_id, count(*) as n_docs from benchmark b join documents d on contains(d.text, b.text) where length(b.text) > 0 group by 1""")
def wl_benchmark_repeats(spark, sf_dir):
    """Documents that hold a benchmark text whole, in one pass over the documents: nothing of them is shuffled but ids.

    The passages go with the tasks in batches of up to PASSAGE_BYTES, which is measured; each batch is one automaton
    that a text is run through once, so the work doesn't grow with the number of passages in a batch."""
    b = T.load(spark, sf_dir, "benchmark").where("length(text) > 0").select("item_id", F.col("text").alias("passage"))
    total = b.agg(F.sum(F.octet_length("passage"))).first()[0] or 0
    batches = -(-total // PASSAGE_BYTES) or 1
    b = kept(b.withColumn("_batch", F.pmod(F.xxhash64("passage"), F.lit(batches)).cast("int")), "passages")
    d = T.load(spark, sf_dir, "documents").where("text is not null").select("text")
    out = None
    for k in range(batches):
        found = _holding(d, b.where(F.col("_batch") == k))
        out = found if out is None else out.unionByName(found)
    return out.groupBy("item_id").agg(F.sum("n_docs").alias("n_docs"))


def _holding(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """item_id, n_docs: how many texts hold each of a batch of passages."""
    by: dict = {}
    for r in passages.collect():  # PASSAGE_BYTES
        by.setdefault(r["passage"], []).append(r["item_id"])
    words = sorted(by)

    def run(batches):
        tree = ahocorasick.Automaton()
        for i, w in enumerate(words):
            tree.add_word(w, i)
        tree.make_automaton()
        for batch in batches:
            count: dict = {}
            for t in batch.column(0):
                for i in {i for _, i in tree.iter(t.as_py())}:
                    count[i] = count.get(i, 0) + 1
            rows = [(item, n) for i, n in sorted(count.items()) for item in by[words[i]]]
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in rows], pa.int64()), pa.array([n for _, n in rows], pa.int64())], ["item_id", "n_docs"])

    if not words:
        return docs.sparkSession.createDataFrame([], "item_id long, n_docs long")
    return docs.mapInArrow(run, "item_id long, n_docs long").groupBy("item_id").agg(F.sum("n_docs").alias("n_docs"))


def _every_page(pages, c, *aggs):
    """engine, page_id and aggregates over the records of every page, by models of five sample pages an engine; pages
    without a section keep their row."""
    found = pipeline.Model.learn(pages, c).extract(pages, c).groupBy("engine", "page_id").agg(F.countDistinct("section_no").alias("n"), *aggs)
    return pages.select("engine", "page_id").join(found, ["engine", "page_id"], "left").withColumn("n_sections", F.coalesce("n", F.lit(0))).drop("n")


@query("wl_pages_templates")
def wl_pages_templates(spark, sf_dir):
    """Sections of all pages, a template's pages as one engine: what lies between the ad and the footer."""
    s = _every_page(T.pages(spark, sf_dir), Config(), F.count("*").alias("n_records"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    return s.select("engine", "page_id", "n_sections", F.coalesce("n_records", F.lit(0)).alias("n_records"), "lo", "hi")


@query("wl_pages_hosts")
def wl_pages_hosts(spark, sf_dir):
    """Segments between markers of all pages by host, whose pages come from different templates."""
    s = _every_page(T.pages(spark, sf_dir, "host"), Config().but(**VARIANTS["bl_markers_only"]))
    return s.select("engine", "page_id", "n_sections")


@query("wl_documents_lines", f"""
with l as (select source, doc_id, unnest(range(0, len(string_split(text, chr(10))))) as n, unnest(string_split(text, chr(10))) as line from documents where text is not null),
c as (select *, {CLEAN_SQL.format('line')} as clean from l),
m as (select source, clean from c where clean <> '' group by 1, 2 having count(distinct doc_id) >= 2)
select source, sum(case when m.clean is not null then 1 else 0 end) as marker_lines, count(*) as n_lines from c left join m using (source, clean) where c.clean <> '' group by 1""")
def wl_documents_lines(spark, sf_dir):
    """Plain text lines of a source: how many are shared by several of its documents."""
    d = T.load(spark, sf_dir, "documents").where("text is not null").select("source", "doc_id", F.explode(F.split("text", "\n")).alias("line"))
    l = d.select("source", "doc_id", M.clean_col(F.col("line")).alias("clean")).where("clean <> ''")
    each = l.groupBy("source", "clean", "doc_id").agg(F.count("*").alias("n")).groupBy("source", "clean").agg(F.count("*").alias("docs"), F.sum("n").alias("n"))
    return each.groupBy("source").agg(F.sum(F.when(F.col("docs") >= 2, F.col("n")).otherwise(0)).alias("marker_lines"), F.sum("n").alias("n_lines"))
