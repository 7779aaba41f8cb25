"""The experiment corpus: result pages of 119 engines made from ``part``, and what is true of them.

Engines below 38 show several sections, the others one; each answers ten queries, of which the first five are samples.
Markup, number of lines a record and the sections shown vary by engine and query; all of it is string expressions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F

ENGINES, MULTI, QUERIES, SAMPLES = 119, 38, 10, 5


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def letters(c: Column) -> Column:
    """Digits as letters, so that cleaning leaves them alone."""
    return F.translate(c.cast("string"), "0123456789", "abcdefghij")


def results(spark: SparkSession, sf_dir: str, engines: int = ENGINES) -> DataFrame:
    """engine, query, t, multi, cap, total (results found), no, p_partkey and the strings of each record shown."""
    part = table(spark, sf_dir, "part")
    types = part.select("p_type").distinct().withColumn("t", F.row_number().over(W.orderBy("p_type")) - 1)  # six values
    brand = F.regexp_extract("p_brand", r"(\d+)", 1).cast("int")
    p = part.join(F.broadcast(types), "p_type").select("p_partkey", "p_name", "p_brand", "p_type", "p_retailprice", "t", (brand % 5).alias("b"), (F.col("p_size") % QUERIES).alias("query"))
    # ranks are the same for every engine of a residue, so they are taken once, and only what a page can show is joined
    each = W.partitionBy("b", "query", "t")
    whole = W.partitionBy("b", "query")
    p = p.withColumn("no_t", F.row_number().over(each.orderBy("p_partkey"))).withColumn("all_t", F.count("*").over(each))
    p = p.withColumn("no_1", F.row_number().over(whole.orderBy("p_partkey"))).withColumn("all_1", F.count("*").over(whole))
    p = p.where("no_t <= 8 or no_1 <= 8")
    e = spark.range(engines).select(F.col("id").cast("int").alias("engine")).withColumn("b", F.col("engine") % 5).withColumn("multi", F.col("engine") < MULTI).withColumn("cap", 5 + F.col("engine") % 4)
    r = p.join(F.broadcast(e), "b")
    r = r.withColumn("no", F.when(F.col("multi"), F.col("no_t")).otherwise(F.col("no_1"))).withColumn("total", F.when(F.col("multi"), F.col("all_t")).otherwise(F.col("all_1"))).where("no <= cap")
    shut = (7 * F.col("engine") + 3 * F.col("query") + F.col("t")) % 5 == 0
    late = (F.col("engine") % 3 == 0) & (F.col("t") == F.col("engine") % 6) & (F.col("query") < SAMPLES)
    r = r.where(~F.col("multi") | ~(shut | late))
    key = letters(F.col("p_partkey"))
    return r.select(
        "engine", "query", F.when(F.col("multi"), F.col("t")).otherwise(0).alias("t"), "multi", "cap", "total", F.col("no").alias("no"), "p_partkey",
        F.when(F.col("multi"), F.col("p_type")).alias("header"), F.concat_ws(" ", "p_name", key).alias("title"),
        F.concat_ws(" ", key, letters(F.col("p_brand"))).alias("snippet"),
        F.when(F.col("engine") % 5 == 0, F.concat(F.lit("Price $"), F.col("p_retailprice").cast("decimal(12,2)").cast("string"))).alias("price"),
    )


def gold_records(spark: SparkSession, sf_dir: str, engines: int = ENGINES) -> DataFrame:
    """engine, query, section_ix, record_no, p_partkey, title, content."""
    r = results(spark, sf_dir, engines)
    ix = F.dense_rank().over(W.partitionBy("engine", "query").orderBy("t")) - 1
    return r.select("engine", "query", ix.alias("section_ix"), (F.col("no") - 1).alias("record_no"), "p_partkey", "title", F.concat_ws(" ", "title", "snippet", "price").alias("content"))


def gold_sections(spark: SparkSession, sf_dir: str, engines: int = ENGINES) -> DataFrame:
    """engine, query, section_ix, header, n_records."""
    s = results(spark, sf_dir, engines).groupBy("engine", "query", "t").agg(F.max("header").alias("header"), F.count("*").alias("n_records"))
    return s.select("engine", "query", (F.row_number().over(W.partitionBy("engine", "query").orderBy("t")) - 1).alias("section_ix"), "header", "n_records")


def _concat(*parts) -> Column:
    return F.concat(*[F.lit(p) if isinstance(p, str) else p for p in parts])


def gallery(spark: SparkSession, sf_dir: str, engines: int = ENGINES) -> DataFrame:
    """engine, query, page_id, split, multi, query_terms, html."""
    r = results(spark, sf_dir, engines)
    base, t = F.col("engine") % 6, F.col("t")
    mixed = F.col("multi") & (F.col("engine") % 4 == 1)
    r = r.withColumn("kind", F.when(mixed & (t % 2 == 1), (base + 1) % 6).otherwise(base)).withColumn("mixed", mixed)
    a = _concat('<a href="/item/', letters(F.col("p_partkey")), '">', F.col("title"), "</a>")
    opt = lambda before, after="": F.when(F.col("price").isNotNull(), _concat(before, F.col("price"), after)).otherwise("")
    s, br = F.col("snippet"), "<br>"
    cell = _concat("<tr><td>", a, br, s, opt(br), "</td></tr>")
    record = (
        F.when(F.col("kind").isin(0, 4), cell)
        .when(F.col("kind") == 1, _concat("<li>", a, br, s, opt(br), "</li>"))
        .when(F.col("kind") == 2, _concat('<div class="r">', a, '<div class="s">', s, "</div>", opt('<div class="c">', "</div>"), "</div>"))
        .when(F.col("kind") == 3, _concat("<dt>", a, "</dt><dd>", s, "</dd>", opt("<dd>", "</dd>")))
        .otherwise(_concat("<p>", a, "</p><p>", s, "</p>", opt("<p>", "</p>")))
    )
    sec = r.groupBy("engine", "query", "t", "kind", "mixed", "multi", "cap").agg(
        F.max("header").alias("header"), F.max("total").alias("total"),
        F.concat_ws("", F.transform(F.array_sort(F.collect_list(F.struct("no", record.alias("h")))), lambda x: x["h"])).alias("body"),
    )  # at most eight records a section
    title = F.coalesce(F.col("header"), F.lit(""))
    rows = F.col("kind").isin(0, 4)
    link = _concat('<a href="/more/', F.col("t").cast("string"), '">More ', title, " results</a>")
    more = F.when(F.col("total") <= F.col("cap"), "").when(rows, _concat("<tr><td>", link, "</td></tr>")).otherwise(_concat('<div class="more">', link, "</div>"))
    head = F.when(~F.col("multi"), "").when(F.col("kind") == 0, _concat("<tr><td><b>", title, "</b></td></tr>")).when(F.col("kind") == 4, _concat("<tr><th>", title, "</th></tr>")).otherwise(_concat("<h3>", title, "</h3>"))
    body = F.col("body")
    k = F.col("kind")
    html = (
        F.when((k == 0) & ~F.col("mixed"), _concat(head, body, more))
        .when(rows, _concat('<table class="res">', head, body, more, "</table>"))
        .when(k == 1, _concat(head, "<ul>", body, "</ul>", more))
        .when(k == 2, _concat('<div class="sec">', head, body, more, "</div>"))
        .when(k == 3, _concat(head, "<dl>", body, "</dl>", more))
        .otherwise(_concat(head, body, more))
    )
    sec = sec.withColumn("h", html)
    page = sec.groupBy("engine", "query").agg(F.sum("total").alias("found"), F.concat_ws("", F.transform(F.array_sort(F.collect_list(F.struct("t", "h"))), lambda x: x["h"])).alias("secs"))
    every = spark.range(engines).select(F.col("id").cast("int").alias("engine")).crossJoin(F.broadcast(spark.range(QUERIES).select(F.col("id").cast("int").alias("query"))))  # the list of pages
    page = every.join(page, ["engine", "query"], "left").withColumn("secs", F.coalesce("secs", F.lit(""))).withColumn("found", F.coalesce("found", F.lit(0)))
    wrap = (F.col("engine") % 6 == 0) & ~((F.col("engine") < MULTI) & (F.col("engine") % 4 == 1))
    inner = F.when(wrap, _concat('<table class="res">', F.col("secs"), "</table>")).otherwise(F.col("secs"))
    return _pages(page, inner)


def _pages(page: DataFrame, inner: Column) -> DataFrame:
    """Whole pages around the results, with what all pages of an engine have; page has engine, query, found."""
    term = F.concat(F.lit("query"), letters(F.col("query")))
    name = F.concat(F.lit("Site"), letters(F.col("engine")))
    html = _concat(
        "<html><head><title>", name, "</title><script>var x = '</p>';</script></head><body>",
        '<ul class="nav"><li><a href="/">', name, ' home</a></li><li><a href="/adv">Advanced search</a></li><li><a href="/help">Help desk</a></li></ul>',
        '<div class="stat">Found ', F.col("found").cast("string"), " matches for <b>", term, "</b></div>", inner,
        '<div class="foot">Copyright ', name, '</div><div class="foot"><a href="/terms">Terms of use</a></div></body></html>',
    )
    return page.select("engine", "query", (F.col("engine") * QUERIES + F.col("query")).cast("long").alias("page_id"), F.when(F.col("query") < SAMPLES, "sample").otherwise("test").alias("split"), (F.col("engine") < MULTI).alias("multi"), F.array(term).alias("query_terms"), html.alias("html"))


#: Engines that show their results as a grid, so many to a row; they show an even number, so that rows are full.
GRID, GRID_COLUMNS = range(MULTI + 1, MULTI + 41, 2), 2


def grid_gallery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as of :func:`gallery` of the engines in GRID, with records as the cells of a table: its rows look like records
    and hold several."""
    r = results(spark, sf_dir).where(F.col("engine").isin(list(GRID)))
    cell = _concat('<td><a href="/item/', letters(F.col("p_partkey")), '">', F.col("title"), "</a><br>", F.col("snippet"), F.when(F.col("price").isNotNull(), _concat("<br>", F.col("price"))).otherwise(""), "</td>")
    rows = r.groupBy("engine", "query", F.floor((F.col("no") - 1) / GRID_COLUMNS).alias("row")).agg(F.max("total").alias("total"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("no", cell.alias("h")))), lambda x: x["h"]), "").alias("h"))
    page = rows.groupBy("engine", "query").agg(F.max("total").alias("found"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("row", "h"))), lambda x: F.concat(F.lit("<tr>"), x["h"], F.lit("</tr>"))), "").alias("body"))
    return _pages(page, _concat('<h3>Results</h3><table class="grid">', F.col("body"), "</table>"))
