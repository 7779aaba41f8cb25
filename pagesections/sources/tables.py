"""Tables, engines of pages, and the choice of sample pages."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def host(url: Column) -> Column:
    return F.lower(F.try_parse_url(url, F.lit("HOST")))


def nav_text(html: Column) -> Column:
    """The navigation's link texts, joined: what pages of one template share."""
    nav = F.regexp_extract(html, r"(?s)<nav[^>]*>(.*?)</nav>", 1)
    return F.array_join(F.regexp_extract_all(nav, F.lit(r"<a[^>]*>([^<]*)</a>"), 1), "|")


def pages(spark: SparkSession, sf_dir: str, engine: str = "fingerprint") -> DataFrame:
    """engine, page_id, split, query_terms, html; engine is the host or the template's fingerprint, and the host is a
    dynamic term of its pages."""
    p = load(spark, sf_dir, "pages")
    key = host(F.col("url")) if engine == "host" else F.sha2(nav_text(F.col("html")), 256)
    return p.select(key.alias("engine"), "page_id", F.lit("sample").alias("split"), F.array(host(F.col("url"))).alias("query_terms"), "html")


def sample_pages(pages: DataFrame, n: int = 5, seed: int = 1) -> DataFrame:
    """The n pages of each engine with the least hash; html is read only for these.

    Ranks go over ids alone, and the planner cuts each task's rows to n an engine before the shuffle."""
    w = W.partitionBy("engine").orderBy(F.xxhash64(F.lit(seed), "page_id"), "page_id")
    ids = pages.select("engine", "page_id").withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= n)
    return pages.join(ids.select("engine", "page_id"), ["engine", "page_id"], "left_semi")
