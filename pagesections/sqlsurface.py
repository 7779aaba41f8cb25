"""The engine's functions and tables for SQL users: ``register(spark)`` and then plain SELECTs."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession, functions as F, types as T

from .config import Config
from .functions import treedist as TD
from .operators import induce as I
from .operators import rules as R
from .operators.page import Page, clean_text


def register(spark: SparkSession, c: Config = Config()) -> None:
    """Adds clean_line, path_skip_distance, line_position_distance, tree_distance, forest_distance, and the table
    functions html_lines(html) and extract_sections(html, model)."""
    spark.sql("create or replace temporary function clean_line(t string) returns string return trim(regexp_replace(regexp_replace(t, '[0-9]+', ''), '\\\\s+', ' '))")
    spark.sql(f"create or replace temporary function line_position_distance(a int, b int) returns double return least(1.0D, {c.k}D * log1p(abs(a - b)))")
    spark.sql("""create or replace temporary function path_skip_distance(a array<int>, b array<int>) returns double return
      coalesce(aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0, (s, v) -> s + v) / nullif(greatest(aggregate(a, 0, (s, v) -> s + v), aggregate(b, 0, (s, v) -> s + v)), 0), 0.0D)""")

    def tree(text: str) -> tuple:
        def make(x):
            return x[0], tuple(make(k) for k in x[1:])

        return make(json.loads(text))

    @F.arrow_udf("double")
    def tree_distance(a, b):
        import pyarrow as pa

        return pa.array([None if x is None or y is None else TD.tree_distance(tree(x), tree(y), c.tree) for x, y in zip(a.to_pylist(), b.to_pylist())], pa.float64())

    @F.arrow_udf("double")
    def forest_distance(a, b):
        import pyarrow as pa

        def trees(t):
            return tuple(tree(json.dumps(x)) for x in json.loads(t))

        return pa.array([None if x is None or y is None else TD.forest_distance(trees(x), trees(y), c.tree) if x != y else 0.0 for x, y in zip(a.to_pylist(), b.to_pylist())], pa.float64())

    spark.udf.register("tree_distance", tree_distance)
    spark.udf.register("forest_distance", forest_distance)

    @F.udtf(returnType="line_no int, type_code int, x int, text string, clean string, path string")
    class HtmlLines:
        def eval(self, html: str):
            p = Page(0, html, (), c)
            for x, clean in zip(p.lines, p.clean):
                yield x.no, x.type, x.x, x.text, clean, x.signature

    @F.udtf(returnType="section_no int, label string, record_no int, lo int, hi int, title string, href string, snippet string")
    class ExtractSections:
        def eval(self, html: str, model: str):
            p = Page(0, html, (), c)
            yield from I.as_rows(p, R.extract(p, json.loads(model)))

    spark.udtf.register("html_lines", HtmlLines)
    spark.udtf.register("extract_sections", ExtractSections)


def line_count_udaf():
    """A grouped-aggregate UDF: cohesion of a section from its records' diversities and their inter-record distance."""

    @F.pandas_udf(T.DoubleType())
    def cohesion_of(diversity, inter) -> float:
        return float(diversity.mean() / (1 + inter.iloc[0]))

    return cohesion_of


__all__ = ["clean_text", "line_count_udaf", "register"]
