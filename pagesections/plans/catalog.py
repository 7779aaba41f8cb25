"""All queries and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from . import experiments, kernels, more_queries, page_queries, pipeline, relational, workloads  # noqa: F401
from ..streaming import queries as _streams  # noqa: F401
from .registry import ORACLES, QUERIES


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict:
    return dict(ORACLES)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Models of all engines from their sample pages, used on their other pages."""
    pages = workloads.gallery(spark, sf_dir).withColumn("engine", F.col("engine").cast("string"))
    return pipeline.extract(pages.where("split = 'test'"), pipeline.induce(pages.where("split = 'sample'")))
