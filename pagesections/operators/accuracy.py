"""How many sections and records an extraction gets right."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from ..config import Config

KEYS = ["engine", "query"]


def align(found: DataFrame, gold: DataFrame) -> DataFrame:
    """engine, query, section_ix, section_no, shared, n_gold, n_found: extracted and true sections of a page, one to
    one, those that share most records first.  Both have engine, query and content; found has section_no, gold
    section_ix; a section without a partner has null on the other side."""
    n_found = found.groupBy(*KEYS, "section_no").agg(F.count("*").alias("n_found"))
    n_gold = gold.groupBy(*KEYS, "section_ix").agg(F.count("*").alias("n_gold"))
    met = found.select(*KEYS, "section_no", "content").distinct().join(gold.select(*KEYS, "section_ix", "content").distinct(), [*KEYS, "content"]).groupBy(*KEYS, "section_no", "section_ix").agg(F.count("*").alias("shared"))
    a = W.partitionBy(*KEYS, "section_no").orderBy(F.desc("shared"), "section_ix")
    b = W.partitionBy(*KEYS, "section_ix").orderBy(F.desc("shared"), "section_no")
    pair = met.withColumn("_a", F.row_number().over(a)).withColumn("_b", F.row_number().over(b)).where("_a = 1 and _b = 1").drop("_a", "_b")
    return n_gold.join(pair, [*KEYS, "section_ix"], "left").join(n_found, [*KEYS, "section_no"], "full_outer")


def align_cells(cells: DataFrame) -> DataFrame:
    """What align gives, where each record's true section is known: cells has engine, query, section_ix, section_no (one
    row each), shared, the records that both have, and missed, those of section_ix that section_no should have but
    hasn't.  All by windows within a page, so a table dealt by page is not dealt again.  Nulls have no partner."""
    named = F.lit(True)
    for k in (*KEYS, "section_ix", "section_no"):
        named = named & F.col(k).isNotNull()
    no, ix = W.partitionBy(*KEYS, "section_no"), W.partitionBy(*KEYS, "section_ix")
    c = cells.withColumn("n_found", F.sum("shared").over(no)).withColumn("_a", F.row_number().over(no.orderBy(F.desc("shared"), "section_ix")))
    c = c.withColumn("n_gold", F.sum(F.col("shared") + F.col("missed")).over(ix)).withColumn("_b", F.row_number().over(ix.orderBy(F.desc("shared"), "section_no")))
    c = c.withColumn("_pair", named & (F.col("shared") > 0) & (F.col("_a") == 1) & (F.col("_b") == 1))
    c = c.withColumn("_met_ix", F.max("_pair").over(ix)).withColumn("_met_no", F.max("_pair").over(no))
    side = lambda n_gold, n_found, *keep: F.struct(*[(F.col(k) if k in keep else F.lit(None).cast(t)).alias(k) for k, t in cells.select("section_no", "section_ix", "shared").dtypes], n_gold.alias("n_gold"), n_found.alias("n_found"))
    none = F.lit(None).cast("long")
    rows = F.array(
        F.when(F.col("_pair"), side(F.col("n_gold"), F.col("n_found"), "section_no", "section_ix", "shared")),
        F.when((F.col("_b") == 1) & ~F.col("_met_ix"), side(F.col("n_gold"), none, "section_ix")),
        F.when((F.col("_a") == 1) & ~F.col("_met_no") & (F.col("n_found") > 0), side(none, F.col("n_found"), "section_no")),
    )
    return c.select(*KEYS, F.explode(F.filter(rows, lambda r: r.isNotNull())).alias("_r")).select(*KEYS, "_r.*")


def verdicts(aligned: DataFrame, c: Config = Config()) -> DataFrame:
    """Adds perfect and partial: all records and no other; more than a share of them, by c.partial_rule only if some
    are missing ('strict') or also if others are there ('lenient')."""
    whole = (F.col("shared") == F.col("n_gold")) & (F.col("n_found") == F.col("n_gold"))
    most = F.col("shared") > c.partial * F.col("n_gold")
    if c.partial_rule == "strict":
        most = most & (F.col("shared") < F.col("n_gold"))
    return aligned.withColumn("perfect", F.coalesce(whole, F.lit(False))).withColumn("part", F.coalesce(most & ~whole, F.lit(False)))


def percent(a: Column, b: Column) -> Column:
    return F.round(F.when(b > 0, 100.0 * a / b).otherwise(F.lit(None)), 6)


def section_table(judged: DataFrame, split: Column) -> DataFrame:
    """split ('Total' for both), actual, extracted, perfect, partial and the four percentages."""
    one = lambda c: F.sum(c.cast("long"))
    rows = judged.withColumn("split", split).rollup("split").agg(
        one(F.col("n_gold").isNotNull()).alias("actual"), one(F.col("n_found").isNotNull()).alias("extracted"), one(F.col("perfect")).alias("perfect"), one(F.col("part")).alias("partial"), F.grouping("split").alias("_g"),
    )
    return rates(rows.withColumn("split", F.when(F.col("_g") == 1, "Total").otherwise(F.col("split"))).drop("_g"))


def rates(counts: DataFrame) -> DataFrame:
    both = F.col("perfect") + F.col("partial")
    return counts.withColumns({
        "recall_perfect": percent(F.col("perfect"), F.col("actual")), "recall_total": percent(both, F.col("actual")),
        "precision_perfect": percent(F.col("perfect"), F.col("extracted")), "precision_total": percent(both, F.col("extracted")),
    })


def record_table(judged: DataFrame, split: Column) -> DataFrame:
    """split, actual, extracted and correct records in sections that are perfect or partly right; recall, precision."""
    rows = judged.where(F.col("perfect") | F.col("part")).withColumn("split", split).rollup("split").agg(F.sum("n_gold").alias("actual"), F.sum("n_found").alias("extracted"), F.sum("shared").alias("correct"), F.grouping("split").alias("_g"))
    rows = rows.withColumn("split", F.when(F.col("_g") == 1, "Total").otherwise(F.col("split"))).drop("_g")
    return record_rates(rows)


def record_rates(counts: DataFrame) -> DataFrame:
    return counts.withColumns({"recall": percent(F.col("correct"), F.col("actual")), "precision": percent(F.col("correct"), F.col("extracted"))})
