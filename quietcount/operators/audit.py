"""Empirical check of privacy: how far the chances of events differ between neighbouring databases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def privacy_audit(events: DataFrame, other: DataFrame, runs: int, least: int = 50) -> DataFrame:
    """(event, n, n_other, log_ratio) of events, one a run, that either database shows at least `least` times.

    An event that only one of them ever shows has an infinite ratio.
    """
    count = lambda df, name: df.groupBy("event").agg(F.count(F.lit(1)).alias(name))
    both = count(events, "n").join(count(other, "n_other"), "event", "full").select("event", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("n_other", F.lit(0)).alias("n_other"))
    seen = both.filter((F.col("n") >= least) | (F.col("n_other") >= least))
    ratio = F.when((F.col("n") == 0) | (F.col("n_other") == 0), F.lit(float("inf"))).otherwise(F.abs(F.ln(F.col("n") / F.col("n_other"))))
    return seen.withColumn("log_ratio", ratio).withColumn("slack", F.lit(4.0) / F.sqrt(F.greatest(F.lit(1), F.least("n", "n_other"))))


def grouping_events(groups: DataFrame) -> DataFrame:
    """(run, event): the strategy of each run as a text."""
    sets = groups.groupBy("run", "grp").agg(F.array_join(F.array_sort(F.collect_list(F.col("col_idx"))).cast("array<string>"), ",").alias("s"))
    return sets.groupBy("run").agg(F.array_join(F.array_sort(F.collect_list("s")), ";").alias("event"))


def value_events(released: DataFrame, col_idx: int, width: float) -> DataFrame:
    """(run, event): the bin in which a column's released value falls."""
    return released.filter(F.col("col_idx") == col_idx).select("run", F.floor(F.col("released") / F.lit(float(width))).cast("string").alias("event"))
