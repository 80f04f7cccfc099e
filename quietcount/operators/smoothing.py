"""Averages of groups, their noise, and the way back to columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quietcount.functions.keyed import keyed_laplace


def group_average(counts: DataFrame, groups: DataFrame) -> DataFrame:
    """(run, grp, size, avg_cnt): mean true count of each group, over its true size; a size `w` of the groups stays."""
    by = ["run", "grp", *(["w"] if "w" in groups.columns else [])]
    return groups.join(counts, "col_idx").groupBy(*by).agg(F.count(F.lit(1)).alias("size"), F.avg("cnt").alias("avg_cnt"))


def perturb(averages: DataFrame, scale: Column | float, key: str = "42", purpose: str = "release") -> DataFrame:
    return averages.withColumn("noisy_avg", F.col("avg_cnt") + keyed_laplace(key, purpose, scale, F.col("run"), F.col("grp")))


def spread_back(groups: DataFrame, averages: DataFrame) -> DataFrame:
    """(run, col_idx, released): every column takes its group's noisy mean."""
    return groups.select("run", "col_idx", "grp").join(averages.select("run", "grp", "noisy_avg"), ["run", "grp"]).select("run", "col_idx", F.col("noisy_avg").alias("released"))


def smooth(counts: DataFrame, groups: DataFrame, scale: Column | float, key: str = "42") -> DataFrame:
    """(run, col_idx, released) of counts under groups.

    Means are partial aggregates that are joined back, so that no task holds a group, however wide it is.
    """
    return spread_back(groups, perturb(group_average(counts, groups), scale, key))


def postprocess(release: DataFrame, least: float | None = 0.0, most: float | None = None, whole: bool = False) -> DataFrame:
    """Clamp and round; reads the release only, so it costs no budget."""
    value = F.col("released")
    if least is not None:
        value = F.greatest(value, F.lit(float(least)))
    if most is not None:
        value = F.least(value, F.lit(float(most)))
    return release.withColumn("released", F.round(value) if whole else value)
