"""Accuracy of releases against true counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def errors(released: DataFrame, counts: DataFrame, n_rows: int, bound: float = 0.001, by: tuple[str, ...] = ("run",)) -> DataFrame:
    """mae, mre and l1 of every run.

    The relative error divides by the count, or by `bound` of the database's rows if that is more.
    """
    gap = F.abs(F.col("released") - F.col("cnt"))
    floor = F.greatest(F.col("cnt").cast("double"), F.lit(float(bound * n_rows)))
    return released.join(counts, "col_idx").groupBy(*by).agg(F.avg(gap).alias("mae"), F.avg(gap / floor).alias("mre"), F.sum(gap).alias("l1"))


def mean_errors(errors_: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return errors_.groupBy(*by).agg(*[F.avg(m).alias(m) for m in ("mae", "mre", "l1")])


def tuning_gap(real: DataFrame, chosen: DataFrame) -> DataFrame:
    """By run: the chosen size, the really best one, and by how much the real L1 of the first exceeds that of the second."""
    best = real.groupBy("run").agg(F.min_by("w", F.struct("l1", "w")).alias("best_w"), F.min("l1").alias("best_l1"))
    mine = chosen.join(real, ["run", "w"]).select("run", F.col("w").alias("chosen_w"), F.col("l1").alias("chosen_l1"))
    return mine.join(best, "run").withColumn("gap", F.col("chosen_l1") / F.col("best_l1") - 1)


def method_gain(table: DataFrame, measure: str, against: str) -> DataFrame:
    """How many times larger the measure of `against` is than each method's, and the saving."""
    other = table.filter(F.col("method") == against).select(F.col(measure).alias("_other"))
    return table.join(other).select("method", measure, (F.col("_other") / F.col(measure)).alias("gain"), (1 - F.col(measure) / F.col("_other")).alias("saving"))


def topk_overlap(released: DataFrame, counts: DataFrame, k: int) -> DataFrame:
    """Share of the k largest true counts that are among the k largest released ones."""
    true = counts.orderBy(F.col("cnt").desc(), "col_idx").limit(k).select("col_idx")
    seen = released.withColumn("r", F.row_number().over(W.partitionBy("run").orderBy(F.col("released").desc(), "col_idx"))).filter(F.col("r") <= k)
    return seen.join(true, "col_idx").groupBy("run").agg((F.count(F.lit(1)) / F.lit(k)).alias("overlap"))
