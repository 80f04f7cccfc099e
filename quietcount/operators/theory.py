"""Formulas of expected errors, on counts and groups."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.functions.keyed import row_sampling_rate
from quietcount.operators.core import column_counts, row_lengths


def laplace_expected_error(delta: int, eps: float) -> dict[str, float]:
    """error_paper is the published figure, which is the noise's standard deviation; error_mean its mean magnitude."""
    return {"error_paper": math.sqrt(2.0) * delta / eps, "error_mean": delta / eps}


def smoothing_error(counts: DataFrame, groups: DataFrame) -> DataFrame:
    """(run, col_idx, grp, smoothing_error): distance of a count from its group's mean."""
    gap = F.abs(F.col("cnt") - F.avg("cnt").over(W.partitionBy("run", "grp")))
    return groups.join(counts, "col_idx").select("run", "col_idx", "grp", gap.alias("smoothing_error"))


def error_bound(counts: DataFrame, groups: DataFrame, w: int, delta: int, eps: float) -> DataFrame:
    """Bound on every column's error: smoothing, and noise at half the budget."""
    noise = math.sqrt(2.0) * 2.0 * delta / (eps * w)
    return smoothing_error(counts, groups).withColumn("bound", F.col("smoothing_error") + F.lit(noise))


def total_error_bound(counts: DataFrame, groups: DataFrame, w: int, delta: int, eps: float) -> DataFrame:
    return error_bound(counts, groups, w, delta, eps).groupBy("run").agg(F.sum("smoothing_error").alias("smoothing"), F.sum("bound").alias("total"))


def expected_mae_given_groups(counts: DataFrame, groups: DataFrame, scale: float) -> DataFrame:
    """The mean error over the noise, exactly: of |gap + noise| the mean is |gap| + b exp(-|gap| / b)."""
    gap = F.col("smoothing_error")
    return smoothing_error(counts, groups).groupBy("run").agg(F.avg(gap + F.lit(scale) * F.exp(-gap / F.lit(scale))).alias("expected_mae"))


def mse_decomposition(variance: Column, bias: Column) -> Column:
    return variance + bias * bias


def mse_row(cnt: Column, rate: Column | float, eps: float) -> Column:
    """Mean squared error of a row-sampled noisy count as an estimate of the count."""
    rate = rate if isinstance(rate, Column) else F.lit(float(rate))
    return mse_decomposition(cnt * rate * (F.lit(1.0) - rate), cnt * (rate - F.lit(1.0))) + F.lit(8.0 / (eps * eps))


def mse_col_bound(cnt: Column, gamma: Column, eps: float) -> Column:
    """Bound on the same for column sampling; `gamma` is the mean chance that a column's one is kept."""
    return mse_row(cnt, gamma, eps)


def gamma(incidence: DataFrame, domain: DataFrame) -> DataFrame:
    """(col_idx, gamma): mean of 1 / row length over a column's ones; columns without any are left out."""
    lengths = row_lengths(incidence)
    return incidence.join(lengths, "unit_id").groupBy("col_id").agg(F.avg(F.lit(1.0) / F.col("n_cols")).alias("gamma")).join(domain, "col_id").select("col_idx", "gamma")


def mse_by_column(incidence: DataFrame, domain: DataFrame, delta: int, eps: float) -> DataFrame:
    """(col_idx, cnt, gamma, beta, mse_row, mse_col_bound, mse_col_exact) of columns with a count."""
    lengths = row_lengths(incidence)
    p = F.lit(1.0) / F.col("n_cols")
    per = incidence.join(lengths, "unit_id").groupBy("col_id").agg(F.sum(p).alias("sum_p"), F.sum(p * (F.lit(1.0) - p)).alias("variance"), F.avg(p).alias("gamma"))
    rate = row_sampling_rate(eps / 2, delta)
    both = per.join(domain, "col_id").join(column_counts(incidence, domain), "col_idx")
    exact = mse_decomposition(F.col("variance"), F.col("sum_p") - F.col("cnt")) + F.lit(8.0 / (eps * eps))
    return both.select("col_idx", "cnt", "gamma", F.lit(rate).alias("beta"), mse_row(F.col("cnt"), rate, eps).alias("mse_row"), mse_col_bound(F.col("cnt"), F.col("gamma"), eps).alias("mse_col_bound"), exact.alias("mse_col_exact"))


def rate_ordering_violations(mse: DataFrame, delta: int) -> DataFrame:
    """Columns that break gamma >= 1/delta >= beta or exact <= bound <= row; there must be none."""
    near = 1e-9
    ok = (F.col("gamma") >= F.lit(1.0 / delta - near)) & (F.col("beta") <= F.lit(1.0 / delta + near)) & (F.col("mse_col_exact") <= F.col("mse_col_bound") * (1 + near)) & (F.col("mse_col_bound") <= F.col("mse_row") * (1 + near))
    return mse.filter(~ok)
