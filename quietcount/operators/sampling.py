"""Samples of the database, and their noisy counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quietcount.functions.keyed import keyed_laplace, keyed_uniform, row_sampling_rate
from quietcount.operators.core import Summary, picks, run_ids

KINDS = ("column", "row", "none")


def by_column(incidence: DataFrame, runs: DataFrame | int, key: str = "42") -> DataFrame:
    """One uniformly random cell of each unit, afresh in each run: (run, unit_id, col_id)."""
    return picks(incidence, run_ids(runs), key, "col_id").select("run", "unit_id", "col_id")


def by_row(incidence: DataFrame, runs: DataFrame | int, rate: float, key: str = "42") -> DataFrame:
    """All cells of units kept with probability `rate`; below every shuffle, a cell goes on only for runs that keep it."""
    kept = F.filter(F.array(*[F.lit(r) for r in run_ids(runs)]), lambda r: keyed_uniform(key, "rowkeep", r, F.col("unit_id")) < F.lit(rate))
    return incidence.select(F.explode(kept).alias("run"), "unit_id", "col_id")


def sample(incidence: DataFrame, runs: DataFrame | int, kind: str, delta: int, budget: float, key: str = "42") -> DataFrame:
    if kind == "column":
        return by_column(incidence, runs, key)
    if kind == "row":
        return by_row(incidence, runs, row_sampling_rate(budget, delta), key)
    if kind == "none":
        return incidence.select(F.explode(F.array(*[F.lit(r) for r in run_ids(runs)])).alias("run"), "unit_id", "col_id")
    raise ValueError(f"unknown sampling {kind}")


def sample_counts(sampled: DataFrame, domain: DataFrame, runs: DataFrame) -> DataFrame:
    """(run, col_idx, cs) over the whole domain."""
    seen = sampled.groupBy("run", "col_id").agg(F.count(F.lit(1)).alias("cs"))
    return runs.join(domain).join(seen, ["run", "col_id"], "left").select("run", "col_idx", F.coalesce("cs", F.lit(0)).cast("long").alias("cs"))


def noisy_sample_counts(incidence: DataFrame, domain: DataFrame, runs: DataFrame, kind: str, delta: int, budget: float, key: str = "42", summary: Summary | None = None) -> DataFrame:
    """(run, col_idx, cs, ts); columns without a sampled cell get noise too.

    A summary (of the same key and at least these runs) spares the pass over the facts, but for row samples, whose
    rate hangs on the sensitivity; those are a filter that lets few cells through.
    """
    if summary is not None and kind == "none":
        counts = runs.join(summary.counts).select("run", "col_idx", F.col("cnt").alias("cs"))
    elif summary is not None and kind == "column":
        counts = runs.join(domain.select("col_idx")).join(summary.picked, ["run", "col_idx"], "left").select("run", "col_idx", F.coalesce("cs", F.lit(0)).cast("long").alias("cs"))
    else:
        counts = sample_counts(sample(incidence, runs, kind, delta, budget, key), domain, runs)
    scale = (delta if kind == "none" else 1.0) / budget
    return counts.withColumn("ts", F.col("cs") + keyed_laplace(key, "samplenoise", scale, F.col("run"), F.col("col_idx")))


def sample_coverage(sampled: DataFrame, incidence: DataFrame) -> DataFrame:
    """Share of ones that the sample keeps, by run."""
    ones = incidence.agg(F.count(F.lit(1)).alias("ones"))
    return sampled.groupBy("run").agg(F.count(F.lit(1)).alias("kept")).join(ones).select("run", "kept", "ones", (F.col("kept") / F.col("ones")).alias("coverage"))
