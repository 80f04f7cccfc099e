"""The experiments: datasets, sampling kinds, group sizes, all methods over budgets, theory, the leak of exact grouping."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.operators import audit, core, measures, methods, theory, tuning
from quietcount.plans.workloads import Loaded, load

BUDGETS = (0.1, math.log(2), math.log(3))


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def dataset_table(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    rows = []
    for name in names:
        x = load(spark, sf_dir, name)
        rows.append(core.dataset_profile(x.incidence, x.domain, x.units).select(F.lit(name).alias("workload"), "*"))
    return _union(rows)


def releases(x: Loaded, eps: float, runs: int, names: list[str], candidates: str = "all") -> dict[str, DataFrame]:
    """run, col_idx, released by method; the workload's one pass over the facts, made for `runs` at least, serves all."""
    sums = x.summary
    own = {"delta1": sums.delta, "eps": eps, "runs": runs}
    sampled = own | {"incidence": x.incidence, "counts": sums.counts, "domain": x.domain, "d": sums.d, "summary": sums}
    make = {
        "laplace_counts": lambda: methods.laplace_counts(sums.counts, **own),
        "fourier_counts": lambda: methods.fourier_counts(sums.counts, **own),
        "smooth_random": lambda: methods.smooth_random(sums.counts, x.domain, sums.d, **own),
        **{f"smooth_sampled_{k}": lambda k=k: methods.smooth_sampled(**sampled, sampling=k) for k in ("column", "row", "none")},
        "smooth_tuned": lambda: methods.smooth_tuned(**sampled, candidates=candidates),
        "smooth_exact_grouping": lambda: methods.smooth_exact_grouping(sums.counts, sums.d, **own, allow_non_private=True),
    }
    return {n: make[n]() for n in names}


def error_table(x: Loaded, name: str, names: list[str], runs: int, budgets: tuple[float, ...] = BUDGETS, candidates: str = "all") -> DataFrame:
    """workload, eps, method, mae, mre, l1: means over runs, against the counts before any bound on contributions."""
    out = []
    for eps in budgets:
        for method, rel in releases(x, eps, runs, names, candidates).items():
            per = measures.errors(rel, x.true_counts, x.n)
            labels = [F.lit(name).alias("workload"), F.lit(round(eps, 6)).alias("eps"), F.lit(method).alias("method")]
            out.append(measures.mean_errors(per).select(*labels, "mae", "mre", "l1"))
    return _union(out)


def compare(spark: SparkSession, sf_dir: str, workloads: list[str], names: list[str], runs: int = 200, budgets: tuple[float, ...] = BUDGETS, candidates: str = "all") -> DataFrame:
    """The error tables of several workloads."""
    return _union([error_table(load(spark, sf_dir, w, runs), w, names, runs, budgets, candidates) for w in workloads])


def _curves(x: Loaded, runs: int, eps: float, candidates: str) -> tuple[DataFrame, DataFrame]:
    sums = x.summary
    est, scores = methods.tuning_scores(x.incidence, x.domain, sums.d, sums.delta, eps, runs=runs, candidates=candidates, summary=sums)
    real = methods.real_scores(est.select("run", "col_idx", "pos"), sums.counts, sums.d, sums.delta, eps, candidates=candidates, allow_non_private=True)
    return scores, real


def group_size_curves(spark: SparkSession, sf_dir: str, workloads: list[str], runs: int = 200, eps: float = math.log(2), candidates: str = "all") -> DataFrame:
    """workload, w, estimated, real: the L1 error that the sample promises and the one that is made, by group size."""
    out = []
    for name in workloads:
        scores, real = _curves(load(spark, sf_dir, name, runs), runs, eps, candidates)
        both = scores.withColumnRenamed("l1", "estimated").join(real.withColumnRenamed("l1", "real"), ["run", "w"])
        out.append(both.groupBy("w").agg(F.avg("estimated").alias("estimated"), F.avg("real").alias("real")).select(F.lit(name).alias("workload"), F.col("w").cast("int").alias("w"), "estimated", "real"))
    return _union(out)


def tuning_gaps(spark: SparkSession, sf_dir: str, workloads: list[str], runs: int = 200, eps: float = math.log(2), candidates: str = "all") -> DataFrame:
    out = []
    for name in workloads:
        scores, real = _curves(load(spark, sf_dir, name, runs), runs, eps, candidates)
        out.append(measures.tuning_gap(real, tuning.choose(scores)).select(F.lit(name).alias("workload"), "*"))
    return _union(out)


def theory_table(spark: SparkSession, sf_dir: str, workloads: list[str], eps: float = math.log(2)) -> DataFrame:
    """workload, mean errors of row and column sampling by the formulas, and columns that break their order."""
    out = []
    for name in workloads:
        x = load(spark, sf_dir, name)
        delta = x.delta
        mse = theory.mse_by_column(x.incidence, x.domain, delta, eps)
        bad = theory.rate_ordering_violations(mse, delta).agg(F.count(F.lit(1)).alias("violations"))
        out.append(mse.agg(F.avg("mse_row").alias("mse_row"), F.avg("mse_col_bound").alias("mse_col_bound"), F.avg("mse_col_exact").alias("mse_col_exact")).join(bad).select(F.lit(name).alias("workload"), "*"))
    return _union(out)


def audit_database(spark: SparkSession, without: int | None = None) -> DataFrame:
    """Rows of at most two ones with column sums 11, 13, 13, 14, of which unit 0 has a single one in the third column."""
    cells = [(0, 2)]
    left = [11, 13, 12, 14]
    unit = 1
    while sum(left):
        first = max(range(4), key=lambda c: (left[c], -c))
        left[first] -= 1
        cells.append((unit, first))
        second = max((c for c in range(4) if c != first), key=lambda c: (left[c], -c))
        if left[second]:
            left[second] -= 1
            cells.append((unit, second))
        unit += 1
    return spark.createDataFrame([c for c in cells if c[0] != without], "unit_id long, col_id long")


def audit_sampled(spark: SparkSession, runs: int, eps: float = 1.0) -> DataFrame:
    """Events of the sampled grouping on two neighbouring databases; ratios must keep within eps / 2 and their slack."""
    domain = spark.createDataFrame([(i, i) for i in range(4)], "col_id long, col_idx int")
    events = [audit.grouping_events(methods.sampled_groups(audit_database(spark, w), domain, 4, 2, eps, runs=runs)) for w in (None, 0)]
    return audit.privacy_audit(*events, runs)


def audit_values(spark: SparkSession, runs: int, eps: float = 1.0) -> DataFrame:
    """Bins of one released count on two neighbouring databases, each in runs of its own; ratios must keep within eps."""
    domain = spark.createDataFrame([(i, i) for i in range(4)], "col_id long, col_idx int")
    counts = [core.column_counts(audit_database(spark, w), domain) for w in (None, 0)]
    return audit_values_of(*counts, 2, 2, runs, eps)


def audit_values_of(counts: DataFrame, other: DataFrame, delta: int, col_idx: int, runs: int, eps: float = 1.0) -> DataFrame:
    """The same of any two databases' counts, in bins as wide as the sensitivity."""
    events = []
    for cnt, first in ((counts, 1), (other, runs + 1)):
        own = cnt.sparkSession.range(first, first + runs).select(F.col("id").cast("int").alias("run"))
        rel = methods.laplace_counts(cnt.filter(F.col("col_idx") == col_idx), delta, eps, runs=own)
        events.append(audit.value_events(rel, col_idx, float(delta)))
    return audit.privacy_audit(*events, runs)
