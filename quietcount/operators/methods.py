"""The release methods.

All take and give frames with a `run` column, so that repetitions are one job.  `release` is the way to publish: it
bounds contributions, notes what is spent and keys its noise by secret and ledger entry.  The functions under it take a
plain key, "42" unless told otherwise, so that plans can be checked against SQL; their output is not to be published.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.functions.keyed import group_sensitivity, keyed_geometric, keyed_laplace, row_sampling_rate
from quietcount.operators import fourier as fourier_ops
from quietcount.operators import tuning
from quietcount.operators.budget import Ledger, release_key, shares
from quietcount.operators.core import LARGE, Summary, bound_contributions, restrict, summarise
from quietcount.operators.grouping import assign, groups_of, random_order, score_order
from quietcount.operators.sampling import noisy_sample_counts
from quietcount.operators.smoothing import smooth


class NotPrivateError(ValueError):
    """A method that reads the true counts where it must not was not asked for by `allow_non_private`."""


def runs_frame(spark: SparkSession, runs: int = 1) -> DataFrame:
    return spark.range(1, runs + 1, numPartitions=1).select(F.col("id").cast("int").alias("run"))


def _runs(df: DataFrame, runs: DataFrame | int) -> DataFrame:
    return runs_frame(df.sparkSession, runs) if isinstance(runs, int) else runs


def laplace_counts(counts: DataFrame, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1, noise: str = "laplace") -> DataFrame:
    """Independent noise on every count; `geometric` noise keeps counts whole, so that no low bits leak."""
    if noise not in ("laplace", "geometric"):
        raise ValueError(f"unknown noise {noise}")
    draw = keyed_laplace if noise == "laplace" else keyed_geometric
    return _runs(counts, runs).join(counts).select("run", "col_idx", (F.col("cnt") + draw(key, "release", delta1 / eps, F.col("run"), F.col("col_idx"))).cast("double").alias("released"))


def fourier_counts(counts: DataFrame, delta1: int, eps: float, key: str = "42", rho: int | str = "optimal", runs: DataFrame | int = 1) -> DataFrame:
    return fourier_ops.fourier_fft(counts, _runs(counts, runs), delta1, eps, rho, key)


def smooth_random(counts: DataFrame, domain: DataFrame, d: int, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1) -> DataFrame:
    """Random groups of the sensitivity's size; the whole budget goes to their means."""
    groups = groups_of(random_order(domain, _runs(counts, runs), key, d > LARGE), delta1, d)
    return smooth(counts, groups, group_sensitivity(delta1, delta1) / eps, key)


def sampled_groups(incidence: DataFrame, domain: DataFrame, d: int, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1, sampling: str = "column", split: float = 0.5, w: int | None = None, summary: Summary | None = None) -> DataFrame:
    """(run, col_idx, pos, grp) by the noisy counts of a sample."""
    noisy = noisy_sample_counts(incidence, domain, _runs(domain, runs), sampling, delta1, shares(eps, split)[0], key, summary)
    return groups_of(score_order(noisy, "ts", d > LARGE), w or delta1, d)


def smooth_sampled(incidence: DataFrame, counts: DataFrame, domain: DataFrame, d: int, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1, sampling: str = "column", split: float = 0.5, w: int | None = None, summary: Summary | None = None) -> DataFrame:
    """Groups from a noisy sample, of the sensitivity's size unless `w` is given."""
    groups = sampled_groups(incidence, domain, d, delta1, eps, key, runs, sampling, split, w, summary)
    return smooth(counts, groups, group_sensitivity(w or delta1, delta1) / shares(eps, split)[1], key)


def estimate_factor(sampling: str, delta1: int, eps: float, split: float = 0.5, estimate: str = "delta") -> float:
    """What a sampled count is multiplied by to estimate a count."""
    if sampling == "none":
        return 1.0
    if estimate == "inverse_rate" and sampling == "row":
        return 1.0 / max(row_sampling_rate(shares(eps, split)[0], delta1), 1e-300)
    return float(delta1)


def debiased(noisy: DataFrame, budget: float, scale: float) -> DataFrame:
    """Noisy counts drawn to their mean by the share of their spread that is noise (an extension).

    Multiplied noise looks like variation among counts and makes the search choose sizes that are too small.  The
    noise's variance is known, so what remains of the spread is an estimate of the counts' own; order doesn't change.
    """
    spread = noisy.groupBy("run").agg(F.avg("ts").alias("_mean"), F.var_pop("ts").alias("_var"))
    share = F.sqrt(F.greatest(F.lit(0.0), F.lit(1.0) - F.lit(2.0 * (scale / budget) ** 2) / F.greatest(F.col("_var"), F.lit(1e-300))))
    return noisy.join(spread, "run").withColumn("ts", F.col("_mean") + (F.col("ts") - F.col("_mean")) * share).drop("_mean", "_var")


def tuning_scores(incidence: DataFrame, domain: DataFrame, d: int, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1, sampling: str = "column", split: float = 0.5, candidates: str | list[int] = "all", objective: str = "simulated", strategy: str = "auto", estimate: str = "delta", summary: Summary | None = None) -> tuple[DataFrame, DataFrame]:
    """The sorted estimate, and (run, w, l1) of the candidates on it."""
    first, rest = shares(eps, split)
    noisy = noisy_sample_counts(incidence, domain, _runs(domain, runs), sampling, delta1, first, key, summary)
    if estimate == "debiased":
        noisy = debiased(noisy, first, delta1 if sampling == "none" else 1.0)
    est = tuning.sorted_estimate(noisy, estimate_factor(sampling, delta1, eps, split, estimate), d > LARGE)
    return est, tuning.score(est, d, delta1, rest, candidates, objective, strategy, key)


def tuned_groups(est: DataFrame, chosen: DataFrame, d: int) -> DataFrame:
    return est.join(chosen, "run").select("run", "col_idx", "pos", "w", assign(F.col("pos"), F.col("w"), d).alias("grp"))


def smooth_tuned(incidence: DataFrame, counts: DataFrame, domain: DataFrame, d: int, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1, split: float = 0.5, **options) -> DataFrame:
    """Groups from a noisy sample, of the size that the sample says is best."""
    est, scores = tuning_scores(incidence, domain, d, delta1, eps, key, runs, split=split, **options)
    groups = tuned_groups(est, tuning.choose(scores), d)
    scale = F.lit(float(delta1)) / (F.lit(shares(eps, split)[1]) * F.col("w"))
    return smooth(counts, groups, scale, key)


def smooth_exact_grouping(counts: DataFrame, d: int, delta1: int, eps: float, key: str = "42", runs: DataFrame | int = 1, split: float = 0.5, allow_non_private: bool = False) -> DataFrame:
    """Groups by the true counts.  Not private: an ablation that shows what sampling gives away."""
    if not allow_non_private:
        raise NotPrivateError("grouping by true counts leaks")
    order = score_order(_runs(counts, runs).join(counts), "cnt", d > LARGE)
    return smooth(counts, groups_of(order, delta1, d), 1.0 / shares(eps, split)[1], key)


def real_scores(order: DataFrame, counts: DataFrame, d: int, delta1: int, eps: float, key: str = "42", split: float = 0.5, candidates: str | list[int] = "all", allow_non_private: bool = False) -> DataFrame:
    """(run, w, l1): the L1 error that each size really makes on the true counts, in a given order.  Not private."""
    if not allow_non_private:
        raise NotPrivateError("the real error reads the true counts")
    laid = order.join(counts, "col_idx").select("run", "pos", F.col("cnt").cast("double").alias("est"))
    return tuning.score(laid, d, delta1, shares(eps, split)[1], candidates, "simulated", "auto", key, ascending=False)


METHODS = ("laplace_counts", "fourier_counts", "smooth_random", "smooth_sampled", "smooth_tuned", "smooth_exact_grouping")


def release(method: str, incidence: DataFrame, domain: DataFrame, *, delta1: int, eps: float, secret: str, ledger: Ledger, dataset: str, unit: str, runs: int = 1, delta_source: str = "enforced", domain_source: str = "public", **opts) -> DataFrame:
    """(run, col_idx, col_id, released) by a method's name.

    Cells outside the domain don't count.  Unless the sensitivity was observed, `delta1` cells of each unit at most
    take part (all of them, if a declared bound holds), so that the noise fits whatever the data.  The release is
    noted in the ledger before anything runs, at `eps` for each run, and its noise hangs on the secret, the entry's
    number and all parameters: no two releases share draws.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    if delta1 < 1 or not eps > 0:
        raise ValueError("a release needs a sensitivity of at least 1 and a positive budget")
    if method == "smooth_exact_grouping" and not opts.get("allow_non_private"):
        raise NotPrivateError("grouping by true counts leaks")
    private = method != "smooth_exact_grouping" and not (method == "fourier_counts" and isinstance(opts.get("rho", "optimal"), str))
    grouping = shares(eps, opts.get("split", 0.5))[0] if method in ("smooth_sampled", "smooth_tuned") else 0.0
    release_key(secret)
    number = ledger.record(dataset, unit, method, eps * runs, grouping * runs, delta1, delta_source, domain_source, private)
    key = release_key(secret, dataset, unit, number, method, delta1, eps, sorted(opts.items()))
    cells = restrict(incidence, domain).dropDuplicates(["unit_id", "col_id"])
    if delta_source != "observed":
        cells = bound_contributions(cells, delta1, key)
    sums = summarise(cells, domain, runs if method in ("smooth_sampled", "smooth_tuned") and opts.get("sampling", "column") == "column" else 0, key)
    if sums.d < 1:
        raise ValueError("a release needs columns")
    common = {"delta1": delta1, "eps": eps, "key": key, "runs": runs}
    if method == "laplace_counts":
        out = laplace_counts(sums.counts, **common, **opts)
    elif method == "fourier_counts":
        out = fourier_counts(sums.counts, **common, **opts)
    elif method == "smooth_random":
        out = smooth_random(sums.counts, domain, sums.d, **common)
    elif method == "smooth_exact_grouping":
        out = smooth_exact_grouping(sums.counts, sums.d, **common, **opts)
    else:
        make = smooth_sampled if method == "smooth_sampled" else smooth_tuned
        out = make(cells, sums.counts, domain, sums.d, **common, summary=sums, **opts)
    return out.join(domain, "col_idx").select("run", "col_idx", "col_id", "released")
