"""The Fourier baseline: noise on the lowest frequencies of the count series, and the inverse transform.

Convention (published theory, as the reference gives no formula): orthonormal real transform; the first `rho`
coefficients of the half spectrum stay.  One individual moves their real and imaginary parts by at most
sqrt(rho * delta) in L1, which gives the noise scale for a fixed rho.  Choosing rho by the data isn't private.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quietcount.functions.keyed import keyed_laplace


def noise_scale(rho: int, delta: int, eps: float) -> float:
    return math.sqrt(rho * delta) / eps


def half_spectrum(d: int) -> int:
    return d // 2 + 1


def coefficients(counts: DataFrame, runs: DataFrame, d: int, rho: int, delta: int, eps: float, key: str = "42") -> DataFrame:
    """(run, k, re, im) with noise, by direct sums: d times rho terms, for small d or rho."""
    angle = F.lit(2.0 * math.pi) * ((F.col("k") * F.col("col_idx")) % F.lit(d)) / F.lit(float(d))
    laid = counts.select("cnt", "col_idx", F.explode(F.sequence(F.lit(0), F.lit(rho - 1))).alias("k"))
    plain = laid.groupBy("k").agg((F.sum(F.col("cnt") * F.cos(angle)) / F.lit(math.sqrt(d))).alias("re"), (-F.sum(F.col("cnt") * F.sin(angle)) / F.lit(math.sqrt(d))).alias("im"))
    scale = noise_scale(rho, delta, eps)
    lone = (F.col("k") == 0) | (F.col("k") * 2 == d)  # no imaginary part
    noise = lambda part: keyed_laplace(key, f"fourier_{part}", scale, F.col("run"), F.col("k"))
    return runs.join(plain).select("run", "k", (F.col("re") + noise("re")).alias("re"), F.when(lone, F.lit(0.0)).otherwise(F.col("im") + noise("im")).alias("im"))


def inverse(coefs: DataFrame, d: int) -> DataFrame:
    """(run, col_idx, released) from the kept coefficients, others being 0."""
    laid = coefs.withColumn("col_idx", F.explode(F.sequence(F.lit(0), F.lit(d - 1))))
    angle = F.lit(2.0 * math.pi) * ((F.col("k") * F.col("col_idx")) % F.lit(d)) / F.lit(float(d))
    weight = F.when((F.col("k") == 0) | (F.col("k") * 2 == d), F.lit(1.0)).otherwise(F.lit(2.0))
    term = weight * (F.col("re") * F.cos(angle) - F.col("im") * F.sin(angle))
    return laid.groupBy("run", "col_idx").agg((F.sum(term) / F.lit(math.sqrt(d))).alias("released"))


def best_rho(values: np.ndarray, delta: int, eps: float) -> int:
    """The prefix that minimises lost energy plus noise energy; reads the true counts, so it flatters the baseline."""
    d = len(values)
    f = np.fft.rfft(values, norm="ortho")
    energy = np.abs(f) ** 2 * 2
    energy[0] /= 2
    if d % 2 == 0:
        energy[-1] /= 2
    rho = np.arange(1, len(f) + 1)
    lost = energy.sum() - np.cumsum(energy)
    terms = 8.0 * rho - 6.0
    if d % 2 == 0:
        terms[-1] -= 6.0
    return int(rho[np.argmin(lost + terms * rho * delta / eps**2)])


def release_series(values: np.ndarray, draws: np.ndarray, rho: int | str, delta: int, eps: float) -> np.ndarray:
    """One noisy series; rho is a number, `optimal` (by energy) or `best_mae` (by the error it really makes).

    draws: for each frequency, noise of scale 1 for its real and its imaginary part.
    """
    d = len(values)
    f = np.fft.rfft(values, norm="ortho")

    def made(r: int) -> np.ndarray:
        kept = np.zeros_like(f)
        kept[:r] = f[:r] + noise_scale(r, delta, eps) * (draws[:r, 0] + 1j * draws[:r, 1])
        kept[0] = kept[0].real
        if d % 2 == 0 and r == len(f):
            kept[-1] = kept[-1].real
        return np.fft.irfft(kept, n=d, norm="ortho")

    if rho == "optimal":
        return made(best_rho(values, delta, eps))
    if rho == "best_mae":
        tried = sorted({1, best_rho(values, delta, eps), *[int(1.5**k) for k in range(60) if 1.5**k <= len(f)], len(f)})
        return min((made(r) for r in tried), key=lambda x: np.abs(x - values).mean())
    return made(min(int(rho), len(f)))


def fourier_fft(counts: DataFrame, runs: DataFrame, delta: int, eps: float, rho: int | str = "optimal", key: str = "42", most_columns: int = 100_000_000) -> DataFrame:
    """(run, col_idx, released) by FFT: one task holds one run's series, whose length is checked."""
    unit = lambda part: keyed_laplace(key, f"fourier_{part}", 1.0, F.col("run"), F.col("col_idx"))
    drawn = runs.join(counts).select("run", "col_idx", "cnt", unit("re").alias("re"), unit("im").alias("im"))

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > most_columns:
            raise ValueError("the series is too long for one task")
        pdf = pdf.sort_values("col_idx")
        out = release_series(pdf["cnt"].to_numpy(dtype=np.float64), pdf[["re", "im"]].to_numpy(), rho, delta, eps)
        return pd.DataFrame({"run": pdf["run"], "col_idx": pdf["col_idx"], "released": out})

    return drawn.groupBy("run").applyInPandas(lambda pdf: one(pdf), "run int, col_idx int, released double")


def factors(d: int) -> tuple[int, int]:
    """The divisors of d nearest to its root."""
    low = next(k for k in range(math.isqrt(d), 0, -1) if d % k == 0)
    return low, d // low


def _two_passes(series: DataFrame, d: int, forward: bool) -> DataFrame:
    """(run, i, re, im) -> (run, k, re, im): the orthonormal complex transform in two rounds of short transforms.

    With d = a * b, places are split as i = b * p + q and frequencies as k = r + a * s: columns q are transformed over
    p, turned by their twiddles, and rows r are transformed over q.  No task holds more than a + b values of a run.
    """
    a, b = factors(d)
    if a == 1 and d > 1 << 20:
        raise ValueError("a long series needs a length that can be factored")
    change = np.fft.fft if forward else np.fft.ifft
    sign = -1 if forward else 1

    def columns(pdf: pd.DataFrame) -> pd.DataFrame:
        q = int(pdf["q"].iloc[0])
        x = np.zeros(a, dtype=complex)
        x[pdf["i"].to_numpy() // b] = pdf["re"].to_numpy() + 1j * pdf["im"].to_numpy()
        r = np.arange(a)
        y = change(x, norm="ortho") * np.exp(sign * 2j * np.pi * ((q * r) % d) / d)
        return pd.DataFrame({"run": int(pdf["run"].iloc[0]), "q": q, "r": r, "re": y.real, "im": y.imag})

    def rows(pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.zeros(b, dtype=complex)
        x[pdf["q"].to_numpy()] = pdf["re"].to_numpy() + 1j * pdf["im"].to_numpy()
        y = change(x, norm="ortho")
        return pd.DataFrame({"run": int(pdf["run"].iloc[0]), "k": int(pdf["r"].iloc[0]) + a * np.arange(b), "re": y.real, "im": y.imag})

    first = series.withColumn("q", F.col("i") % b).groupBy("run", "q").applyInPandas(columns, "run int, q long, r long, re double, im double")
    return first.groupBy("run", "r").applyInPandas(rows, "run int, k long, re double, im double")


def fourier_long(counts: DataFrame, runs: DataFrame, d: int, delta: int, eps: float, rho: int, key: str = "42") -> DataFrame:
    """(run, col_idx, released) for series too long for one task; the draws are those of the other forms."""
    rho = min(rho, half_spectrum(d))
    series = runs.join(counts).select("run", F.col("col_idx").cast("long").alias("i"), F.col("cnt").cast("double").alias("re"), F.lit(0.0).alias("im"))
    kept = _two_passes(series, d, True).filter(F.col("k") < rho)
    scale = noise_scale(rho, delta, eps)
    lone = (F.col("k") == 0) | (F.col("k") * 2 == d)
    noise = lambda part: keyed_laplace(key, f"fourier_{part}", scale, F.col("run"), F.col("k"))
    half = kept.select("run", "k", (F.col("re") + noise("re")).alias("re"), F.when(lone, F.lit(0.0)).otherwise(F.col("im") + noise("im")).alias("im"))
    mirrored = half.filter(~lone).select("run", (F.lit(d) - F.col("k")).alias("k"), "re", (-F.col("im")).alias("im"))
    back = _two_passes(half.unionByName(mirrored).withColumnRenamed("k", "i"), d, False)
    return back.select("run", F.col("k").cast("int").alias("col_idx"), F.col("re").alias("released"))
