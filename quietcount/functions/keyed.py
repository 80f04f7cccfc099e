"""Reproducible randomness and noise as column expressions.

Every draw is a function of (secret, purpose, run, identifiers), so a task that is run again, another partitioning or
another engine gives the same noise; otherwise retries would leak by averaging.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

#: Two to the power 48: twelve hexadecimal digits.
SPAN = 281_474_976_710_656.0


def keyed_uniform(key: str, purpose: str, *parts: Column) -> Column:
    """A number in the open unit interval; parts must be integers or strings, whose text is alike in all engines."""
    text = F.concat_ws("|", F.lit(str(key)), F.lit(purpose), *[p.cast("string") for p in parts])
    return (F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("double") + F.lit(0.5)) / F.lit(SPAN)


#: The additive constants of MD5's 64 steps, their rotations and the word that each takes.
_SINES = [np.uint32(math.floor(abs(math.sin(i + 1)) * 2**32)) for i in range(64)]
_TURNS = [(7, 12, 17, 22)[i % 4] if i < 16 else (5, 9, 14, 20)[i % 4] if i < 32 else (4, 11, 16, 23)[i % 4] if i < 48 else (6, 10, 15, 21)[i % 4] for i in range(64)]
_TAKEN = [i if i < 16 else (5 * i + 1) % 16 if i < 32 else (3 * i + 5) % 16 if i < 48 else 7 * i % 16 for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def _md5_block(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first two words of the MD5 of one-block messages; `words` has a row for each of a block's 16."""
    a, b, c, d = (np.full(words.shape[1], x, dtype=np.uint32) for x in _START)
    for i in range(64):
        mix = d ^ (b & (c ^ d)) if i < 16 else c ^ (d & (b ^ c)) if i < 32 else b ^ c ^ d if i < 48 else c ^ (b | ~d)
        mix += a
        mix += words[_TAKEN[i]]
        mix += _SINES[i]
        a, b, c, d = d, b + ((mix << np.uint32(_TURNS[i])) | (mix >> np.uint32(32 - _TURNS[i]))), b, c
    return a + np.uint32(_START[0]), b + np.uint32(_START[1])


def md5_heads(text: pa.Array, at_once: int = 1 << 13) -> np.ndarray:
    """The first twelve hexadecimal digits of the MD5 of each string (none null), as integers.

    Strings of up to 55 bytes are one block and are hashed together, step by step; longer ones go one by one.
    """
    n = len(text)
    offsets = np.frombuffer(text.buffers()[1], dtype=np.int32)[text.offset : text.offset + n + 1] if n else np.zeros(1, dtype=np.int32)
    least = int(offsets[0])
    data = np.zeros(int(offsets[-1]) - least + 56, dtype=np.uint8)
    if len(data) > 56:
        data[:-56] = np.frombuffer(text.buffers()[2], dtype=np.uint8)[least : int(offsets[-1])]
    starts, sizes = offsets[:-1] - least, np.diff(offsets)
    windows, out, place = np.lib.stride_tricks.sliding_window_view(data, 56), np.empty(n, dtype=np.uint64), np.arange(56)
    for k in range(0, n, at_once):
        size = np.minimum(sizes[k : k + at_once], 55)
        block = windows[starts[k : k + at_once]]
        block *= place < size[:, None]
        block[np.arange(len(size)), size] = 0x80
        words = np.zeros((16, len(size)), dtype=np.uint32)
        words[:14] = block.view("<u4").T
        words[14] = size * 8
        a, b = _md5_block(words)
        out[k : k + at_once] = (a.byteswap().astype(np.uint64) << np.uint64(16)) | (b.byteswap() >> np.uint32(16)).astype(np.uint64)
    for i in np.flatnonzero(sizes > 55):
        out[i] = int.from_bytes(hashlib.md5(data[starts[i] : starts[i] + sizes[i]].tobytes()).digest()[:6], "big")
    return out


def uniform_array(key: str, purpose: str, *parts: np.ndarray) -> np.ndarray:
    """The numbers of keyed_uniform for arrays of integers, inside tasks."""
    text = pc.binary_join_element_wise(pa.scalar(f"{key}|{purpose}"), *[pc.cast(pa.array(p), pa.string()) for p in parts], "|")
    return (md5_heads(text).astype(np.float64) + 0.5) / SPAN


def least_drawn(key: str, purpose: str, run: int, units: pa.Array, lists: pa.Array, at_once: int = 1 << 17) -> np.ndarray:
    """Of each unit, where in all lists' strings laid end to end its string of the least draw is (of equal ones the
    smaller); draws are keyed_uniform of run, unit and string.  No list is empty."""
    strings, sizes = lists.flatten(), pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
    first = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(len(sizes)), sizes)
    draws = np.empty(len(strings), dtype=np.uint64)
    for k in range(0, len(strings), at_once):
        mine = units.take(pa.array(owner[k : k + at_once]))
        draws[k : k + at_once] = md5_heads(pc.binary_join_element_wise(pa.scalar(f"{key}|{purpose}|{run}"), mine, strings.slice(k, at_once), "|"))
    at = np.flatnonzero(draws == np.minimum.reduceat(draws, first)[owner])
    if len(at) > len(sizes):
        at = np.array(sorted(at.tolist(), key=lambda i: (owner[i], strings[i].as_py().encode())))
    return at[np.unique(owner[at], return_index=True)[1]]


def fast_uniform(key: str, purpose: str, *parts: Column) -> Column:
    """As keyed_uniform by a 64-bit hash instead: several times cheaper, for draws that need not be secret."""
    h = F.xxhash64(F.lit(str(key)), F.lit(purpose), *parts)
    return (F.shiftrightunsigned(h, 12).cast("double") + F.lit(0.5)) / F.lit(2.0**52)


def laplace_of(uniform: Column, scale: Column | float) -> Column:
    """Inverse distribution function of the zero-mean Laplace law with that scale."""
    scale = scale if isinstance(scale, Column) else F.lit(float(scale))
    return -scale * F.signum(uniform - F.lit(0.5)) * F.ln(F.lit(1.0) - F.lit(2.0) * F.abs(uniform - F.lit(0.5)))


def laplace_array(uniform: np.ndarray, scale: np.ndarray | float) -> np.ndarray:
    return -scale * np.sign(uniform - 0.5) * np.log(1.0 - 2.0 * np.abs(uniform - 0.5))


def keyed_laplace(key: str, purpose: str, scale: Column | float, *parts: Column) -> Column:
    return laplace_of(keyed_uniform(key, purpose, *parts), scale)


def keyed_geometric(key: str, purpose: str, scale: float, *parts: Column) -> Column:
    """Two-sided geometric noise (the integer counterpart), from two one-sided draws."""
    ratio = math.exp(-1.0 / scale)
    one = lambda side: F.floor(F.ln(keyed_uniform(key, f"{purpose}{side}", *parts)) / F.lit(math.log(ratio)))
    return (one("+") - one("-")).cast("long")


def sampling_amplification(eps: float, rate: float) -> float:
    """The budget that a mechanism of budget `eps` spends when it only sees rows kept with probability `rate`."""
    if eps > 700:  # e**eps would overflow
        return eps + math.log(rate) if rate > 0 else 0.0
    return math.log1p(rate * math.expm1(eps))


def row_sampling_rate(budget: float, delta: int) -> float:
    """The rate at which noise of scale 1/budget spends just `budget` on counts of sensitivity `delta`."""
    if delta <= 1:
        return 1.0
    return math.exp(budget - budget * delta) * -math.expm1(-budget) / -math.expm1(-budget * delta)


def group_sensitivity(w: int | float, delta: int) -> float:
    """Bound on what one individual adds to all group means together, for groups of at least `w` columns."""
    return delta / w


def noise_scales(delta: int, eps: float, split: float = 0.5, w: int | None = None) -> dict[str, float]:
    """Laplace scales of every method; `w` is the group size of the tuned one."""
    first, rest = split * eps, eps - split * eps
    return {
        "laplace_counts": delta / eps,
        "smooth_random": 1.0 / eps,
        "sample_column": 1.0 / first,
        "sample_row": 1.0 / first,
        "sample_none": delta / first,
        "smooth_sampled": 1.0 / rest,
        "smooth_tuned": group_sensitivity(w or delta, delta) / rest,
    }


def register(spark: SparkSession) -> None:
    """SQL functions of the same names; they are expressions, which Catalyst inlines."""
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION keyed_uniform(text STRING) RETURNS DOUBLE
        RETURN (CAST(conv(substr(md5(text), 1, 12), 16, 10) AS DOUBLE) + 0.5D) / {SPAN}D""")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION keyed_laplace(text STRING, scale DOUBLE) RETURNS DOUBLE
        RETURN -scale * signum(keyed_uniform(text) - 0.5D) * ln(1D - 2D * abs(keyed_uniform(text) - 0.5D))""")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION row_sampling_rate(budget DOUBLE, delta BIGINT) RETURNS DOUBLE
        RETURN CASE WHEN delta <= 1 THEN 1D
          ELSE exp(budget - budget * delta) * (1D - exp(-budget)) / (1D - exp(-budget * delta)) END""")
