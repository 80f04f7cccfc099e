"""Shared plumbing of the training-data operators: pinned tables, bounded filters and text expressions."""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.sources.pinning import pinned, unpin  # noqa: F401 (for the operators)

#: White space of the word rule shared by several operators: the space and U+0009 to U+000D.
WORD = r"[^\x20\x09-\x0D]+"


def tidy() -> None:
    """Give memory that a task has freed back to the system: Python workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim is not None:
        trim(0)


def lean(step: Callable[..., Iterator]) -> Callable[..., Iterator]:
    """A step over batches that tidies up when it is through."""

    @functools.wraps(step)
    def run(*args):
        try:
            yield from step(*args)
        finally:
            tidy()

    return run


def word_count(text: Column) -> Column:
    """Words of a text, as a long; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def read_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def id_filter(ids: DataFrame, column: str, expected: int, hashed: bool = False, most_bits: int = 1 << 26) -> np.ndarray:
    """A one-hash bit set over 64-bit ids, folded by Spark into 64-bit words before it reaches the driver.

    Its size follows `expected` only up to `most_bits` (8 MB): past that it lets more rows through and stays correct.
    False positives are harmless to callers, which join afterwards; there are no false negatives.  Ids that are hashes
    already (`hashed`) are taken by their low bits, which `in_filter` can read off without Spark.
    """
    bits = 1 << 16
    while bits < min(16 * max(1, expected), most_bits):
        bits <<= 1
    value = F.col(column).cast("long")
    at = F.pmod(value if hashed else F.xxhash64(value), F.lit(bits)).cast("long")
    words = (
        ids.select(at.alias("at"))
        .groupBy(F.shiftright("at", 6).alias("word"))
        .agg(F.bit_or(F.expr("shiftleft(1L, cast(at & 63 as int))")).alias("mask"))
        .toPandas()
    )
    out = np.zeros(bits >> 6, dtype=np.int64)
    out[words["word"].to_numpy(dtype=np.int64)] = words["mask"].to_numpy(dtype=np.int64)
    return out


def bit_of(df: DataFrame, column: str, bits: int) -> DataFrame:
    """Adds `_bit`, the place of an id in a bit set of that many bits."""
    return df.withColumn("_bit", F.pmod(F.xxhash64(F.col(column).cast("long")), F.lit(bits)).cast("long"))


def in_filter(words: np.ndarray, at: np.ndarray) -> np.ndarray:
    return (words[at >> 6].view(np.uint64) >> (at & 63).astype(np.uint64)) & np.uint64(1) != 0


def splitmix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (public domain splitmix64 constants), on unsigned arrays."""
    x = x.astype(np.uint64, copy=True)
    with np.errstate(over="ignore"):
        x += np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def signed_crc(text: Column) -> Column:
    """CRC-32 of a text's UTF-8 bytes as an unsigned number in a long; null as the empty text."""
    return F.crc32(F.coalesce(text, F.lit(""))).cast("long")


def id_remainder(column: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo; a null id is remainder of the empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit(""))), F.lit(modulus)).cast("int")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names that the frame doesn't have, whatever its columns are called."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def join_classes(rows: DataFrame, info: DataFrame, key: str, total: int, hot_share: int = 512) -> DataFrame:
    """Join rows to one row per class (`info` has the class's row count `n_members`), whatever the classes' sizes.

    Classes with more than 1/`hot_share` of all rows, of which there are at most `hot_share`, are broadcast; the rest
    is joined by shuffle, where no class is large.
    """
    most = max(1, total // hot_share)
    hot = F.broadcast(info.filter(F.col("n_members") > most))
    cold = info.filter(F.col("n_members") <= most)
    rest = rows.join(F.broadcast(info.filter(F.col("n_members") > most).select(key)), key, "left_anti")
    return rows.join(hot, key).unionByName(rest.join(cold, key))
