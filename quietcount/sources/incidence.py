"""Adapters from tables to the long incidence form: one row (unit_id, col_id) for each non-zero cell, no repeats."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORDS = r"[\p{L}]+"


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def _pairs(df: DataFrame, unit: Column | str, col: Column | str) -> DataFrame:
    out = df.select(_c(unit).alias("unit_id"), _c(col).alias("col_id"))
    return out.filter(F.col("unit_id").isNotNull() & F.col("col_id").isNotNull())


def binarize(df: DataFrame, value: Column | str | None = None) -> DataFrame:
    """Keep cells whose value is neither zero nor null; repeats collapse."""
    if value is not None:
        df = df.filter(_c(value).isNotNull() & (_c(value) != 0))
    return df.select("unit_id", "col_id").dropDuplicates(["unit_id", "col_id"])


def incidence_from_long(df: DataFrame, unit: Column | str, col: Column | str, value: Column | str | None = None) -> DataFrame:
    if value is not None:
        df = df.filter(_c(value).isNotNull() & (_c(value) != 0))
    return binarize(_pairs(df, unit, col))


def incidence_from_wide(df: DataFrame, unit: str, cols: list[str]) -> DataFrame:
    tall = df.select(unit, *[F.col(c).cast("double").alias(c) for c in cols]).unpivot(unit, cols, "col_id", "value")
    return incidence_from_long(tall, unit, "col_id", "value")


def incidence_from_array(df: DataFrame, unit: Column | str, array: Column | str, keep: Callable[[Column], Column] = lambda x: x != 0) -> DataFrame:
    tall = df.select(_c(unit).alias("unit_id"), F.posexplode(_c(array)).alias("col_id", "value"))
    return binarize(tall.filter(keep(F.col("value"))).select("unit_id", "col_id"))


def incidence_from_map(df: DataFrame, unit: Column | str, json: Column | str, name: bool = True) -> DataFrame:
    """Cells of a JSON object: its names, or name=value pairs."""
    entry = F.explode(F.map_entries(F.from_json(_c(json), "map<string,bigint>")))
    tall = df.select(_c(unit).alias("unit_id"), entry.alias("e"))
    col = F.col("e.key") if name else F.concat_ws("=", F.col("e.key"), F.col("e.value").cast("string"))
    return binarize(_pairs(tall, "unit_id", col))


def _terms(text: Column | str, pattern: str) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(_c(text)), F.lit(pattern), F.lit(0)))


def incidence_from_text(df: DataFrame, unit: Column | str, text: Column | str, pattern: str = WORDS) -> DataFrame:
    """Terms are made distinct inside a row before they are exploded, which spares most of the shuffle."""
    return binarize(df.select(_c(unit).alias("unit_id"), F.explode(_terms(text, pattern)).alias("col_id")).filter(F.col("unit_id").isNotNull()))


def rows_from_text(df: DataFrame, unit: Column | str, text: Column | str, pattern: str = WORDS) -> DataFrame:
    """(unit_id, cols): the same cells as an array of distinct terms for each row of the table."""
    return df.select(_c(unit).alias("unit_id"), _terms(text, pattern).alias("cols")).filter(F.col("unit_id").isNotNull())


def incidence_from_time(df: DataFrame, unit: Column | str, ts: Column | str, width: str) -> DataFrame:
    return binarize(_pairs(df, unit, F.date_trunc(width, _c(ts))))


def incidence_from_bins(df: DataFrame, unit: Column | str, number: Column | str, low: float, high: float, bins: int) -> DataFrame:
    """Histogram buckets 1..bins, with 0 and bins + 1 for what lies outside: every unit fills one column."""
    return binarize(_pairs(df, unit, F.width_bucket(_c(number).cast("double"), F.lit(low), F.lit(high), F.lit(bins))))
