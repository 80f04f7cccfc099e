"""SQL entry: functions and table functions, so that releases can be written as statements."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from quietcount.functions import keyed
from quietcount.sources.tables import load_tables


@udtf(returnType="w: int")
class CandidateSizes:
    """Group sizes to try: powers of 1 + growth, the sensitivity and the number of columns."""

    def eval(self, d: int, delta: int, growth: float):
        sizes, k = {min(d, delta), d}, 0
        while (w := int((1 + growth) ** k)) <= d:
            sizes.add(w)
            k += 1
        for w in sorted(sizes):
            yield (w,)


@udtf(returnType="grp: int, low: int, high: int")
class GroupBounds:
    """Positions [low, high) of the groups of w among d columns; the last takes the remainder."""

    def eval(self, d: int, w: int):
        groups = max(1, d // w)
        for g in range(groups):
            yield g, g * w, d if g == groups - 1 else (g + 1) * w


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """keyed_uniform, keyed_laplace, row_sampling_rate, candidate_sizes, group_bounds, and the tables as views."""
    keyed.register(spark)
    spark.udtf.register("candidate_sizes", CandidateSizes)
    spark.udtf.register("group_bounds", GroupBounds)
    if sf_dir is not None:
        load_tables(spark, sf_dir, views=True)
