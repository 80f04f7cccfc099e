"""Grouping strategies: partitions of the columns into runs of an order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.functions.keyed import keyed_uniform
from quietcount.operators.core import dense_position


def assign(pos: Column, w: Column | int, d: Column | int) -> Column:
    """Group of a position: `w` to a group, of which there are d // w (at least one); the last takes the remainder."""
    w = w if isinstance(w, Column) else F.lit(int(w))
    d = d if isinstance(d, Column) else F.lit(int(d))
    groups = F.greatest(F.lit(1), F.floor(d / w))
    return F.least(F.floor(pos / w), groups - 1).cast("int")


def random_order(domain: DataFrame, runs: DataFrame, key: str = "42", large: bool = False) -> DataFrame:
    """(run, col_idx, pos): a permutation that no data enters."""
    drawn = runs.join(domain.select("col_idx")).withColumn("_u", keyed_uniform(key, "perm", F.col("run"), F.col("col_idx")))
    return dense_position(drawn, [F.col("_u"), F.col("col_idx")], "pos", ["run"], large).select("run", "col_idx", "pos")


def score_order(scores: DataFrame, score: str, large: bool = False) -> DataFrame:
    """(run, col_idx, pos) by a score, ties by column."""
    return dense_position(scores, [F.col(score), F.col("col_idx")], "pos", ["run"], large).select("run", "col_idx", "pos")


def groups_of(order: DataFrame, w: int, d: int) -> DataFrame:
    return order.withColumn("grp", assign(F.col("pos"), w, d))


def group_sets(groups: DataFrame) -> DataFrame:
    """The strategy as sets of columns."""
    return groups.groupBy("run", "grp").agg(F.array_sort(F.collect_set("col_idx")).alias("columns"))


def group_sizes(groups: DataFrame) -> DataFrame:
    return groups.groupBy("run", "grp").agg(F.count(F.lit(1)).alias("size"))


def group_sensitivity_actual(incidence: DataFrame, domain: DataFrame, groups: DataFrame) -> DataFrame:
    """By run, the most that one unit adds to all group means together: checks the bound on the data."""
    mine = incidence.join(domain, "col_id").join(groups.select("run", "col_idx", "grp"), "col_idx")
    part = mine.groupBy("run", "unit_id", "grp").agg(F.count(F.lit(1)).alias("m")).join(group_sizes(groups), ["run", "grp"])
    return part.groupBy("run", "unit_id").agg(F.sum(F.col("m") / F.col("size")).alias("s")).groupBy("run").agg(F.max("s").alias("sensitivity"))


def grouping_quality(groups: DataFrame, counts: DataFrame, w: int, d: int) -> DataFrame:
    """Smoothing error of a strategy, of the grouping by true counts, and their ratio, by run."""
    inside = W.partitionBy("run", "grp")
    error = lambda g: g.join(counts, "col_idx").withColumn("e", F.abs(F.col("cnt") - F.avg("cnt").over(inside))).groupBy("run").agg(F.sum("e").alias("e"))
    best = groups_of(score_order(groups.select("run", "col_idx").join(counts, "col_idx"), "cnt"), w, d)
    both = error(groups).join(error(best).withColumnRenamed("e", "e_best"), "run")
    return both.select("run", F.round("e", 6).alias("smoothing_error"), F.round("e_best", 6).alias("best_error"), F.round(F.col("e") / F.col("e_best"), 6).alias("ratio"))
