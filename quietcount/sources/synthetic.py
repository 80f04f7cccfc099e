"""A skewed sparse matrix of any size, made where it is used: for measurements beyond the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.functions.keyed import fast_uniform


def sparse_matrix(spark: SparkSession, rows: int, columns: int, longest: int, skew: float = 2.0, key: str = "42", partitions: int | None = None) -> DataFrame:
    """(unit_id, col_id): rows of 1 to `longest` draws of columns, of which low ones are commoner the larger `skew` is.

    Every cell follows from its row and place, so any part can be made again alike.
    """
    units = spark.range(0, rows, 1, partitions) if partitions else spark.range(rows)
    length = F.floor(fast_uniform(key, "length", F.col("id")) * longest).cast("int") + 1
    drawn = units.select(F.col("id").alias("unit_id"), F.explode(F.sequence(F.lit(1), length)).alias("place"))
    col = F.floor(F.pow(fast_uniform(key, "column", F.col("unit_id"), F.col("place")), F.lit(float(skew))) * columns).cast("long")
    return drawn.select("unit_id", col.alias("col_id")).dropDuplicates(["unit_id", "col_id"])
