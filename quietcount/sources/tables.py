"""Tables in, releases out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str, names: list[str] | None = None, views: bool = False) -> dict[str, DataFrame]:
    out = {n: table(spark, sf_dir, n) for n in names or NAMES}
    if views:
        for n, df in out.items():
            df.createOrReplaceTempView(n)
    return out


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None) -> DataFrame:
    """Parquet, ORC, CSV (with header) or JSON; the text kinds need a schema, so that no pass infers one."""
    reader = spark.read.option("header", True) if kind == "csv" else spark.read
    if schema:
        reader = reader.schema(schema)
    elif kind in ("csv", "json"):
        raise ValueError(f"{kind} needs a schema")
    return reader.format(kind).load(path)


def publish(release: DataFrame, path: str, run: int | None = None) -> None:
    """Write a release once; a second write to the same place is an error, as a database is published once."""
    out = release if run is None else release.filter(F.col("run") == run)
    out.write.mode("errorifexists").parquet(path)
