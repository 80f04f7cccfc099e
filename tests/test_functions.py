import math

import pytest
from pyspark.sql import functions as F

from quietcount.functions import keyed


def test_noise_law(spark):
    z = spark.range(100_000).select(keyed.keyed_laplace("1", "law", 3.0, F.col("id")).alias("z"))
    row = z.agg(F.avg(F.abs("z")).alias("m"), F.avg(F.col("z") * F.col("z")).alias("v"), F.avg((F.col("z") > 0).cast("int")).alias("p")).first()
    assert abs(row["m"] - 3.0) < 0.05 and abs(row["v"] - 18.0) < 0.8 and abs(row["p"] - 0.5) < 0.01


def test_draws_by_purpose_are_independent(spark):
    df = spark.range(50_000).select(keyed.keyed_uniform("1", "a", F.col("id")).alias("a"), keyed.keyed_uniform("1", "b", F.col("id")).alias("b"), keyed.fast_uniform("1", "b", F.col("id")).alias("f"))
    row = df.agg(F.corr("a", "b").alias("c"), F.min("a").alias("lo"), F.max("a").alias("hi"), F.avg("f").alias("f")).first()
    assert abs(row["c"]) < 0.02 and 0 < row["lo"] and row["hi"] < 1 and abs(row["f"] - 0.5) < 0.01


def test_geometric_noise(spark):
    z = spark.range(50_000).select(keyed.keyed_geometric("1", "g", 2.0, F.col("id")).alias("z"))
    row = z.agg(F.avg("z").alias("m"), F.variance("z").alias("v")).first()
    p = math.exp(-0.5)
    assert abs(row["m"]) < 0.06 and abs(row["v"] - 2 * p / (1 - p) ** 2) < 0.4


@pytest.mark.parametrize("delta", [1, 2, 55, 436, 17_000])
@pytest.mark.parametrize("eps", [0.1, math.log(2), math.log(3)])
def test_row_rate(delta, eps):
    rate = keyed.row_sampling_rate(eps / 2, delta)
    assert 0.0 <= rate <= 1.0 / delta + 1e-12
    if eps / 2 * delta < 300:
        assert keyed.sampling_amplification(eps / 2 * delta, rate) == pytest.approx(eps / 2, rel=1e-9)


def test_row_rate_does_not_overflow():
    assert keyed.row_sampling_rate(math.log(3) / 2, 17_000) == 0.0


def test_sql_functions(spark):
    keyed.register(spark)
    a = spark.sql("SELECT keyed_uniform('42|release|1|5') AS u, keyed_laplace('42|release|1|5', 2.0D) AS z, row_sampling_rate(0.5D, 3) AS r").first()
    b = spark.range(1).select(keyed.keyed_uniform("42", "release", F.lit(1), F.lit(5)).alias("u"), keyed.keyed_laplace("42", "release", 2.0, F.lit(1), F.lit(5)).alias("z")).first()
    assert a["u"] == b["u"] and a["z"] == pytest.approx(b["z"]) and a["r"] == pytest.approx(keyed.row_sampling_rate(0.5, 3))


def test_table_functions(spark, sf_dir):
    from quietcount.functions import sqlapi

    sqlapi.register(spark, sf_dir)
    assert [tuple(r) for r in spark.sql("SELECT * FROM group_bounds(10, 3) ORDER BY grp").collect()] == [(0, 0, 3), (1, 3, 6), (2, 6, 10)]
    assert [r["w"] for r in spark.sql("SELECT w FROM candidate_sizes(10, 4, 1.0D) ORDER BY w").collect()] == [1, 2, 4, 8, 10]
    one = spark.sql("SELECT p_partkey, count(*) + keyed_laplace(concat_ws('|', 'secret', 'release', p_partkey), 13 / 0.5D) AS released FROM part LEFT JOIN lineitem ON p_partkey = l_partkey GROUP BY p_partkey")
    assert one.count() == spark.table("part").count()
