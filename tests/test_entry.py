import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from quietcount.sources.tables import NAMES

#: A spread over all families; the driver compares every query.
PICKED = [
    "counts_customers_parts", "profile_documents_labels", "sensitivity_users_props", "bounded_contributions_documents_publicterms_cap8",
    "column_sample_customers_brandsizes", "sample_counts_row_orders_lineflags", "mse_by_column_customers_nations", "random_groups_orders_lineflags",
    "group_sensitivity_customers_brandsizes", "laplace_counts_customers_brands", "smooth_random_users_hours", "smooth_sampled_column_customers_brands",
    "smooth_tuned_parts_suppliers", "tuning_gap_users_eventtypes", "fourier_counts_customers_weeks", "rollup_release", "asof_release", "windowed_release_batch", "session_release_batch", "smooth_tuned_documents_labels", "fourier_optimal_users_hours", "audit_release_values", "errors_by_method_customers_brands", "rate_ordering_violations_orders_parts", "noise_scales", "keyed_draws",
]


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in NAMES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    a, b = entry.queries()[name](spark, sf_dir).toPandas(), con.execute(entry.oracle_sql()[name]).df()
    columns = sorted(a.columns)
    assert columns == sorted(b.columns) and len(a) == len(b)
    a, b = (x[columns].sort_values(columns, ignore_index=True) for x in (a, b))
    for c in columns:
        assert ((a[c] == b[c]) | (pd.isna(a[c]) & pd.isna(b[c]))).all(), c


def test_entry(spark):
    assert entry.entry(spark).count() == 200


def test_stream_equals_its_windows(spark, sf_dir, tmp_path):
    from pyspark.sql import functions as F

    from quietcount.operators.budget import Ledger
    from quietcount.streaming import windowed

    events = spark.read.parquet(f"{sf_dir}/events.parquet").filter("NOT (event_type = 'view' AND day(ts) < 10)")
    events.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    ledger = Ledger(1e12)
    query = windowed.windowed_release(stream, str(tmp_path / "out"), str(tmp_path / "state"), cap=5, eps=1e9, secret="a secret for tests only", ledger=ledger)
    query.processAllAvailable()
    query.stop()
    rows = spark.read.parquet(str(tmp_path / "out")).withColumn("d", F.to_date(F.timestamp_seconds("start"))).collect()
    got = {(r["d"], r["event_type"]): round(r["released"]) for r in rows}
    true = {(r["d"], r["event_type"]): r["n"] for r in events.groupBy(F.to_date("ts").alias("d"), "event_type").agg(F.countDistinct("user_id").alias("n")).collect()}
    days = {d for d, _ in got}
    assert len(got) == len(rows) == len(days) * len(windowed.TYPES)  # every type in every window, untouched ones too
    assert all(true.get(k, 0) == v for k, v in got.items()) and 0 in got.values()
    assert len({k[0] for k in true} - days) <= 1  # the last window is still open
    assert len(ledger.entries) == len(days)


@pytest.mark.parametrize("name", ["audit_exact_grouping", "audit_release_values", "domain_users_props", "domain_vectors_dims", "keyed_draws", "noise_scales", "row_sampling_rates"])
def test_query_reads_its_table(spark, tmp_path, name):
    """Without the given tables there is nothing to compute from; these queries made their data up."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, str(tmp_path))
