"""Which method wins, on the two workloads where the published order can be expected (enough counts over the noise)."""

import math
import os

import pytest

from quietcount.plans import experiments

BIG = "/root/testdata/sf0.1"
pytestmark = pytest.mark.skipif(not os.path.isdir(BIG), reason="needs the larger tables")


@pytest.mark.parametrize("workload", ["documents_publicterms", "customers_brandsizes"])
def test_order_of_methods(spark, workload):
    names = ["laplace_counts", "fourier_counts", "smooth_random", "smooth_sampled_none", "smooth_sampled_row", "smooth_sampled_column", "smooth_tuned"]
    rows = experiments.compare(spark, BIG, [workload], names, runs=4, budgets=(math.log(2),)).collect()
    mae = {r["method"]: r["mae"] for r in rows}
    print(mae)
    assert mae["smooth_tuned"] < min(mae["laplace_counts"], mae["fourier_counts"], mae["smooth_random"])
    assert mae["smooth_sampled_column"] < mae["smooth_sampled_none"] < mae["smooth_sampled_row"]


def test_tuning_gap(spark):
    """The privately chosen size is nearly as good as the best one."""
    rows = experiments.tuning_gaps(spark, BIG, ["customers_brandsizes"], runs=3).collect()
    assert all(r["gap"] < 0.1 for r in rows)


def test_theory(spark):
    rows = experiments.theory_table(spark, BIG, ["customers_brandsizes", "orders_lineflags"]).collect()
    assert all(r["violations"] == 0 and r["mse_col_exact"] <= r["mse_col_bound"] <= r["mse_row"] for r in rows)
