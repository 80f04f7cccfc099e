import math
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from quietcount.operators import audit, core, fourier, grouping, measures, methods, sampling, theory, tuning
from quietcount.operators.budget import BudgetError, Ledger, release_key
from quietcount.plans import experiments
from quietcount.sources import incidence as adapt

EPS = math.log(2)


def cells(spark, rows):
    return spark.createDataFrame(rows, "unit_id long, col_id long")


def domain(spark, d):
    return spark.createDataFrame([(i, i) for i in range(d)], "col_id long, col_idx int")


def counts(spark, values):
    return spark.createDataFrame(list(enumerate(values)), "col_idx int, cnt long")


@pytest.fixture(scope="module")
def small(spark):
    rng = np.random.default_rng(3)
    rows = [(u, int(c)) for u in range(300) for c in rng.choice(24, size=rng.integers(0, 7), replace=False, p=np.arange(1, 25) / 300)]
    inc = cells(spark, rows).cache()
    return inc, domain(spark, 24)


@pytest.mark.parametrize("d,w,sizes", [(10, 3, [3, 3, 4]), (10, 6, [10]), (10, 10, [10]), (10, 1, [1] * 10), (12, 4, [4, 4, 4]), (1, 1, [1]), (3, 9, [3])])
def test_group_shapes(spark, d, w, sizes):
    order = spark.range(d).select(F.lit(1).alias("run"), F.col("id").cast("int").alias("col_idx"), F.col("id").cast("int").alias("pos"))
    got = [r["size"] for r in grouping.group_sizes(grouping.groups_of(order, w, d)).orderBy("grp").collect()]
    assert got == sizes


def test_binarisation_and_zero_columns(spark):
    df = spark.createDataFrame([(1, 0, 2.0), (1, 0, 5.0), (1, 1, 0.0), (2, 1, None), (2, 2, -1.0), (None, 2, 1.0)], "u long, c long, v double")
    inc = adapt.incidence_from_long(df, "u", "c", "v")
    assert sorted(map(tuple, inc.collect())) == [(1, 0), (2, 2)]
    assert {r["col_idx"]: r["cnt"] for r in core.column_counts(inc, domain(spark, 4)).collect()} == {0: 1, 1: 0, 2: 1, 3: 0}
    assert core.observed_delta(inc.limit(0)) == 1


def test_adapters(spark):
    df = spark.createDataFrame([(1, [0.5, -1.0, 0.0], '{"a": 1, "b": 2}', "Uno dos uno", 7.0), (2, None, None, None, None)], "u long, v array<double>, j string, t string, x double")
    assert sorted(r["col_id"] for r in adapt.incidence_from_array(df, "u", "v").collect()) == [0, 1]
    assert sorted(r["col_id"] for r in adapt.incidence_from_map(df, "u", "j").collect()) == ["a", "b"]
    assert sorted(r["col_id"] for r in adapt.incidence_from_map(df, "u", "j", name=False).collect()) == ["a=1", "b=2"]
    assert sorted(r["col_id"] for r in adapt.incidence_from_text(df, "u", "t").collect()) == ["dos", "uno"]
    assert [tuple(r) for r in adapt.incidence_from_bins(df, "u", "x", 0.0, 10.0, 5).collect()] == [(1, 4)]
    wide = spark.createDataFrame([(1, 1, 0), (2, 1, 1)], "u long, a int, b int")
    assert adapt.incidence_from_wide(wide, "u", ["a", "b"]).count() == 3


def test_large_positions_agree(spark):
    df = spark.range(1000).select(F.xxhash64("id").alias("h"))
    a = {r["h"]: r["p"] for r in core.dense_position(df, [F.col("h").asc()], "p").collect()}
    b = {r["h"]: r["p"] for r in core.dense_position(df, [F.col("h").asc()], "p", large=True).collect()}
    assert a == b
    runs = df.crossJoin(methods.runs_frame(spark, 3)).withColumn("s", F.xxhash64("h", "run"))
    a, b = ({(r["run"], r["h"]): r["p"] for r in core.dense_position(runs, [F.col("s").asc()], "p", ["run"], large).collect()} for large in (False, True))
    assert a == b and len(a) == 3000


def test_counterexample_of_exact_grouping(spark):
    """Counts 11, 13, 13, 14 group as 1,2 | 3,4; without one unit of the third column as 1,3 | 2,4."""
    assert [r["cnt"] for r in core.column_counts(experiments.audit_database(spark), domain(spark, 4)).orderBy("col_idx").collect()] == [11, 13, 13, 14]
    assert [r["cnt"] for r in core.column_counts(experiments.audit_database(spark, 0), domain(spark, 4)).orderBy("col_idx").collect()] == [11, 13, 12, 14]
    runs = methods.runs_frame(spark, 60)
    events = [audit.grouping_events(grouping.groups_of(grouping.score_order(runs.join(counts(spark, v)), "cnt"), 2, 4)) for v in ([11, 13, 13, 14], [11, 13, 12, 14])]
    got = {r["event"]: r["log_ratio"] for r in audit.privacy_audit(*events, 60).collect()}
    assert got == {"0,1;2,3": math.inf, "0,2;1,3": math.inf}
    with pytest.raises(methods.NotPrivateError):
        methods.smooth_exact_grouping(counts(spark, [1, 2]), 2, 1, EPS)


def test_sampled_grouping_keeps_its_budget(spark):
    rows = experiments.audit_sampled(spark, 3000, eps=1.0).collect()
    assert rows and all(r["log_ratio"] <= 0.5 + r["slack"] for r in rows)
    rows = experiments.audit_values(spark, 3000, eps=1.0).collect()
    assert rows and all(r["log_ratio"] <= 1.0 + r["slack"] for r in rows)


def test_group_sensitivity_bound(spark, small):
    inc, dom = small
    delta = core.observed_delta(inc)
    for w in (1, 3, delta, 12):
        groups = methods.sampled_groups(inc, dom, 24, delta, EPS, runs=2, w=w)
        assert all(r["sensitivity"] <= delta / w + 1e-9 for r in grouping.group_sensitivity_actual(inc, dom, groups).collect())


def test_column_sample(spark, small):
    inc, dom = small
    runs = methods.runs_frame(spark, 40)
    picked = sampling.by_column(inc, runs)
    units = inc.select("unit_id").distinct().count()
    assert {r["count"] for r in picked.groupBy("run").count().collect()} == {units}
    assert sampling.by_column(inc.unionByName(inc), runs).exceptAll(picked).count() == 0  # repeats don't matter
    mean = {r["col_idx"]: r["m"] for r in sampling.sample_counts(picked, dom, runs).groupBy("col_idx").agg(F.avg("cs").alias("m")).collect()}
    mse = {r["col_idx"]: r for r in theory.mse_by_column(inc, dom, core.observed_delta(inc), EPS).collect()}
    assert all(abs(mean[c] - r["gamma"] * r["cnt"]) < 4 * math.sqrt(r["cnt"] / 40) + 0.5 for c, r in mse.items())


def test_row_sample_rate(spark, small):
    inc, _ = small
    runs = methods.runs_frame(spark, 100)
    kept = sampling.by_row(inc, runs, 0.2).select("run", "unit_id").distinct().count() / (100 * inc.select("unit_id").distinct().count())
    assert abs(kept - 0.2) < 0.02


def test_theory_order(spark, small):
    inc, dom = small
    delta = core.observed_delta(inc)
    assert theory.rate_ordering_violations(theory.mse_by_column(inc, dom, delta, EPS), delta).count() == 0


def test_equivalences(spark, small):
    inc, dom = small
    c, delta = core.column_counts(inc, dom).cache(), core.observed_delta(inc)
    rows = lambda df: sorted((r["run"], r["col_idx"], round(r["released"], 6)) for r in df.collect())
    tuned = methods.smooth_tuned(inc, c, dom, 24, delta, EPS, candidates=[delta])
    assert rows(tuned) == rows(methods.smooth_sampled(inc, c, dom, 24, delta, EPS))
    huge = methods.smooth_sampled(inc, c, dom, 24, delta, 1e9, sampling="none")
    exact = methods.smooth_exact_grouping(c, 24, delta, 1e9, allow_non_private=True)
    assert np.allclose([x[2] for x in rows(huge)], [x[2] for x in rows(exact)], atol=1e-3)
    released = methods.smooth_random(c, dom, 24, delta, 1e9)
    assert released.agg(F.sum("released")).first()[0] == pytest.approx(c.agg(F.sum("cnt")).first()[0], abs=1e-3)
    sums = core.summarise(inc, dom, 2)
    assert (sums.delta, sums.d) == (delta, 24) and rows(methods.smooth_sampled(inc, sums.counts, dom, 24, delta, EPS, runs=2, summary=sums)) == rows(methods.smooth_sampled(inc, c, dom, 24, delta, EPS, runs=2))
    one = core.one_pass(inc)
    assert sorted((r["col_id"], r["n"]) for r in one.groupBy("col_id").agg(F.count("*").alias("n")).collect()) == sorted((r["col_idx"], r["cnt"]) for r in c.filter("cnt > 0").collect())
    picked = {(r["unit_id"], r["col_id"]) for r in one.filter("sampled").collect()}
    assert picked == {(r["unit_id"], r["col_id"]) for r in sampling.by_column(inc, methods.runs_frame(spark)).collect()}


@pytest.mark.parametrize("objective", tuning.OBJECTIVES)
def test_prefix_scores_equal_explode(spark, small, objective):
    inc, dom = small
    delta = core.observed_delta(inc)
    est, a = methods.tuning_scores(inc, dom, 24, delta, EPS, objective=objective, strategy="explode")
    a = {r["w"]: r["l1"] for r in a.collect()}
    for parts in (2_000_000, 10):
        b = {r["w"]: r["l1"] for r in tuning.score_prefix(est, 24, delta, EPS / 2, objective, part_groups=parts).collect()}
        assert a.keys() == b.keys() and all(a[w] == pytest.approx(b[w], rel=1e-9) for w in a)
    c = {r["w"]: r["l1"] for r in tuning.score_prefix(est, 24, delta, EPS / 2, objective, ascending=False).collect()}
    assert all(a[w] == pytest.approx(c[w], rel=1e-9) for w in a)


@pytest.mark.parametrize("d", [64, 65])
def test_fourier(spark, d):
    wave = [round(50 + 30 * math.sin(2 * math.pi * i / d)) for i in range(d)]
    c, runs = counts(spark, wave), methods.runs_frame(spark)
    full = [r["released"] for r in methods.fourier_counts(c, 3, 1e12, rho=d).orderBy("col_idx").collect()]
    assert np.allclose(full, wave, atol=1e-6)
    for rho in (1, 5, fourier.half_spectrum(d)):
        direct = fourier.inverse(fourier.coefficients(c, runs, d, rho, 3, EPS), d).orderBy("col_idx").collect()
        fft = methods.fourier_counts(c, 3, EPS, rho=rho).orderBy("col_idx").collect()
        assert np.allclose([r["released"] for r in direct], [r["released"] for r in fft], atol=1e-6)
        long = fourier.fourier_long(c, runs, d, 3, EPS, rho).orderBy("col_idx").collect()
        assert np.allclose([r["released"] for r in long], [r["released"] for r in fft], atol=1e-6)
    assert fourier.best_rho(np.array(wave, dtype=float), 3, EPS) <= 4


def test_measures_and_postprocessing(spark):
    rel = spark.createDataFrame([(1, 0, -2.0), (1, 1, 12.0)], "run int, col_idx int, released double")
    row = measures.errors(rel, counts(spark, [0, 10]), 5000).first()
    assert row["mae"] == 2.0 and row["l1"] == 4.0 and row["mre"] == pytest.approx((2 / 5 + 2 / 10) / 2)
    from quietcount.operators.smoothing import postprocess

    assert [r["released"] for r in postprocess(rel, 0.0, 11.0).orderBy("col_idx").collect()] == [0.0, 11.0]


def test_two_levels_sampled_beats_random(spark):
    """Half of the columns count 10, half many: grouping by a sample keeps them apart, random grouping doesn't."""
    rows = [(u, c) for u in range(600) for c in range(0, 20, 2) if (u * 7 + c) % 3] + [(u, c) for u in range(10) for c in range(1, 20, 2)]
    inc, dom = cells(spark, rows), domain(spark, 20)
    c, delta = core.column_counts(inc, dom).cache(), core.observed_delta(inc)
    mae = lambda rel: measures.mean_errors(measures.errors(rel, c, 600)).first()["mae"]
    sampled = mae(methods.smooth_sampled(inc, c, dom, 20, delta, EPS, runs=5, w=5))
    assert sampled < 0.6 * mae(methods.smooth_random(c, dom, 20, delta, EPS, runs=5))


SECRET = "a secret of the curator's own"


def _release(inc, dom, ledger, method="laplace_counts", **options):
    own = {"delta1": 6, "eps": 0.5, "secret": SECRET, "ledger": ledger, "dataset": "x", "unit": "unit_id"} | options
    return methods.release(method, inc, dom, **own)


def test_release_and_ledger(spark, small, tmp_path):
    inc, dom = small
    place = str(tmp_path / "ledger")
    ledger = Ledger(2.0, spark, place)
    out = _release(inc, dom, ledger, "smooth_tuned", eps=EPS, runs=2)
    assert out.columns == ["run", "col_idx", "col_id", "released"] and out.count() == 48
    again = Ledger(2.0, spark, place)  # as another session reads it
    assert again.spent("x", "unit_id") == pytest.approx(2 * EPS) and again.spent("y", "unit_id") == 0
    with pytest.raises(BudgetError):
        _release(inc, dom, again, eps=1.5)
    entry = again.frame(spark).first()
    assert entry["method"] == "smooth_tuned" and entry["private"] and entry["eps_group"] == pytest.approx(EPS)
    _release(inc, dom, again, eps=0.1, dataset="y", domain_source="observed")
    assert not again.entries[-1][9]
    with pytest.raises(Exception, match="exists"):
        _release(inc, dom, ledger, eps=0.1)  # its entry's number is taken meanwhile
    from quietcount.sources.tables import publish

    publish(out, str(tmp_path / "release"), run=1)
    with pytest.raises(Exception, match="exists"):
        publish(out, str(tmp_path / "release"), run=1)
    for wrong in ({"method": "unknown"}, {"secret": "short"}, {"delta1": 0}, {"dataset": ""}, {"delta_source": "guessed"}):
        with pytest.raises(ValueError):
            _release(inc, dom, Ledger(9.0), **wrong)
    with pytest.raises(methods.NotPrivateError):
        _release(inc, dom, Ledger(9.0), "smooth_exact_grouping")


def test_two_releases_share_no_noise(spark, small):
    """With common noise the true counts would follow from two releases of different budgets."""
    inc, dom = small
    ledger = Ledger(9.0)
    a, b = ({r["col_idx"]: r["released"] for r in _release(inc, dom, ledger, eps=e).collect()} for e in (0.2, 0.5))
    true = {r["col_idx"]: r["cnt"] for r in core.column_counts(inc, dom).collect()}
    solved = {c: (0.5 * b[c] - 0.2 * a[c]) / 0.3 for c in a}
    assert sum(abs(solved[c] - true[c]) < 0.01 for c in a) == 0
    same = {r["col_idx"]: r["released"] for r in _release(inc, dom, Ledger(9.0), eps=0.2).collect()}
    assert same == a  # the same entry of the same ledger is the same release
    assert release_key(SECRET, 1) != release_key(SECRET, 2)


def test_release_bounds_contributions(spark, small):
    """A declared sensitivity that is too small is made true, whatever the data."""
    inc, dom = small
    rel = _release(inc, dom, Ledger(1e9), delta1=2, eps=1e8, delta_source="declared").collect()
    lengths = [r["n_cols"] for r in core.row_lengths(inc).collect()]
    assert round(sum(r["released"] for r in rel)) == sum(min(2, n) for n in lengths) < sum(lengths)
    whole = _release(inc, dom, Ledger(9.0), noise="geometric").collect()
    assert all(r["released"] == round(r["released"]) for r in whole)


def test_same_release_under_any_partitioning(spark, small):
    inc, dom = small
    got = [sorted((r["col_idx"], round(r["released"], 9)) for r in _release(inc.repartition(n), dom, Ledger(9.0), "smooth_tuned").collect()) for n in (1, 7)]
    assert got[0] == got[1]


def test_debiased_estimate(spark):
    """Flat counts: without the noise's share the sample says that columns are alike, and wide groups win."""
    inc, dom = cells(spark, [(u, (u * 7 + k) % 40) for u in range(400) for k in range(10)]), domain(spark, 40)
    c = core.column_counts(inc, dom).cache()
    mae = {e: measures.mean_errors(measures.errors(methods.smooth_tuned(inc, c, dom, 40, 10, EPS, runs=4, estimate=e), c, 400)).first()["mae"] for e in ("delta", "debiased")}
    assert mae["debiased"] <= mae["delta"]


def test_histogram_case(spark):
    """Where every unit fills one column, random grouping adds the direct method's noise, and rows are all kept."""
    from quietcount.functions.keyed import noise_scales, row_sampling_rate

    s = noise_scales(1, EPS)
    assert s["smooth_random"] == s["laplace_counts"] and row_sampling_rate(EPS / 2, 1) == 1.0


def test_bounded_contributions(spark, small):
    inc, _ = small
    out = core.bound_contributions(inc, 2)
    assert core.observed_delta(out) == 2 and out.exceptAll(inc).count() == 0


def test_synthetic_matrix(spark):
    from quietcount.sources.synthetic import sparse_matrix

    a = sparse_matrix(spark, 500, 1000, 20)
    assert a.exceptAll(sparse_matrix(spark, 500, 1000, 20, partitions=7)).count() == 0
    assert core.observed_delta(a) <= 20 and a.select("unit_id").distinct().count() == 500
    low, high = (a.filter(c).count() for c in ("col_id < 100", "col_id >= 900"))
    assert low > 3 * high


def test_scores_of_all_sizes_at_their_formula(monkeypatch):
    """Every size in any order, at more columns than d * d steps allow, without a step for each size and column."""
    from quietcount.functions.keyed import laplace_array, uniform_array

    draw = lambda w, grp: uniform_array("42", "tunenoise", np.full(len(w), 1), w, grp)
    rng = np.random.default_rng(5)
    for values in (np.zeros(1), np.full(40, 3.0), np.sort(rng.laplace(0, 300, 257)), rng.poisson(30, 200).astype(float), np.concatenate([np.zeros(100), np.full(101, 1e6)])):
        d, unit = len(values), 250.0
        ascending = bool((np.diff(values) >= 0).all())
        for objective in ("simulated", "expected") if ascending else ("simulated",):
            got = tuning.score_sizes(values, np.arange(1, d + 1), unit, objective, draw, ascending, at_once=50)
            for w in range(1, d + 1):
                grp = np.minimum(np.arange(d) // w, max(1, d // w) - 1)
                mean = np.bincount(grp, weights=values) / np.bincount(grp)
                if objective == "simulated":
                    mean = mean + laplace_array(draw(np.full(len(mean), w), np.arange(len(mean))), unit / w)
                gap = np.abs(mean[grp] - values)
                assert got[w - 1] == pytest.approx((gap + (unit / w * np.exp(-gap / (unit / w)) if objective == "expected" else 0)).sum(), rel=1e-9, abs=1e-6), (objective, w)
    monkeypatch.setattr(tuning, "score_one", None)  # d steps a size
    for objective, values, ascending in (("expected", np.sort(rng.laplace(0, 300, 60_000)), True), ("simulated", rng.poisson(30, 60_000).astype(float), False)):
        assert len(tuning.score_sizes(values, np.arange(7, 60_001, 40), 250.0, objective, draw, ascending)) == 1500


def test_noise_of_arrays_is_that_of_columns(spark):
    from quietcount.functions.keyed import keyed_laplace, laplace_array, uniform_array

    rows = spark.range(500).select(F.col("id"), keyed_laplace("4%d2", "tunenoise", 7.0, F.lit(3), F.col("id"), F.lit(5)).alias("z")).orderBy("id").collect()
    ids = np.arange(500)
    assert np.allclose([r["z"] for r in rows], laplace_array(uniform_array("4%d2", "tunenoise", np.full(500, 3), ids, np.full(500, 5)), 7.0), rtol=1e-12)


def test_many_runs_are_one_plan(spark, small):
    """4000 runs made a plan of 250 unions; now the plan doesn't grow, and the draws are those of a few runs at a time."""
    inc, _ = small
    few = [core.picks(inc, list(range(k, min(k + 10, 38))), "42", "col_id") for k in range(1, 38, 10)]
    alone = few[0].unionByName(few[1]).unionByName(few[2]).unionByName(few[3])
    many = core.picks(inc, list(range(1, 38)), "42", "col_id")
    assert many.count() == alone.count() and many.exceptAll(alone).count() == 0
    sizes = [len(core.picks(inc, list(range(1, n + 1)), "42", "col_id")._jdf.queryExecution().analyzed().toString()) for n in (40, 4000)]
    assert sizes[1] < 2 * sizes[0]


def test_expected_sizes_ship_few_copies(spark):
    """At 1.2 million columns the vector goes to at most a dozen tasks, which aren't put together for their few bytes."""
    est = spark.range(10).selectExpr("1 AS run", "id AS col_idx", "cast(id AS int) AS pos", "cast(id AS double) AS est")
    plan = tuning.score_prefix(est, 1_200_000, 40, 0.35, "expected")._jdf.queryExecution().executedPlan().toString()
    tasks = re.findall(r"hashpartitioning\(part#\d+, (\d+)\), REPARTITION_BY_NUM", plan)
    assert tasks and int(tasks[0]) <= 4 * 12


@pytest.mark.parametrize("block", [1, 5, 8, 23])
def test_blocks_score_as_the_whole_vector(spark, small, block):
    """Whatever the length of blocks, all sizes are scored, in each run, as by the plan that tries them one by one."""
    inc, dom = small
    delta = core.observed_delta(inc)
    for objective in tuning.OBJECTIVES:
        est, a = methods.tuning_scores(inc, dom, 24, delta, EPS, runs=2, objective=objective, strategy="explode")
        a = {(r["run"], r["w"]): r["l1"] for r in a.collect()}
        for parts, ascending in ((2_000_000, True), (40, False)):
            b = {(r["run"], r["w"]): r["l1"] for r in tuning.score_prefix(est, 24, delta, EPS / 2, objective, ascending=ascending, part_groups=parts, block=block, lot=7).collect()}
            assert a.keys() == b.keys() and len(b) == 48 and all(a[w] == pytest.approx(b[w], rel=1e-9) for w in a)


def test_blocks_of_long_vectors_add_up():
    from quietcount.functions.keyed import uniform_array

    draw = lambda w, grp: uniform_array("42", "tunenoise", np.full(len(w), 1), w, grp)
    rng = np.random.default_rng(6)
    for values in (np.sort(rng.laplace(0, 300, 997)), rng.poisson(30, 640).astype(float), np.full(100, 3.0)):
        d, unit = len(values), 250.0
        sizes, ascending = np.arange(1, d + 1), bool((np.diff(values) >= 0).all())
        for objective in tuning.OBJECTIVES:
            whole = tuning.score_sizes(values, sizes, unit, objective, draw, ascending)
            for block in (64, 100, d - 1, d):
                cut = [(k, values[k : k + block]) for k in range(0, d, block)]
                heads, tails = zip(*[tuning.crossing_sums(v, sizes, d, k) for k, v in cut], strict=True)
                heads, tails = tuning.crossing_centres(list(heads), list(tails), sizes, d, block, unit, objective, draw)
                got = sum(tuning.score_sizes(v, sizes, unit, objective, draw, ascending, 500, k, d, h, t) for (k, v), h, t in zip(cut, heads, tails, strict=True))
                assert np.allclose(got, whole, rtol=1e-9, atol=1e-6), (objective, block)


def test_no_number_of_columns_leaves_out_sizes(spark):
    """Beyond 50 million columns a few geometric sizes stood for all; now every size is dealt to a task, from blocks of the vector."""
    d = 50_000_001
    est = spark.range(10).selectExpr("1 AS run", "id AS col_idx", "cast(id AS int) AS pos", "cast(id AS double) AS est")
    real = methods.real_scores(est.select("run", "col_idx", "pos"), counts(spark, range(10)), d, 40, EPS, allow_non_private=True)
    for scores in (*[tuning.score(est, d, 40, EPS, objective=o) for o in tuning.OBJECTIVES], real):
        plan = scores._jdf.queryExecution().executedPlan().toString()
        assert "FlatMapCoGroupsInPandas" in plan
        with pytest.raises(Exception, match="columns came, not"):  # of so many columns, ten came
            scores.collect()


@pytest.mark.parametrize("name", [f"{q}_{w}" for q in ("chosen_w_expected", "tuning_curve_expected", "real_curve", "tuning_gap") for w in ("customers_parts", "orders_parts")] + ["smooth_tuned_documents_terms"])
def test_queries_do_not_depend_on_blocks(spark, sf_dir, name, monkeypatch):
    from quietcount.plans.queries import QUERIES

    whole = QUERIES[name](spark, sf_dir).collect()
    for n in ("BLOCK", "BLOCK_UNORDERED"):
        monkeypatch.setattr(tuning, n, 9000 if name.endswith("terms") else 64)
    cut = QUERIES[name](spark, sf_dir)
    assert whole and sorted(cut.collect()) == sorted(whole)


def test_hashes_of_arrays_are_md5():
    import hashlib

    import pyarrow as pa

    from quietcount.functions.keyed import md5_heads

    texts = [c * n for n in range(0, 130) for c in ("x", "é", "語")] + ["42|tunenoise|1|7|-3"]
    for given in (pa.array(texts), pa.array(texts).slice(100, 60), pa.array([""]), pa.array([], pa.string())):
        assert md5_heads(given, at_once=50).tolist() == [int(hashlib.md5(t.encode()).hexdigest()[:12], 16) for t in given.to_pylist()]


def _summary(sums, names):
    """Counts and samples by column name, the longest row and the number of columns."""
    by = {r["col_idx"]: r["col_id"] for r in names.collect()}
    assert [by[i] for i in range(len(by))] == sorted(by.values(), key=str.encode)
    return {by[r["col_idx"]]: r["cnt"] for r in sums.counts.collect()}, {(r["run"], by[r["col_idx"]]): r["cs"] for r in sums.picked.collect()}, sums.delta, sums.d


@pytest.mark.parametrize("runs", [0, 1, 3])
def test_summary_of_rows_is_that_of_cells(spark, runs, monkeypatch):
    texts = [None, "", "12 34", "uno", "Uno dos UNO tres", "é ñ 語 Ω " + "z" * 90, *[" ".join("abcdefghijk"[i % 7 : i % 7 + 5]) for i in range(60)]]
    df = spark.createDataFrame([*enumerate(texts), (None, "nobody")], "u long, t string").repartition(3)
    cells, rows = adapt.incidence_from_text(df, "u", "t"), adapt.rows_from_text(df, "u", "t")
    names = core.column_domain(cells, "col_id")
    want = _summary(core.summarise(cells, names, runs), names)
    assert core.units_once(rows) and not core.units_once(rows.unionByName(rows))
    assert _summary(*core.summarise_rows(rows, runs)) == want
    monkeypatch.setattr(core, "LARGE", 3)  # ranks by ranges
    assert _summary(*core.summarise_rows(rows, runs)) == want
    empty = core.summarise_rows(rows.limit(0), runs)[0]
    assert (empty.delta, empty.d, empty.counts.count(), empty.picked.count()) == (1, 0, 0, 0)


def test_equal_draws_go_to_the_smaller_column(monkeypatch):
    import pyarrow as pa

    from quietcount.functions import keyed

    monkeypatch.setattr(keyed, "md5_heads", lambda text: np.zeros(len(text), dtype=np.uint64))
    at = keyed.least_drawn("42", "colpick", 1, pa.array(["1", "2", "3"]), pa.array([["c", "b", "é"], ["z"], ["語", "é"]]), at_once=2)
    assert at.tolist() == [1, 3, 5]


def test_terms_are_summarised_without_their_cells(spark, sf_dir, monkeypatch):
    """Cells of texts were shuffled three times and joined; now rows are tallied where they are read, if no unit has two."""
    from quietcount.plans import workloads

    pages = workloads.load(spark, sf_dir, "pages_terms", 2)
    want = _summary(core.summarise(pages.incidence, pages.domain, 2), pages.domain)
    talks = workloads.load(spark, sf_dir, "conversations_terms").summary  # many rows a unit
    assert talks.d == workloads.load(spark, sf_dir, "conversations_terms").domain.count()
    monkeypatch.setattr(workloads, "summarise", None)
    sums = pages.summary
    assert _summary(sums, pages.domain) == want
