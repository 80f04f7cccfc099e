"""Every method, variant, measure and release query as a named plan, with its SQL where there is one.

Deterministic plans are exact; noisy ones use keyed draws, which SQL repeats, and are rounded to four digits.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.functions import keyed
from quietcount.operators import audit, core, fourier, grouping, measures, methods, sampling, theory, tuning
from quietcount.plans import experiments, oracle
from quietcount.plans.oracle import EPS, HALF, Sql
from quietcount.plans.workloads import SPANNED, WORKLOADS, Loaded, load
from quietcount.sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]
#: Workloads with direct, random, column-sampled and tuned releases; of those in TUNED also the curves of sizes.
RELEASED = [
    "customers_parts", "orders_parts", "documents_publicterms", "documents_publicterms_cap128", "customers_brands", "customers_suppliers",
    "vectors_dims", "users_hours", "customers_weeks", "customers_shipdays", "customers_brandsizes", "orders_brandsizes", "orders_lineflags",
    "users_eventtypes", "users_props", "customers_nations", "customers_regions", "parts_suppliers", "documents_labels",
]
#: Observed vocabularies: too many sizes for SQL to try them all, so that checked tuning tries geometric ones.
TERMS = ["documents_terms", "conversations_terms", "pages_terms"]
SAMPLED = ["customers_parts", "orders_parts", "documents_publicterms", "customers_brandsizes", "customers_suppliers", "orders_brandsizes", "orders_lineflags", "customers_brands"]
TUNED = ["customers_brandsizes", "orders_lineflags", "parts_suppliers", "users_eventtypes", "orders_parts", "customers_parts", "documents_publicterms", "orders_brandsizes", "customers_suppliers"]
#: Stand-ins for the datasets of the figures: check-in, document-term, rating and trajectory.
FIGURES = ["customers_parts", "orders_parts", "documents_publicterms", "customers_brandsizes", "customers_suppliers", "orders_brandsizes"]


def _r(df: DataFrame, *columns: str, digits: int = 4) -> DataFrame:
    return df.select(*[(F.round(F.col(c), digits) + F.lit(0.0)).alias(c) if c in columns else F.col(c) for c in df.columns])


def _rsql(column: str, digits: int = 4) -> str:
    return f"round({column}, {digits}) + 0.0 AS {column.rsplit('.', 1)[-1]}"


QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def _add(name: str, plan: Callable[[Loaded], DataFrame], workload: str, sql: str | None = None, runs: int = 1) -> None:
    QUERIES[name] = lambda spark, sf_dir: plan(load(spark, sf_dir, workload, runs))
    if sql is not None:
        SQL[name] = sql


def released_by(x: Loaded, name: str, runs: int = 1, candidates: str = "all", eps: float = EPS) -> DataFrame:
    return experiments.releases(x, eps, runs, [name], candidates)[name]


def _sampled(x: Loaded, **options) -> DataFrame:
    """Groups of the sensitivity's size by a column sample."""
    sums = x.summary
    return methods.sampled_groups(x.incidence, x.domain, sums.d, sums.delta, EPS, summary=sums, **options)


def _tuning(x: Loaded, **options) -> tuple[DataFrame, DataFrame]:
    sums = x.summary
    return methods.tuning_scores(x.incidence, x.domain, sums.d, sums.delta, EPS, summary=sums, **options)


def _core() -> None:
    for w in WORKLOADS:
        _add(f"counts_{w}", lambda x: x.plain_counts.join(x.domain, "col_idx").select(F.col("col_id").cast("string").alias("col_id"), "cnt"), w, Sql(w).select("SELECT col_id::VARCHAR AS col_id, cnt FROM cnt"))
        _add(f"sensitivity_{w}", lambda x: core.sensitivity_l1(x.incidence), w, Sql(w).select("SELECT delta AS delta1 FROM p"))
        _add(f"profile_{w}", lambda x: core.dataset_profile(x.incidence, x.domain, x.units), w, Sql(w).select("SELECT n AS n_rows, d AS n_cols, delta AS delta1, round((SELECT sum(cnt) FROM cnt)::DOUBLE / d, 6) AS avg_count, d // delta AS n_groups FROM p"))
    for w in ("customers_parts", "orders_lineflags", "vectors_dims", "users_props"):
        _add(f"row_lengths_{w}", lambda x: core.row_lengths(x.incidence), w, Sql(w).select("SELECT unit_id, n_cols FROM lens"))
        if w in SPANNED:
            frame, body = SPANNED[w]
            QUERIES[f"domain_{w}"] = lambda spark, sf_dir, frame=frame: core.column_domain(frame(lambda name: table(spark, sf_dir, name)), "col_id")
            SQL[f"domain_{w}"] = f"SELECT col_id, (row_number() OVER (ORDER BY col_id) - 1)::INTEGER AS col_idx FROM ({body})"
        else:
            _add(f"domain_{w}", lambda x: x.domain, w, Sql(w).select("SELECT col_id, col_idx FROM dom"))
        _add(f"sensitivity_l2_{w}", lambda x: _r(core.sensitivity_lp(x.incidence, 2.0), "delta_p", digits=9), w, Sql(w).select("SELECT round(pow(delta::DOUBLE, 0.5), 9) + 0.0 AS delta_p FROM p"))
    for w in ("documents_publicterms", "orders_brandsizes", "documents_publicterms_cap8"):
        _add(f"zero_columns_{w}", lambda x: x.plain_counts.filter("cnt = 0").select("col_idx"), w, Sql(w).select("SELECT col_idx FROM cnt WHERE cnt = 0"))
    for m in (8, 32):
        w = f"documents_publicterms_cap{m}"
        _add(f"bounded_contributions_{w}", lambda x: x.incidence, w, Sql(w).select("SELECT unit_id, col_id FROM inc"))
    w = "customers_brandsizes"
    _add("one_pass_customers_brandsizes", lambda x: core.one_pass(x.incidence).groupBy("col_id").agg(F.count(F.lit(1)).alias("cnt"), F.sum(F.col("sampled").cast("long")).alias("cs"), F.max("n_cols").cast("long").alias("longest")), w, Sql(w).sample("column").select("SELECT i.col_id, count(*) AS cnt, (SELECT count(*) FROM picked s WHERE s.col_id = i.col_id) AS cs, max(l.n_cols) AS longest FROM inc i JOIN lens l USING (unit_id) GROUP BY i.col_id"))
    _add("neighbour_diff", lambda x: core.difference(x.incidence, core.neighbour(x.incidence, 7)), w, Sql(w).select("SELECT unit_id, col_id FROM inc WHERE unit_id = 7"))
    def draws(spark: SparkSession, sf_dir: str) -> DataFrame:
        ids = table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("id"))
        return _r(ids.select("id", keyed.keyed_uniform("42", "demo", F.lit(1), F.col("id")).alias("u"), keyed.keyed_laplace("42", "demo", 3.0, F.lit(1), F.col("id")).alias("z")), "u", "z", digits=6)

    QUERIES["keyed_draws"] = draws
    SQL["keyed_draws"] = f"SELECT id, round({oracle.uniform('demo', '1', 'id')}, 6) + 0.0 AS u, round({oracle.laplace('3.0', 'demo', '1', 'id')}, 6) + 0.0 AS z FROM (SELECT c_custkey::BIGINT AS id FROM customer)"

    def rates(x: Loaded) -> DataFrame:
        made = lambda d: [(d, e, keyed.row_sampling_rate(e / 2, d), keyed.sampling_amplification(e * d / 2, keyed.row_sampling_rate(e / 2, d))) for e in (0.1, math.log(2), math.log(3))]
        return _r(_by_delta(x, made, "delta int, eps double, beta double, eps_back double"), "eps", "beta", "eps_back", digits=9)

    _add("row_sampling_rates", rates, "orders_parts", Sql("orders_parts").select("""SELECT delta::INTEGER AS delta, round(eps, 9) + 0.0 AS eps, round(beta, 9) + 0.0 AS beta, round(ln(1 + beta * (exp(eps * delta / 2) - 1)), 9) + 0.0 AS eps_back
        FROM (SELECT delta, eps, (exp(eps / 2) - 1) / (exp(eps * delta / 2) - 1) AS beta FROM (SELECT DISTINCT n_cols AS delta FROM lens), (SELECT unnest([0.1, ln(2), ln(3)]) AS eps))"""))


def _by_delta(x: Loaded, made: Callable[[int], list[tuple]], schema: str) -> DataFrame:
    """A formula's rows at every row length of a workload, as if it were the sensitivity."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [c.split()[0] for c in schema.split(", ")]
        for batch in batches:
            yield pd.DataFrame([row for d in batch["n_cols"] for row in made(int(d))], columns=names)

    return core.row_lengths(x.incidence).select("n_cols").distinct().mapInPandas(run, schema)


def _sampling() -> None:
    for w in ("customers_brandsizes", "orders_parts", "orders_lineflags", "customers_nations", "users_eventtypes"):
        for kind in sampling.KINDS:
            if kind != "none":
                _add(f"{kind}_sample_{w}", lambda x, kind=kind: sampling.sample(x.incidence, methods.runs_frame(x.spark), kind, x.delta, HALF), w, Sql(w).sample(kind).select("SELECT run, unit_id, col_id FROM picked"))
            _add(f"sample_counts_{kind}_{w}", lambda x, kind=kind: _r(sampling.noisy_sample_counts(x.incidence, x.domain, methods.runs_frame(x.spark), kind, x.delta, HALF, summary=x.summary), "ts"), w, Sql(w).noisy(kind).select(f"SELECT run, col_idx, cs, {_rsql('ts')} FROM ts"))
        for kind in sampling.KINDS:
            kept = lambda x, kind=kind: sampling.sample(x.incidence, 1, kind, x.delta, HALF)
            ones = "(SELECT count(*) FROM inc)"
            cover = f"SELECT run, count(*) AS kept, {ones} AS ones, round(count(*)::DOUBLE / {ones}, 9) + 0.0 AS coverage FROM picked GROUP BY run"
            _add(f"sample_coverage_{kind}_{w}", lambda x, q=kept: _r(sampling.sample_coverage(q(x), x.incidence), "coverage", digits=9), w, Sql(w).sample(kind).select(cover))


_MSE_SQL = f"""
SELECT col_idx, cnt, round(gamma, 9) + 0.0 AS gamma, round(beta, 9) + 0.0 AS beta,
  round(cnt * beta * (1 - beta) + (cnt * (beta - 1)) * (cnt * (beta - 1)) + 8 / ({EPS!r} * {EPS!r}), 5) + 0.0 AS mse_row,
  round(cnt * gamma * (1 - gamma) + (cnt * (gamma - 1)) * (cnt * (gamma - 1)) + 8 / ({EPS!r} * {EPS!r}), 5) + 0.0 AS mse_col_bound,
  round(v + (s - cnt) * (s - cnt) + 8 / ({EPS!r} * {EPS!r}), 5) + 0.0 AS mse_col_exact
FROM (SELECT c.col_idx, c.cnt, avg(1.0 / l.n_cols) AS gamma, sum(1.0 / l.n_cols) AS s, sum(1.0 / l.n_cols * (1 - 1.0 / l.n_cols)) AS v
  FROM inc i JOIN lens l USING (unit_id) JOIN cnt c ON c.col_id = i.col_id GROUP BY ALL),
  (SELECT CASE WHEN delta <= 1 THEN 1.0 ELSE exp({HALF!r} - {HALF!r} * delta) * (1 - exp(-{HALF!r})) / (1 - exp(-{HALF!r} * delta)) END AS beta FROM p)"""


_VIOLATIONS_SQL = f"""
SELECT count(*) AS violations FROM (
  SELECT gamma, beta, delta, v + (s - cnt) * (s - cnt) AS exact, cnt * gamma * (1 - gamma) + cnt * cnt * (gamma - 1) * (gamma - 1) AS bound, cnt * beta * (1 - beta) + cnt * cnt * (beta - 1) * (beta - 1) AS by_row
  FROM (SELECT c.col_idx, c.cnt, avg(1.0 / l.n_cols) AS gamma, sum(1.0 / l.n_cols) AS s, sum(1.0 / l.n_cols * (1 - 1.0 / l.n_cols)) AS v
    FROM inc i JOIN lens l USING (unit_id) JOIN cnt c ON c.col_id = i.col_id GROUP BY ALL),
    (SELECT delta, CASE WHEN delta <= 1 THEN 1.0 ELSE exp({HALF!r} - {HALF!r} * delta) * (1 - exp(-{HALF!r})) / (1 - exp(-{HALF!r} * delta)) END AS beta FROM p))
WHERE gamma < 1.0 / delta - 1e-9 OR beta > 1.0 / delta + 1e-9 OR exact > bound * (1 + 1e-9) + 1e-6 OR bound > by_row * (1 + 1e-9) + 1e-6"""


def _theory() -> None:
    for w in ("customers_brandsizes", "orders_parts", "documents_publicterms_cap32", "customers_nations"):
        _add(f"gamma_{w}", lambda x: _r(theory.gamma(x.incidence, x.domain), "gamma", digits=9), w, Sql(w).select("SELECT col_idx, round(avg(1.0 / n_cols), 9) + 0.0 AS gamma FROM inc JOIN lens USING (unit_id) JOIN dom USING (col_id) GROUP BY col_idx"))
        _add(f"mse_by_column_{w}", lambda x: _r(_r(theory.mse_by_column(x.incidence, x.domain, x.delta, EPS), "gamma", "beta", digits=9), "mse_row", "mse_col_bound", "mse_col_exact", digits=5), w, Sql(w).select(_MSE_SQL))
        _add(f"rate_ordering_violations_{w}", lambda x: theory.rate_ordering_violations(theory.mse_by_column(x.incidence, x.domain, x.delta, EPS), x.delta).agg(F.count(F.lit(1)).alias("violations")), w, Sql(w).select(_VIOLATIONS_SQL))

    def scales(x: Loaded) -> DataFrame:
        made = lambda d: [(d, e, m, v) for e in (0.1, math.log(2)) for m, v in keyed.noise_scales(d, e, w=2 * d).items()]
        return _r(_by_delta(x, made, "delta int, eps double, method string, scale double"), "eps", "scale", digits=9)

    _add("noise_scales", scales, "customers_parts", Sql("customers_parts").select("""SELECT delta::INTEGER AS delta, round(eps, 9) + 0.0 AS eps, method, round(scale, 9) + 0.0 AS scale FROM (
        SELECT delta, eps, unnest([{'method': 'laplace_counts', 'scale': delta / eps}, {'method': 'smooth_random', 'scale': 1 / eps}, {'method': 'sample_column', 'scale': 2 / eps}, {'method': 'sample_row', 'scale': 2 / eps},
          {'method': 'sample_none', 'scale': 2 * delta / eps}, {'method': 'smooth_sampled', 'scale': 2 / eps}, {'method': 'smooth_tuned', 'scale': 1 / eps}], recursive := true)
        FROM (SELECT DISTINCT n_cols::DOUBLE AS delta FROM lens), (SELECT unnest([0.1, ln(2)]) AS eps))"""))
    for w in ("customers_brandsizes", "orders_lineflags"):
        sampled = lambda x: _sampled(x)
        bound = f"round(abs(cnt - avg(cnt) OVER (PARTITION BY run, grp)) + sqrt(2.0) * 2.0 * p.delta / ({EPS!r} * p.delta), 4) + 0.0 AS bound"
        _add(f"error_bound_{w}", lambda x, g=sampled: _r(theory.error_bound(x.counts, g(x), x.delta, x.delta, EPS), "smoothing_error", "bound"), w, Sql(w).order_by_sample("column").groups().select(f"SELECT run, col_idx, grp, round(abs(cnt - avg(cnt) OVER (PARTITION BY run, grp)), 4) + 0.0 AS smoothing_error, {bound} FROM grp JOIN cnt USING (col_idx), p"))
        _add(f"total_error_bound_{w}", lambda x, g=sampled: _r(theory.total_error_bound(x.counts, g(x), x.delta, x.delta, EPS), "smoothing", "total"), w, Sql(w).order_by_sample("column").groups().select(f"SELECT run, round(sum(e), 4) + 0.0 AS smoothing, round(sum(e + sqrt(2.0) * 2.0 * delta / ({EPS!r} * delta)), 4) + 0.0 AS total FROM (SELECT run, p.delta, abs(cnt - avg(cnt) OVER (PARTITION BY run, grp)) AS e FROM grp JOIN cnt USING (col_idx), p) GROUP BY run"))
        _add(f"expected_mae_{w}", lambda x, g=sampled: _r(theory.expected_mae_given_groups(x.counts, g(x), 1.0 / HALF), "expected_mae"), w, Sql(w).order_by_sample("column").groups().select(f"SELECT run, round(avg(e + {1 / HALF!r} * exp(-e / {1 / HALF!r})), 4) + 0.0 AS expected_mae FROM (SELECT run, abs(cnt - avg(cnt) OVER (PARTITION BY run, grp)) AS e FROM grp JOIN cnt USING (col_idx)) GROUP BY run"))
    w = "customers_brands"
    _add("laplace_expected_error_customers_brands", lambda x: x.spark.createDataFrame([(round(theory.laplace_expected_error(x.delta, EPS)["error_paper"], 9), round(theory.laplace_expected_error(x.delta, EPS)["error_mean"], 9))], "error_paper double, error_mean double"), w, Sql(w).select(f"SELECT round(sqrt(2.0) * delta / {EPS!r}, 9) AS error_paper, round(delta / {EPS!r}, 9) AS error_mean FROM p"))


def _groups() -> None:
    for w in ("customers_brandsizes", "orders_lineflags", "orders_parts"):
        rand = lambda x: grouping.groups_of(grouping.random_order(x.domain, methods.runs_frame(x.spark)), x.delta, x.d)
        samp = lambda x: _sampled(x)
        rsql, ssql = Sql(w).order_at_random().groups(), Sql(w).order_by_sample("column").groups()
        _add(f"random_groups_{w}", rand, w, rsql.select("SELECT run, col_idx, pos::INTEGER AS pos, grp FROM grp"))
        _add(f"sampled_groups_{w}", samp, w, ssql.select("SELECT run, col_idx, pos::INTEGER AS pos, grp FROM grp"))
        _add(f"group_sizes_{w}", lambda x, g=samp: grouping.group_sizes(g(x)), w, ssql.select("SELECT run, grp, count(*) AS size FROM grp GROUP BY ALL"))
        _add(f"group_sensitivity_{w}", lambda x, g=samp: _r(grouping.group_sensitivity_actual(x.incidence, x.domain, g(x)), "sensitivity", digits=9), w, ssql.select("SELECT run, round(max(s), 9) + 0.0 AS sensitivity FROM (SELECT run, unit_id, sum(m / size) AS s FROM (SELECT g.run, i.unit_id, g.grp, count(*)::DOUBLE AS m FROM inc i JOIN dom USING (col_id) JOIN grp g USING (col_idx) GROUP BY ALL) JOIN (SELECT run, grp, count(*) AS size FROM grp GROUP BY ALL) USING (run, grp) GROUP BY ALL) GROUP BY run"))
    w = "orders_lineflags"
    quality = Sql(w).order_by_sample("column").groups().add("best", "SELECT run, col_idx, least(pos // delta, greatest(1, d // delta) - 1) AS grp FROM (SELECT run, col_idx, row_number() OVER (PARTITION BY run ORDER BY cnt, col_idx) - 1 AS pos FROM runs, cnt), p")
    err = "(SELECT sum(e) FROM (SELECT abs(cnt - avg(cnt) OVER (PARTITION BY run, grp)) AS e FROM {} JOIN cnt USING (col_idx)))"
    _add("grouping_quality_orders_lineflags", lambda x: grouping.grouping_quality(_sampled(x), x.counts, x.delta, x.d), w, quality.select(f"SELECT 1::INTEGER AS run, round({err.format('grp')}, 6) AS smoothing_error, round({err.format('best')}, 6) AS best_error, round({err.format('grp')} / {err.format('best')}, 6) AS ratio"))
    _add("group_sets_customers_nations", lambda x: grouping.group_sets(grouping.groups_of(grouping.random_order(x.domain, methods.runs_frame(x.spark)), 4, x.d)).select("run", "grp", F.array_join(F.col("columns").cast("array<string>"), ",").alias("columns")), "customers_nations", Sql("customers_nations").order_at_random().groups("4").select("SELECT run, grp, array_to_string(list_sort(list(col_idx)), ',') AS columns FROM grp GROUP BY ALL"))
    # equal-count groups, whose remainders go to the first groups instead of the last one
    _add("ntile_groups_orders_lineflags", lambda x: _sampled(x).select("run", "col_idx", F.ntile(24).over(W.partitionBy("run").orderBy("pos")).alias("tile")), w, Sql(w).order_by_sample("column").select("SELECT run, col_idx, ntile(24) OVER (PARTITION BY run ORDER BY pos)::INTEGER AS tile FROM ord"))


_REL = "SELECT run, col_idx, round(released, 4) + 0.0 AS released FROM rel"


def _methods() -> None:
    for w in [*RELEASED, *TERMS]:
        for m in ("laplace_counts", "smooth_random", "smooth_sampled_column"):
            _add(f"{m}_{w}", lambda x, m=m: _r(released_by(x, m), "released"), w, oracle.method(w, m).select(_REL))
    for w in SAMPLED:
        for m in ("smooth_sampled_row", "smooth_sampled_none", "smooth_exact_grouping"):
            _add(f"{m}_{w}", lambda x, m=m: _r(released_by(x, m), "released"), w, oracle.method(w, m).select(_REL))
    for w in RELEASED:
        _add(f"smooth_tuned_{w}", lambda x: _r(released_by(x, "smooth_tuned"), "released"), w, oracle.method(w, "smooth_tuned").select(_REL))
    for w in TERMS:
        _add(f"smooth_tuned_{w}", lambda x: _r(released_by(x, "smooth_tuned"), "released"), w)
    for w in [*TERMS, "customers_brandsizes"]:
        few = oracle.method(w, "smooth_tuned", candidates="geometric").select(_REL)
        _add(f"smooth_tuned_geometric_{w}", lambda x: _r(released_by(x, "smooth_tuned", candidates="geometric"), "released"), w, few)
    for w in TUNED:
        c = "all"
        for o in tuning.OBJECTIVES:
            curve = lambda x, o=o, c=c: _tuning(x, candidates=c, objective=o)[1]
            base = Sql(w).estimate("column").candidates(c).scores("sc", o)
            _add(f"tuning_curve_{o}_{w}", lambda x, q=curve: _r(q(x).select("run", F.col("w").cast("int").alias("w"), "l1"), "l1", digits=3), w, base.select("SELECT run, w::INTEGER AS w, round(l1, 3) + 0.0 AS l1 FROM sc"))
            _add(f"chosen_w_{o}_{w}", lambda x, q=curve: tuning.choose(q(x)).select("run", F.col("w").cast("int").alias("w")), w, base.choose().select("SELECT run, w FROM chosen"))

        def real(x: Loaded, c=c) -> tuple[DataFrame, DataFrame]:
            est, scores = _tuning(x, candidates=c)
            return methods.real_scores(est.select("run", "col_idx", "pos"), x.counts, x.d, x.delta, EPS, candidates=c, allow_non_private=True), tuning.choose(scores)

        tsql = Sql(w).estimate("column").candidates(c).scores("sc", "simulated").choose().add("reality", "SELECT e.run, e.pos, c.cnt::DOUBLE AS est FROM est e JOIN cnt c USING (col_idx)").scores("rc", "simulated", "reality")
        _add(f"real_curve_{w}", lambda x, q=real: _r(q(x)[0].select("run", F.col("w").cast("int").alias("w"), "l1"), "l1", digits=3), w, tsql.select("SELECT run, w::INTEGER AS w, round(l1, 3) + 0.0 AS l1 FROM rc"))
        _add(f"tuning_gap_{w}", lambda x, q=real: _r(_r(measures.tuning_gap(*q(x)).select("run", F.col("chosen_w").cast("int").alias("chosen_w"), "chosen_l1", F.col("best_w").cast("int").alias("best_w"), "best_l1", "gap"), "chosen_l1", "best_l1", digits=3), "gap", digits=6), w, tsql.select("SELECT c.run, c.w AS chosen_w, round(r.l1, 3) + 0.0 AS chosen_l1, arg_min(x.w, (x.l1, x.w))::INTEGER AS best_w, round(min(x.l1), 3) + 0.0 AS best_l1, round(r.l1 / min(x.l1) - 1, 6) + 0.0 AS gap FROM chosen c JOIN rc r ON r.run = c.run AND r.w = c.w JOIN rc x ON x.run = c.run GROUP BY c.run, c.w, r.l1"))
    _add("equal_size_is_sampling_customers_brandsizes", lambda x: _r(methods.smooth_tuned(x.incidence, x.counts, x.domain, x.d, x.delta, EPS, candidates=[x.delta], summary=x.summary), "released"), "customers_brandsizes", SQL["smooth_sampled_column_customers_brandsizes"])
    w = "customers_brandsizes"
    for kind in ("row", "none"):
        _add(f"smooth_tuned_{kind}_{w}", lambda x, kind=kind: _r(methods.smooth_tuned(x.incidence, x.counts, x.domain, x.d, x.delta, EPS, sampling=kind, summary=x.summary).select("run", "col_idx", "released"), "released"), w, Sql(w).tuned(kind).select(_REL))
    for size in (1, 20, 100, None):  # None: all columns in one group
        wide = size or "p.d"
        fixed = f"(p.delta::DOUBLE / {wide}) / {HALF!r}"
        _add(f"smooth_fixed_w{size or 'd'}_{w}", lambda x, size=size: _r(methods.smooth_sampled(x.incidence, x.counts, x.domain, x.d, x.delta, EPS, w=size or x.d, summary=x.summary), "released"), w, Sql(w).order_by_sample("column").groups(str(wide)).smooth(fixed).select(_REL))
    _add("tuning_curve_prefix_customers_brandsizes", lambda x: _r(_tuning(x, strategy="prefix")[1], "l1", digits=3), w, SQL["tuning_curve_simulated_customers_brandsizes"])


_COEF_SQL = """
SELECT k, sum(cnt * cos(2 * pi() * ((k * col_idx) % d) / d)) / sqrt(d) AS re, -sum(cnt * sin(2 * pi() * ((k * col_idx) % d) / d)) / sqrt(d) AS im
FROM cnt, p, (SELECT unnest(range(0, {rho}))::INTEGER AS k) GROUP BY k, d"""


def _fourier() -> None:
    for w, rho in (("customers_weeks", 8), ("users_hours", 5)):
        scale = f"sqrt({rho} * p.delta) / {EPS!r}"
        s = Sql(w).add("plain", _COEF_SQL.format(rho=rho)).add("coef", f"SELECT run, k, re + {oracle.laplace(scale, 'fourier_re', 'run', 'k')} AS re, CASE WHEN k = 0 OR 2 * k = d THEN 0.0 ELSE im + {oracle.laplace(scale, 'fourier_im', 'run', 'k')} END AS im FROM runs, plain, p")
        coefs = lambda x, rho=rho: fourier.coefficients(x.counts, methods.runs_frame(x.spark), x.d, rho, x.delta, EPS)
        _add(f"fourier_coeffs_{w}", lambda x, q=coefs: _r(q(x), "re", "im"), w, s.select("SELECT run, k, round(re, 4) + 0.0 AS re, round(im, 4) + 0.0 AS im FROM coef"))
        back = "SELECT run, i::INTEGER AS col_idx, round(sum(CASE WHEN k = 0 OR 2 * k = d THEN 1 ELSE 2 END * (re * cos(2 * pi() * ((k * i) % d) / d) - im * sin(2 * pi() * ((k * i) % d) / d))) / sqrt(d), 4) + 0.0 AS released FROM coef, p, (SELECT unnest(range(0, (SELECT d FROM p))) AS i) GROUP BY run, i, d"
        _add(f"fourier_counts_{w}", lambda x, q=coefs: _r(fourier.inverse(q(x), x.d), "released"), w, s.select(back))
        _add(f"fourier_fft_{w}", lambda x, rho=rho: _r(methods.fourier_counts(x.counts, x.delta, EPS, rho=rho), "released"), w, s.select(back))
        _add(f"fourier_long_{w}", lambda x, rho=rho: _r(fourier.fourier_long(x.counts, methods.runs_frame(x.spark), x.d, x.delta, EPS, rho), "released"), w, s.select(back))
        _add(f"fourier_optimal_{w}", lambda x: _r(released_by(x, "fourier_counts"), "released"), w, Sql(w).fourier().select(_REL))
        _add(f"fourier_best_mae_{w}", lambda x: _r(methods.fourier_counts(x.counts, x.delta, EPS, rho="best_mae"), "released"), w, Sql(w).fourier("best_mae").select(_REL))


_ALL = ["laplace_counts", "fourier_counts", "smooth_random", "smooth_sampled_row", "smooth_sampled_none", "smooth_sampled_column", "smooth_tuned", "smooth_exact_grouping"]
_SAMPLINGS = ["smooth_sampled_row", "smooth_sampled_none", "smooth_sampled_column"]
_PUBLISHED = ["laplace_counts", "fourier_counts", "smooth_random", "smooth_sampled_column", "smooth_tuned"]
_rounded = lambda df: _r(_r(_r(df, "mae"), "mre", digits=6), "l1", digits=3)


def _errors_sql(w: str, names: list[str], runs: int, budgets: tuple[float, ...] = (EPS,)) -> str:
    means = "round(avg(mae), 4) + 0.0 AS mae, round(avg(mre), 6) + 0.0 AS mre, round(avg(l1), 3) + 0.0 AS l1"
    parts = []
    for eps in budgets:
        for m in names:
            made = oracle.method(w, m, runs, eps=eps).errors()
            parts.append(f"SELECT * FROM ({made.select(f"""SELECT '{w}' AS workload, {round(eps, 6)!r}::DOUBLE AS eps, '{m}' AS method, {means} FROM err""")})")
    return "\nUNION ALL\n".join(parts)


def _measures() -> None:
    def errors(x: Loaded, w: str, names: list[str], runs: int, budgets: tuple[float, ...] = (EPS,)) -> DataFrame:
        return _rounded(experiments.error_table(x, w, names, runs, budgets))

    for w in ("customers_brandsizes", "orders_lineflags", "customers_brands", "parts_suppliers", "documents_publicterms_cap128"):
        _add(f"errors_by_method_{w}", lambda x, w=w: errors(x, w, _ALL, 3), w, _errors_sql(w, _ALL, 3), runs=3)
    for w in ("customers_parts", "orders_parts"):
        _add(f"errors_by_method_{w}", lambda x, w=w: errors(x, w, _ALL, 1), w, _errors_sql(w, _ALL, 1))
    # Fig. 7, and Figs 9 and 10: three budgets
    for w in FIGURES:
        _add(f"sampling_comparison_{w}", lambda x, w=w: errors(x, w, _SAMPLINGS, 2, experiments.BUDGETS), w, _errors_sql(w, _SAMPLINGS, 2, experiments.BUDGETS), runs=2)
        _add(f"experiment_methods_{w}", lambda x, w=w: errors(x, w, _PUBLISHED, 2, experiments.BUDGETS), w, _errors_sql(w, _PUBLISHED, 2, experiments.BUDGETS), runs=2)
    # the headline: relative errors at ln 2 on a stand-in for each dataset
    heads = ["customers_parts", "documents_publicterms", "customers_suppliers", "orders_parts"]
    three = ["smooth_tuned", "laplace_counts", "fourier_counts"]

    def headline(spark: SparkSession, sf_dir: str) -> DataFrame:
        tables = [errors(load(spark, sf_dir, w, 2), w, three, 2) for w in heads]
        return reduce(DataFrame.unionByName, tables).select("workload", "method", "mre")

    QUERIES["headline_relative_errors"] = headline
    SQL["headline_relative_errors"] = f"SELECT workload, method, mre FROM ({chr(10).join(['', ' UNION ALL '.join(f'SELECT * FROM ({_errors_sql(w, three, 2)})' for w in heads)])})"
    w = "customers_brandsizes"
    four = ["laplace_counts", "smooth_random", "smooth_sampled_column", "smooth_tuned"]
    gain = f"WITH e AS ({_errors_sql(w, four, 3)}), o AS (SELECT mae AS other FROM e WHERE method = 'laplace_counts') SELECT method, mae, round(other / mae, 4) + 0.0 AS gain, round(1 - mae / other, 4) + 0.0 AS saving FROM e, o"
    _add("gain_table_customers_brandsizes", lambda x: _r(measures.method_gain(errors(x, w, four, 3), "mae", "laplace_counts"), "gain", "saving"), w, gain, runs=3)


def _release_queries() -> None:
    w = "customers_brandsizes"
    rel = lambda x: _r(released_by(x, "smooth_sampled_column"), "released").join(x.domain, "col_idx")
    base = oracle.method(w, "smooth_sampled_column").add("out", "SELECT run, col_idx, col_id, round(released, 4) + 0.0 AS released FROM rel JOIN dom USING (col_idx)")
    _add("topk_release", lambda x: rel(x).orderBy(F.col("released").desc(), "col_idx").limit(10).select("col_id", "released"), w, base.select("SELECT col_id, released FROM out ORDER BY released DESC, col_idx LIMIT 10"))
    brand = lambda: F.split(F.col("col_id"), "/")[0]
    _add("rollup_release", lambda x: _r(rel(x).rollup(brand().alias("brand")).agg(F.sum("released").alias("released"), F.count(F.lit(1)).alias("n_cols")), "released", digits=2), w, base.select("SELECT split_part(col_id, '/', 1) AS brand, round(sum(released), 2) + 0.0 AS released, count(*) AS n_cols FROM out GROUP BY ROLLUP (1)"))
    decade = lambda: F.floor((F.split(F.col("col_id"), "/")[1].cast("int") - 1) / 10).cast("int")
    _add("cube_release", lambda x: _r(rel(x).cube(brand().alias("brand"), decade().alias("decade")).agg(F.sum("released").alias("released")), "released", digits=2), w, base.select("SELECT split_part(col_id, '/', 1) AS brand, ((split_part(col_id, '/', 2)::INTEGER - 1) // 10)::INTEGER AS decade, round(sum(released), 2) + 0.0 AS released FROM out GROUP BY CUBE (1, 2)"))
    _add("range_sum_release", lambda x: _r(rel(x).filter((F.col("col_idx") >= 100) & (F.col("col_idx") < 300)).agg(F.sum("released").alias("total")), "total", digits=2), w, base.select("SELECT round(sum(released), 2) + 0.0 AS total FROM out WHERE col_idx >= 100 AND col_idx < 300"))
    _add("threshold_release", lambda x: rel(x).filter("released >= 40").select("col_id", "released"), w, base.select("SELECT col_id, released FROM out WHERE released >= 40"))
    _add("ratio_release", lambda x: _r(rel(x).alias("a").join(rel(x).alias("b"), F.col("a.col_idx") + 1 == F.col("b.col_idx")).select(F.col("a.col_idx").alias("col_idx"), (F.col("a.released") / F.col("b.released")).alias("ratio")), "ratio"), w, base.select("SELECT a.col_idx, round(a.released / b.released, 4) + 0.0 AS ratio FROM out a JOIN out b ON a.col_idx + 1 = b.col_idx"))
    _add("release_vs_truth_rank", lambda x: rel(x).join(x.counts, "col_idx").select("col_idx", F.rank().over(W.orderBy(F.col("released").desc())).cast("long").alias("rank_released"), F.rank().over(W.orderBy(F.col("cnt").desc())).cast("long").alias("rank_true")), w, base.select("SELECT col_idx, rank() OVER (ORDER BY released DESC) AS rank_released, rank() OVER (ORDER BY cnt DESC) AS rank_true FROM out JOIN cnt USING (col_idx)"))
    order = lambda: W.orderBy("released", "col_idx")
    _add("neighbour_gaps", lambda x: _r(rel(x).select("col_idx", (F.col("released") - F.lag("released").over(order())).alias("gap_before"), (F.lead("released").over(order()) - F.col("released")).alias("gap_after")), "gap_before", "gap_after"), w, base.select("SELECT col_idx, round(released - lag(released) OVER o, 4) + 0.0 AS gap_before, round(lead(released) OVER o - released, 4) + 0.0 AS gap_after FROM out WINDOW o AS (ORDER BY released, col_idx)"))
    _add("percent_rank_release", lambda x: _r(rel(x).select("col_idx", F.percent_rank().over(W.orderBy("released")).alias("rank"), F.ntile(10).over(order()).alias("tenth")), "rank", digits=6), w, base.select("SELECT col_idx, round(percent_rank() OVER (ORDER BY released), 6) + 0.0 AS rank, ntile(10) OVER (ORDER BY released, col_idx)::INTEGER AS tenth FROM out"))
    top = lambda df, by: df.orderBy(F.col(by).desc(), "col_idx").limit(100).select("col_idx")
    tops = "(SELECT col_idx FROM out ORDER BY released DESC, col_idx LIMIT 100) {} (SELECT col_idx FROM cnt ORDER BY cnt DESC, col_idx LIMIT 100)"
    _add("topk_intersect", lambda x: top(rel(x), "released").intersect(top(x.counts, "cnt")), w, base.select(tops.format("INTERSECT")))
    _add("topk_except", lambda x: top(rel(x), "released").exceptAll(top(x.counts, "cnt")), w, base.select(tops.format("EXCEPT")))
    _add("row_length_percentiles", lambda x: core.row_lengths(x.incidence).agg(*[F.percentile("n_cols", p).alias(f"p{int(100 * p)}") for p in (0.5, 0.9, 0.99)]), w, Sql(w).select("SELECT quantile_cont(n_cols, 0.5) AS p50, quantile_cont(n_cols, 0.9) AS p90, quantile_cont(n_cols, 0.99) AS p99 FROM lens"))
    _add("topk_overlap", lambda x: measures.topk_overlap(rel(x), x.counts, 50), w, base.select("SELECT run, count(*)::DOUBLE / 50 AS overlap FROM (SELECT run, col_idx FROM out ORDER BY released DESC, col_idx LIMIT 50) SEMI JOIN (SELECT col_idx FROM cnt ORDER BY cnt DESC, col_idx LIMIT 50) USING (col_idx) GROUP BY run"))
    clamp = "SELECT run, col_idx, greatest(0.0, round(released)) + 0.0 AS released FROM out"
    from quietcount.operators.smoothing import postprocess

    _add("postprocessed_release", lambda x: postprocess(_r(released_by(x, "laplace_counts"), "released"), 0.0, None, True).select("run", "col_idx", (F.col("released") + 0.0).alias("released")), "customers_nations", oracle.method("customers_nations", "laplace_counts").add("out", "SELECT run, col_idx, round(released, 4) + 0.0 AS released FROM rel").select(clamp))
    # theta join: groups as intervals of positions
    bounds = Sql(w).order_by_sample("column").groups().add("spans", "SELECT run, grp, min(pos) AS low, max(pos) + 1 AS high FROM grp GROUP BY ALL")

    def spans(x: Loaded) -> DataFrame:
        g = _sampled(x)
        s = g.groupBy(F.col("run").alias("r"), F.col("grp")).agg(F.min("pos").alias("low"), (F.max("pos") + 1).alias("high"))
        return g.select("run", "col_idx", "pos").join(s, (F.col("run") == F.col("r")) & (F.col("pos") >= F.col("low")) & (F.col("pos") < F.col("high"))).select("run", "col_idx", "grp")

    _add("range_bucket_join", spans, w, bounds.select("SELECT o.run, o.col_idx, s.grp FROM ord o JOIN spans s ON s.run = o.run AND o.pos >= s.low AND o.pos < s.high"))

    # as-of join: for every hour the latest earlier release (one every 24 hours)
    def asof(x: Loaded) -> DataFrame:
        daily = _r(released_by(x, "laplace_counts"), "released").filter(F.col("col_idx") % 24 == 5).select(F.col("col_idx").alias("at"), "released")
        asked = x.domain.select(F.col("col_idx").alias("at"), F.lit(None).cast("double").alias("released"), F.lit(True).alias("ask"))
        both = daily.withColumn("ask", F.lit(False)).unionByName(asked)
        last = F.last("released", ignorenulls=True).over(W.partitionBy(F.floor(F.col("at") / 720)).orderBy("at", "ask").rowsBetween(W.unboundedPreceding, 0))
        return both.withColumn("released", last).filter("ask").select(F.col("at").alias("col_idx"), "released")

    _add("asof_release", asof, "users_hours", oracle.method("users_hours", "laplace_counts").add("daily", "SELECT col_idx, round(released, 4) + 0.0 AS released FROM rel WHERE col_idx % 24 = 5").select("SELECT d.col_idx, x.released FROM dom d ASOF LEFT JOIN daily x ON d.col_idx >= x.col_idx"))
    from quietcount.streaming import windowed

    QUERIES["windowed_release_batch"] = lambda spark, sf_dir: _r(windowed.batch_release(spark.read.parquet(f"{sf_dir}/events.parquet"), 2, EPS), "released")
    SQL["windowed_release_batch"] = windowed.batch_sql(2, EPS)
    QUERIES["session_release_batch"] = lambda spark, sf_dir: _r(windowed.session_release(spark.read.parquet(f"{sf_dir}/events.parquet"), 2, EPS), "released")
    SQL["session_release_batch"] = windowed.batch_sql(2, EPS, sessions=True)
    # grouping sets, distinct counts and spread of a release; ranks without gaps; days after a column's first order
    sets = "SELECT split_part(col_id, '/', 1) AS brand, split_part(col_id, '/', 2) AS size, round(sum(released), 2) + 0.0 AS released, count(DISTINCT col_id) AS n_cols, round(stddev_samp(released), 4) + 0.0 AS spread FROM out GROUP BY GROUPING SETS ((1), (2), ())"

    def grouping_sets(x: Loaded) -> DataFrame:
        laid = rel(x).select("col_id", "released", brand().alias("brand"), F.split(F.col("col_id"), "/")[1].alias("size"))
        out = laid.groupingSets([["brand"], ["size"], []], "brand", "size").agg(F.sum("released").alias("released"), F.countDistinct("col_id").alias("n_cols"), F.stddev_samp("released").alias("spread"))
        return _r(_r(out, "released", digits=2), "spread")

    _add("grouping_sets_release", grouping_sets, w, base.select(sets))
    _add("dense_rank_release", lambda x: rel(x).select("col_idx", F.dense_rank().over(W.orderBy(F.floor(F.col("released") / 10))).cast("long").alias("rank"), F.count(F.lit(1)).over(W.orderBy("col_idx").rangeBetween(-7, 0)).alias("near")), w, base.select("SELECT col_idx, dense_rank() OVER (ORDER BY floor(released / 10)) AS rank, count(*) OVER (ORDER BY col_idx RANGE BETWEEN 7 PRECEDING AND CURRENT ROW) AS near FROM out"))
    # columns that the sample never saw, and positions of weeks in calendar months (an interval join)
    _add("unseen_columns", lambda x: x.domain.join(x.summary.picked, "col_idx", "left_anti").select("col_idx"), "orders_brandsizes", Sql("orders_brandsizes").noisy("column").select("SELECT col_idx FROM cs WHERE cs = 0"))
    quarter = Sql("customers_weeks").add("quarters", "SELECT q, 13 * q AS low, 13 * q + 13 AS high FROM (SELECT unnest(range(0, 40)) AS q)")

    def quarters(x: Loaded) -> DataFrame:
        spans_ = x.spark.range(40).select(F.col("id").alias("q"), (F.col("id") * 13).alias("low"), (F.col("id") * 13 + 13).alias("high"))
        return x.counts.join(F.broadcast(spans_), (F.col("col_idx") >= F.col("low")) & (F.col("col_idx") < F.col("high"))).groupBy("q").agg(F.sum("cnt").cast("long").alias("cnt"))

    _add("calendar_interval_join", quarters, "customers_weeks", quarter.select("SELECT q, sum(cnt)::BIGINT AS cnt FROM cnt JOIN quarters ON col_idx >= low AND col_idx < high GROUP BY q"))


def _audits() -> None:
    def counterexample(x: Loaded) -> DataFrame:
        """Grouping by true counts shows at once which of two neighbouring databases it saw: all units, or all but the first."""
        runs, delta, d = methods.runs_frame(x.spark, 100), x.delta, x.d
        without = core.column_counts(core.neighbour(x.incidence, x.incidence.agg(F.min("unit_id")).first()[0]), x.domain)
        groups = lambda counts: grouping.groups_of(grouping.score_order(runs.join(counts), "cnt"), delta, d)
        return audit.privacy_audit(*[audit.grouping_events(groups(c)) for c in (x.counts, without)], 100).select("event", "n", "n_other", "log_ratio")

    w = "customers_brandsizes"
    other = "SELECT d.col_idx, count(i.unit_id) AS cnt FROM dom d LEFT JOIN (SELECT * FROM inc WHERE unit_id <> (SELECT min(unit_id) FROM inc)) i USING (col_id) GROUP BY ALL"
    seen = "SELECT (SELECT string_agg(s, ';' ORDER BY s) FROM (SELECT string_agg(col_idx::VARCHAR, ',' ORDER BY col_idx) AS s FROM (SELECT col_idx, least(pos // delta, greatest(1, d // delta) - 1) AS grp FROM (SELECT col_idx, row_number() OVER (ORDER BY cnt, col_idx) - 1 AS pos FROM {}), p) GROUP BY grp)) AS event"
    both = Sql(w).add("other", other).add("seen", f"SELECT event, 100 AS n, 0 AS n_other FROM ({seen.format('cnt')}) UNION ALL SELECT event, 0, 100 FROM ({seen.format('other')})")
    _add("audit_exact_grouping", counterexample, w, both.select("SELECT event, sum(n)::BIGINT AS n, sum(n_other)::BIGINT AS n_other, CASE WHEN sum(n) = 0 OR sum(n_other) = 0 THEN 'inf'::DOUBLE ELSE abs(ln(sum(n) / sum(n_other))) END AS log_ratio FROM seen GROUP BY event"))
    QUERIES["audit_sampled_grouping"] = lambda spark, sf_dir: experiments.audit_sampled(spark, 4000)

    # released values of neighbouring databases, all units or all but the first of the last column, in that column
    def values(x: Loaded) -> DataFrame:
        last = x.domain.agg(F.max_by("col_id", "col_idx")).first()[0]
        unit = x.incidence.filter(F.col("col_id") == F.lit(last)).agg(F.min("unit_id")).first()[0]
        without = core.column_counts(core.neighbour(x.incidence, unit), x.domain)
        return experiments.audit_values_of(x.counts, without, x.delta, x.d - 1, 4000)

    QUERIES["audit_release_values"] = lambda spark, sf_dir: _r(values(load(spark, sf_dir, "users_eventtypes")), "log_ratio", "slack", digits=6)
    draw = lambda less, first: f"SELECT floor((cnt - {less} + {oracle.laplace('p.delta / 1.0', 'release', 'run', 'col_idx')}) / p.delta)::BIGINT::VARCHAR AS event FROM cnt, p, (SELECT unnest(range({first}, {first} + 4000)) AS run) WHERE col_idx = p.d - 1"
    SQL["audit_release_values"] = Sql("users_eventtypes").select(f"""
      SELECT event, n, n_other, round(CASE WHEN n = 0 OR n_other = 0 THEN 'inf'::DOUBLE ELSE abs(ln(n / n_other)) END, 6) AS log_ratio,
        round(4.0 / sqrt(greatest(1, least(n, n_other))), 6) AS slack
      FROM (SELECT event, coalesce(n, 0) AS n, coalesce(n_other, 0) AS n_other
        FROM (SELECT event, count(*) AS n FROM ({draw(0, 1)}) GROUP BY event) FULL JOIN (SELECT event, count(*) AS n_other FROM ({draw(1, 4001)}) GROUP BY event) USING (event)) WHERE n >= 50 OR n_other >= 50""")


def _experiments() -> None:
    names = [w for w in WORKLOADS if w != "customers_balances"]
    QUERIES["experiment_datasets"] = lambda spark, sf_dir: experiments.dataset_table(spark, sf_dir, names)
    SQL["experiment_datasets"] = " UNION ALL ".join(f"SELECT '{w}' AS workload, * FROM ({SQL[f'profile_{w}']})" for w in names)
    theory_names = ["customers_brandsizes", "orders_lineflags", "customers_suppliers"]
    QUERIES["experiment_theory"] = lambda spark, sf_dir: _r(experiments.theory_table(spark, sf_dir, theory_names), "mse_row", "mse_col_bound", "mse_col_exact", digits=3)
    means = ", ".join(f"round(avg({m}), 3) + 0.0 AS {m}" for m in ("mse_row", "mse_col_bound", "mse_col_exact"))
    SQL["experiment_theory"] = " UNION ALL ".join(f"SELECT '{w}' AS workload, {means}, (SELECT violations FROM ({Sql(w).select(_VIOLATIONS_SQL)})) AS violations FROM ({Sql(w).select(_MSE_SQL.replace(', 5)', ', 9)'))})" for w in theory_names)


for _step in (_core, _sampling, _theory, _groups, _methods, _fourier, _measures, _release_queries, _audits, _experiments):
    _step()
