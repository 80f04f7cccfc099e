"""The same methods as DuckDB SQL, composed from common table expressions, to check the plans against."""

from __future__ import annotations

from quietcount.plans.workloads import WORKLOADS

EPS = 0.6931471805599453  # ln 2
HALF = 0.5 * EPS


def uniform(purpose: str, *parts: str) -> str:
    return f"((('0x' || substr(md5(concat_ws('|', '42', '{purpose}', {', '.join(f'({p})::VARCHAR' for p in parts)})), 1, 12))::BIGINT + 0.5) / 281474976710656.0::DOUBLE)"


def laplace(scale: str, purpose: str, *parts: str) -> str:
    u = uniform(purpose, *parts)
    return f"(-({scale}) * sign({u} - 0.5) * ln(1 - 2 * abs({u} - 0.5)))"


class Sql:
    """CTEs of a workload, and those added by steps; each step returns itself."""

    def __init__(self, workload: str, runs: int = 1, eps: float = EPS):
        w = WORKLOADS[workload]
        self.eps, self.half = eps, 0.5 * eps
        self.ctes: list[tuple[str, str]] = []
        self.add("runs", f"SELECT unnest(range(1, {runs + 1}))::INTEGER AS run")
        self.add("inc0", f"SELECT DISTINCT unit_id, col_id FROM ({w.incidence_sql}) WHERE unit_id IS NOT NULL AND col_id IS NOT NULL")
        self.add("dom", f"SELECT col_id, (row_number() OVER (ORDER BY col_id) - 1)::INTEGER AS col_idx FROM (SELECT DISTINCT col_id FROM ({w.domain_sql or 'SELECT col_id FROM inc0'}) WHERE col_id IS NOT NULL)")
        inc = "SELECT i.* FROM inc0 i SEMI JOIN dom USING (col_id)"
        if w.cap:
            inc = f"SELECT unit_id, col_id FROM (SELECT *, row_number() OVER (PARTITION BY unit_id ORDER BY {uniform('cap', 'unit_id', 'col_id')}, col_id) AS r FROM ({inc})) WHERE r <= {w.cap}"
        self.add("inc", inc)
        self.add("units", w.units_sql)
        self.add("cnt", "SELECT d.col_idx, d.col_id, count(i.unit_id)::BIGINT AS cnt FROM dom d LEFT JOIN inc i USING (col_id) GROUP BY ALL")
        truth = "SELECT d.col_idx, count(i.unit_id)::BIGINT AS cnt FROM dom d LEFT JOIN inc0 i USING (col_id) GROUP BY ALL" if w.cap else "SELECT col_idx, cnt FROM cnt"
        self.add("truth", truth)
        self.add("lens", "SELECT unit_id, count(*)::BIGINT AS n_cols FROM inc GROUP BY ALL")
        self.add("p", "SELECT coalesce(max(n_cols), 1)::BIGINT AS delta, (SELECT count(*) FROM dom) AS d, (SELECT count(*) FROM units) AS n FROM lens")

    def add(self, name: str, body: str) -> Sql:
        self.ctes.append((name, body))
        return self

    def select(self, body: str) -> str:
        return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({b})" for n, b in self.ctes) + "\n" + body

    def sample(self, kind: str) -> Sql:
        if kind == "column":
            u = uniform("colpick", "run", "unit_id", "col_id")
            return self.add("picked", f"SELECT run, unit_id, arg_min(col_id, (u, col_id)) AS col_id FROM (SELECT *, {u} AS u FROM runs, inc) GROUP BY ALL")
        if kind == "row":
            beta = f"(SELECT CASE WHEN delta <= 1 THEN 1.0 ELSE exp({self.half!r}::DOUBLE - {self.half!r}::DOUBLE * delta) * (1 - exp(-{self.half!r})) / (1 - exp(-{self.half!r}::DOUBLE * delta)) END FROM p)"
            return self.add("picked", f"SELECT run, unit_id, col_id FROM runs, inc WHERE {uniform('rowkeep', 'run', 'unit_id')} < {beta}")
        return self.add("picked", "SELECT run, unit_id, col_id FROM runs, inc")

    def noisy(self, kind: str) -> Sql:
        self.sample(kind)
        self.add("cs", "SELECT r.run, d.col_idx, count(s.unit_id)::BIGINT AS cs FROM runs r CROSS JOIN dom d LEFT JOIN picked s ON s.run = r.run AND s.col_id = d.col_id GROUP BY ALL")
        scale = f"p.delta / {self.half!r}" if kind == "none" else f"1.0 / {self.half!r}"
        return self.add("ts", f"SELECT run, col_idx, cs, cs + {laplace(scale, 'samplenoise', 'run', 'col_idx')} AS ts FROM cs, p")

    def order_by_sample(self, kind: str) -> Sql:
        return self.noisy(kind).add("ord", "SELECT run, col_idx, row_number() OVER (PARTITION BY run ORDER BY ts, col_idx) - 1 AS pos FROM ts")

    def order_at_random(self) -> Sql:
        return self.add("ord", f"SELECT run, col_idx, row_number() OVER (PARTITION BY run ORDER BY u, col_idx) - 1 AS pos FROM (SELECT run, col_idx, {uniform('perm', 'run', 'col_idx')} AS u FROM runs, dom)")

    def order_by_truth(self) -> Sql:
        return self.add("ord", "SELECT run, col_idx, row_number() OVER (PARTITION BY run ORDER BY cnt, col_idx) - 1 AS pos FROM runs, cnt")

    def groups(self, w: str = "p.delta") -> Sql:
        return self.add("grp", f"SELECT run, col_idx, pos, least(pos // ({w}), greatest(1, p.d // ({w})) - 1)::INTEGER AS grp FROM ord, p")

    def smooth(self, scale: str, source: str = "grp") -> Sql:
        self.add("avgs", f"SELECT g.run, g.grp, count(*) AS size, sum(c.cnt)::DOUBLE / count(*) AS avg_cnt FROM {source} g JOIN cnt c USING (col_idx) GROUP BY ALL")
        self.add("noisy_avgs", f"SELECT a.run, a.grp, avg_cnt + {laplace(scale, 'release', 'a.run', 'a.grp')} AS noisy_avg FROM avgs a, p")
        return self.add("rel", f"SELECT g.run, g.col_idx, a.noisy_avg AS released FROM {source} g JOIN noisy_avgs a USING (run, grp)")

    def estimate(self, kind: str) -> Sql:
        factor = "1.0" if kind == "none" else "p.delta::DOUBLE"
        self.noisy(kind)
        return self.add("est", f"SELECT run, col_idx, row_number() OVER (PARTITION BY run ORDER BY ts, col_idx) - 1 AS pos, ts * {factor} AS est FROM ts, p")

    def candidates(self, kind: str) -> Sql:
        if kind == "all":
            return self.add("cand", "SELECT unnest(range(1, d + 1)) AS w FROM p")
        steps = "SELECT floor(pow(1.25, k))::BIGINT AS w FROM (SELECT unnest(range(0, 120)) AS k)"
        return self.add("cand", f"SELECT DISTINCT w FROM (SELECT w FROM ({steps}), p WHERE w <= d UNION ALL SELECT least(d, delta) FROM p UNION ALL SELECT d FROM p)")

    def scores(self, name: str, objective: str, source: str = "est") -> Sql:
        scale = f"(p.delta::DOUBLE / ({self.half!r}::DOUBLE * w))"
        inner = f"SELECT e.run, w, est, least(pos // w, greatest(1, p.d // w) - 1) AS grp FROM {source} e, cand, p"
        gap = f"SELECT run, w, grp, avg(est) OVER (PARTITION BY run, w, grp) - est AS gap FROM ({inner})"
        if objective == "simulated":
            # one draw for each group, not for each row
            self.add(f"{name}_gap", gap)
            self.add(f"{name}_draw", f"SELECT run, w, grp, {laplace(scale, 'tunenoise', 'run', 'w', 'grp')} AS z FROM (SELECT DISTINCT run, w, grp FROM {name}_gap), p")
            return self.add(name, f"SELECT run, w, sum(abs(gap + z)) AS l1 FROM {name}_gap JOIN {name}_draw USING (run, w, grp) GROUP BY ALL")
        return self.add(name, f"SELECT run, w, sum(abs(gap) + {scale} * exp(-abs(gap) / {scale})) AS l1 FROM ({gap}), p GROUP BY ALL")

    def choose(self, scores: str = "sc") -> Sql:
        return self.add("chosen", f"SELECT run, arg_min(w, (l1, w))::INTEGER AS w FROM {scores} GROUP BY ALL")

    def tuned(self, kind: str = "column", candidates: str = "all", objective: str = "simulated") -> Sql:
        self.estimate(kind).candidates(candidates).scores("sc", objective).choose()
        self.add("tgrp", "SELECT e.run, e.col_idx, e.pos, c.w, least(e.pos // c.w, greatest(1, p.d // c.w) - 1)::INTEGER AS grp FROM est e JOIN chosen c USING (run), p")
        self.add("tavg", "SELECT g.run, g.w, g.grp, sum(c.cnt)::DOUBLE / count(*) AS avg_cnt FROM tgrp g JOIN cnt c USING (col_idx) GROUP BY ALL")
        scale = f"(p.delta::DOUBLE / ({self.half!r}::DOUBLE * w))"
        self.add("tnoisy", f"SELECT run, grp, avg_cnt + {laplace(scale, 'release', 'run', 'grp')} AS noisy_avg FROM tavg, p")
        return self.add("rel", "SELECT g.run, g.col_idx, a.noisy_avg AS released, g.w FROM tgrp g JOIN tnoisy a USING (run, grp)")

    def laplace_release(self) -> Sql:
        return self.add("rel", f"SELECT run, col_idx, cnt + {laplace(f'p.delta / {self.eps!r}', 'release', 'run', 'col_idx')} AS released FROM runs, cnt, p")

    def errors(self) -> Sql:
        gap, floor = "abs(released - cnt)", "greatest(cnt::DOUBLE, 0.001 * p.n)"
        return self.add("err", f"SELECT run, avg({gap}) AS mae, avg({gap} / {floor}) AS mre, sum({gap}) AS l1 FROM rel JOIN truth USING (col_idx), p GROUP BY ALL")

    def fourier(self, rho: str = "optimal") -> Sql:
        """The release by the prefix of frequencies that loses least energy to cut and noise (or makes the least error)."""
        angle = "2 * pi() * ((k * {i}) % d) / d"
        self.add("plain", f"SELECT k, sum(cnt * cos({angle.format(i='col_idx')})) / sqrt(d) AS re, -sum(cnt * sin({angle.format(i='col_idx')})) / sqrt(d) AS im, d FROM cnt, p, (SELECT unnest(range(0, (SELECT d // 2 + 1 FROM p))) AS k) GROUP BY k, d")
        self.add("lost", "SELECT k + 1 AS rho, sum(e) OVER () - sum(e) OVER (ORDER BY k) AS lost FROM (SELECT k, CASE WHEN k = 0 OR 2 * k = d THEN 1 ELSE 2 END * (re * re + im * im) AS e FROM plain)")
        noise = f"(8 * rho - 6 - CASE WHEN 2 * (rho - 1) = d THEN 6 ELSE 0 END) * rho * p.delta / ({self.eps!r} * {self.eps!r})"
        self.add("best", f"SELECT arg_min(rho, (lost + {noise}, rho)) AS rho FROM lost, p")
        if rho == "optimal":
            self.add("tried", "SELECT rho FROM best")
        else:
            grown = "SELECT floor(pow(1.5, k))::BIGINT AS rho FROM (SELECT unnest(range(0, 60)) AS k)"
            self.add("tried", f"SELECT DISTINCT rho FROM (SELECT rho FROM best UNION ALL SELECT rho FROM ({grown}), p WHERE rho <= d // 2 + 1 UNION ALL SELECT d // 2 + 1 FROM p)")
        draws = ", ".join(f"{laplace('1.0', f'fourier_{x}', 'run', 'k')} AS z_{x}" for x in ("re", "im"))
        self.add("draws", f"SELECT run, k, {draws} FROM runs, plain")
        scale = f"sqrt(rho * p.delta) / {self.eps!r}"
        lone = "CASE WHEN k = 0 OR 2 * k = p.d THEN {} ELSE {} END"
        self.add("coef", f"SELECT run, rho, k, re + {scale} * z_re AS re, {lone.format('0.0', f'im + {scale} * z_im')} AS im FROM tried, draws JOIN plain USING (k), p WHERE k < rho")
        term = f"{lone.format('1', '2')} * (re * cos({angle.format(i='i')}) - im * sin({angle.format(i='i')}))"
        self.add("series", f"SELECT run, rho, i::INTEGER AS col_idx, sum({term}) / sqrt(p.d) AS released FROM coef, p, (SELECT unnest(range(0, (SELECT d FROM p))) AS i) GROUP BY run, rho, i, p.d")
        self.add("made", "SELECT run, rho, avg(abs(released - cnt)) AS mae FROM series JOIN cnt USING (col_idx) GROUP BY ALL")
        return self.add("rel", "SELECT run, col_idx, released FROM series SEMI JOIN (SELECT run, arg_min(rho, (mae, rho)) AS rho FROM made GROUP BY run) USING (run, rho)")


def method(workload: str, name: str, runs: int = 1, candidates: str = "all", eps: float = EPS) -> Sql:
    """The CTE `rel` of a method by its name in tables of results."""
    s = Sql(workload, runs, eps)
    if name == "laplace_counts":
        return s.laplace_release()
    if name == "fourier_counts":
        return s.fourier()
    if name == "smooth_random":
        return s.order_at_random().groups().smooth(f"1.0 / {s.eps!r}")
    if name.startswith("smooth_sampled_"):
        return s.order_by_sample(name.rsplit("_", 1)[1]).groups().smooth(f"1.0 / {s.half!r}")
    if name == "smooth_exact_grouping":
        return s.order_by_truth().groups().smooth(f"1.0 / {s.half!r}")
    if name == "smooth_tuned":
        return s.tuned(candidates=candidates)
    raise ValueError(name)
