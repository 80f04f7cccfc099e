"""The experiment workloads on the given tables: who is the unit, what are the columns, which columns exist."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quietcount.operators.core import Summary, bound_contributions, column_counts, column_domain, restrict, summarise, summarise_rows, units_once
from quietcount.sources import incidence as adapt
from quietcount.sources.pinning import pinned
from quietcount.sources.tables import table

Reader = Callable[[str], DataFrame]
TERMS_SQL = r"unnest(list_distinct(regexp_extract_all(lower({text}), '[\p{{L}}]+')))"


@dataclass(frozen=True)
class Workload:
    """Frames by the reader of tables, and the same as SQL for the oracle."""

    incidence: Callable[[Reader], DataFrame]
    domain: Callable[[Reader], DataFrame] | None  # None: the columns observed, which is not private
    units: Callable[[Reader], DataFrame]
    incidence_sql: str
    domain_sql: str | None
    units_sql: str
    cap: int | None = None
    rows: Callable[[Reader], DataFrame] | None = None  # the uncapped cells as arrays (unit_id, cols), where columns are those observed

    def load(self, spark: SparkSession, sf_dir: str, runs: int = 1) -> "Loaded":
        read = lambda name: table(spark, sf_dir, name)
        cells = self.incidence(read)
        domain = column_domain(self.domain(read) if self.domain else cells, "col_id")
        if self.domain:
            cells = restrict(cells, domain)
        whole = cells
        if self.cap:
            cells = bound_contributions(cells, self.cap)
        return Loaded(spark, cells, domain, self.units(read), whole, runs, self.rows(read) if self.rows and not self.cap else None)


@dataclass
class Loaded:
    """A workload's frames.  What methods need of the facts is made once, at first use, by one pass over them."""

    spark: SparkSession
    incidence: DataFrame
    domain: DataFrame
    units: DataFrame
    uncapped: DataFrame
    runs: int = 1
    rows: DataFrame | None = None

    @cached_property
    def summary(self) -> Summary:
        if self.rows is not None and units_once(self.rows):
            sums, self.domain = summarise_rows(self.rows, self.runs)
            return sums
        self.domain = pinned(self.domain)
        return summarise(self.incidence, self.domain, self.runs)

    @property
    def counts(self) -> DataFrame:
        return self.summary.counts

    @property
    def delta(self) -> int:
        return self.summary.delta

    @property
    def d(self) -> int:
        return self.summary.d

    @cached_property
    def n(self) -> int:
        return self.units.count()

    @property
    def plain_counts(self) -> DataFrame:
        """Counts as one lazy plan, for queries that need no more of the facts."""
        return column_counts(self.incidence, self.domain)

    @cached_property
    def true_counts(self) -> DataFrame:
        """What errors are measured against: counts before contributions were bounded."""
        return pinned(column_counts(self.uncapped, self.domain)) if self.uncapped is not self.incidence else self.counts


def _ids(name: str, column: str) -> Callable[[Reader], DataFrame]:
    return lambda read: read(name).select(F.col(column).alias("col_id"))


def _units(name: str, column: str) -> Callable[[Reader], DataFrame]:
    return lambda read: read(name).select(F.col(column).alias("unit_id")).distinct()


def _facts(read: Reader) -> DataFrame:
    """Line items with their order's customer; the join spreads by order key at any size."""
    lines = read("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_shipdate", "l_returnflag", "l_linestatus", "l_discount")
    return lines.join(read("orders").select("o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))


def _parts(read: Reader, facts: DataFrame) -> DataFrame:
    return facts.join(read("part").select("p_partkey", "p_brand", "p_type", "p_size"), F.col("l_partkey") == F.col("p_partkey"))


def _day(ts: str) -> Column:
    return F.datediff(F.col(ts), F.lit("1970-01-01").cast("date"))


def _hour(ts: str) -> Column:
    return (_day(ts) * 24 + F.hour(ts)).cast("long")


def _span(read: Reader, name: str, value: Column, by: int = 1, length: int | None = None) -> DataFrame:
    """A calendar from the table's first value on: public in practice, here from the data for want of one."""
    ends = read(name).agg(F.min(value).alias("a"), F.max(value).alias("b"))
    low = F.floor(F.col("a") / by) * by
    last = low + (length - 1) if length else F.col("b")
    return ends.select(F.explode(F.sequence(low.cast("long"), last.cast("long"))).alias("col_id"))


_DAY_SQL = "date_diff('day', DATE '1970-01-01', {ts}::DATE)"
_HOUR_SQL = "(date_diff('day', DATE '1970-01-01', {ts}::DATE) * 24 + hour({ts}))"
_FACTS_SQL = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_BRANDS_SQL = "SELECT DISTINCT p_brand AS col_id FROM part"
_GRID_SQL = "SELECT concat_ws('/', p_brand, s::VARCHAR) AS col_id FROM (SELECT DISTINCT p_brand FROM part), (SELECT unnest(range(1, 51)) AS s)"


def _grid(read: Reader) -> DataFrame:
    brands = read("part").select("p_brand").distinct()
    return brands.select(F.col("p_brand"), F.explode(F.sequence(F.lit(1), F.lit(50))).alias("s")).select(F.concat_ws("/", "p_brand", F.col("s").cast("string")).alias("col_id"))


def _bs() -> Column:
    return F.concat_ws("/", F.col("p_brand"), F.col("p_size").cast("string"))


def _flags() -> Column:
    return F.concat_ws("/", F.col("p_type"), F.col("l_returnflag"), F.col("l_linestatus"), F.round(F.col("l_discount") * 100).cast("int").cast("string"))


_FLAGS_SQL = "concat_ws('/', p_type, l_returnflag, l_linestatus, round(l_discount * 100)::INTEGER::VARCHAR)"


def _terms(name: str, unit: str, text: str) -> Workload:
    return Workload(
        lambda read: adapt.incidence_from_text(read(name), unit, text),
        None,
        _units(name, unit),
        f"SELECT DISTINCT {unit} AS unit_id, {TERMS_SQL.format(text=text)} AS col_id FROM {name}",
        None,
        f"SELECT DISTINCT {unit} AS unit_id FROM {name}",
        rows=lambda read: adapt.rows_from_text(read(name), unit, text),
    )


def _public_terms(cap: int | None) -> Workload:
    return Workload(
        lambda read: adapt.incidence_from_text(read("documents"), "doc_id", "text"),
        lambda read: adapt.incidence_from_text(read("benchmark"), "item_id", "text"),
        _units("documents", "doc_id"),
        f"SELECT DISTINCT doc_id AS unit_id, {TERMS_SQL.format(text='text')} AS col_id FROM documents",
        f"SELECT {TERMS_SQL.format(text='text')} AS col_id FROM benchmark",
        "SELECT doc_id AS unit_id FROM documents",
        cap,
    )


def _make() -> dict[str, Workload]:
    customers, orders = _units("customer", "c_custkey"), _units("orders", "o_orderkey")
    customers_sql, orders_sql = "SELECT c_custkey AS unit_id FROM customer", "SELECT o_orderkey AS unit_id FROM orders"
    users, users_sql = _units("events", "user_id"), "SELECT DISTINCT user_id AS unit_id FROM events"
    long = adapt.incidence_from_long
    part_sql, supp_sql = "SELECT p_partkey AS col_id FROM part", "SELECT s_suppkey AS col_id FROM supplier"
    out = {
        "customers_parts": Workload(lambda r: long(_facts(r), "o_custkey", "l_partkey"), _ids("part", "p_partkey"), customers, f"SELECT DISTINCT o_custkey AS unit_id, l_partkey AS col_id FROM {_FACTS_SQL}", part_sql, customers_sql),
        "orders_parts": Workload(lambda r: long(r("lineitem"), "l_orderkey", "l_partkey"), _ids("part", "p_partkey"), orders, "SELECT DISTINCT l_orderkey AS unit_id, l_partkey AS col_id FROM lineitem", part_sql, orders_sql),
        "documents_terms": _terms("documents", "doc_id", "text"),
        "conversations_terms": _terms("conversations", "conv_id", "text"),
        "pages_terms": _terms("pages", "page_id", "html"),
        "documents_publicterms": _public_terms(None),
        **{f"documents_publicterms_cap{m}": _public_terms(m) for m in (8, 32, 128)},
        "customers_brands": Workload(lambda r: long(_parts(r, _facts(r)), "o_custkey", "p_brand"), _ids("part", "p_brand"), customers, f"SELECT DISTINCT o_custkey AS unit_id, p_brand AS col_id FROM {_FACTS_SQL} JOIN part ON l_partkey = p_partkey", _BRANDS_SQL, customers_sql),
        "customers_suppliers": Workload(lambda r: long(_facts(r), "o_custkey", "l_suppkey"), _ids("supplier", "s_suppkey"), customers, f"SELECT DISTINCT o_custkey AS unit_id, l_suppkey AS col_id FROM {_FACTS_SQL}", supp_sql, customers_sql),
        "vectors_dims": Workload(lambda r: adapt.incidence_from_array(r("embeddings"), "vec_id", "embedding", lambda x: x > 0), lambda r: r("embeddings").sparkSession.range(64).select(F.col("id").cast("int").alias("col_id")), _units("embeddings", "vec_id"), "SELECT vec_id AS unit_id, (i - 1)::INTEGER AS col_id FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings) WHERE embedding[i] > 0", "SELECT unnest(range(64))::INTEGER AS col_id", "SELECT vec_id AS unit_id FROM embeddings"),
        "users_hours": Workload(lambda r: long(r("events"), "user_id", _hour("ts")), lambda r: _span(r, "events", _hour("ts"), 24, 720), users, f"SELECT DISTINCT user_id AS unit_id, {_HOUR_SQL.format(ts='ts')} AS col_id FROM events", f"SELECT unnest(range(a // 24 * 24, a // 24 * 24 + 720)) AS col_id FROM (SELECT min({_HOUR_SQL.format(ts='ts')}) AS a FROM events)", users_sql),
        "customers_weeks": Workload(lambda r: long(r("orders"), "o_custkey", F.floor((_day("o_orderdate") + 3) / 7).cast("long")), lambda r: _span(r, "orders", F.floor((_day("o_orderdate") + 3) / 7)), customers, f"SELECT DISTINCT o_custkey AS unit_id, floor(({_DAY_SQL.format(ts='o_orderdate')} + 3) / 7)::BIGINT AS col_id FROM orders", f"SELECT unnest(range(a, b + 1)) AS col_id FROM (SELECT min(w) AS a, max(w) AS b FROM (SELECT floor(({_DAY_SQL.format(ts='o_orderdate')} + 3) / 7)::BIGINT AS w FROM orders))", customers_sql),
        "customers_shipdays": Workload(lambda r: long(_facts(r), "o_custkey", _day("l_shipdate").cast("long")), lambda r: _span(r, "lineitem", _day("l_shipdate")), customers, f"SELECT DISTINCT o_custkey AS unit_id, {_DAY_SQL.format(ts='l_shipdate')} AS col_id FROM {_FACTS_SQL}", f"SELECT unnest(range(a, b + 1)) AS col_id FROM (SELECT min(w) AS a, max(w) AS b FROM (SELECT {_DAY_SQL.format(ts='l_shipdate')} AS w FROM lineitem))", customers_sql),
        "orders_brandsizes": Workload(lambda r: long(_parts(r, r("lineitem").select("l_orderkey", "l_partkey")), "l_orderkey", _bs()), _grid, orders, "SELECT DISTINCT l_orderkey AS unit_id, concat_ws('/', p_brand, p_size::VARCHAR) AS col_id FROM lineitem JOIN part ON l_partkey = p_partkey", _GRID_SQL, orders_sql),
        "customers_brandsizes": Workload(lambda r: long(_parts(r, _facts(r)), "o_custkey", _bs()), _grid, customers, f"SELECT DISTINCT o_custkey AS unit_id, concat_ws('/', p_brand, p_size::VARCHAR) AS col_id FROM {_FACTS_SQL} JOIN part ON l_partkey = p_partkey", _GRID_SQL, customers_sql),
        "customers_nations": Workload(lambda r: long(r("customer"), "c_custkey", "c_nationkey"), _ids("nation", "n_nationkey"), customers, "SELECT DISTINCT c_custkey AS unit_id, c_nationkey AS col_id FROM customer", "SELECT n_nationkey AS col_id FROM nation", customers_sql),
        "users_eventtypes": Workload(lambda r: long(r("events"), "user_id", "event_type"), None, users, "SELECT DISTINCT user_id AS unit_id, event_type AS col_id FROM events", None, users_sql),
        "users_props": Workload(lambda r: long(r("events"), "user_id", F.get_json_object("props", "$.k").cast("long")), lambda r: r("events").sparkSession.range(100).select(F.col("id").alias("col_id")), users, "SELECT DISTINCT user_id AS unit_id, json_extract_string(props, '$.k')::BIGINT AS col_id FROM events", "SELECT unnest(range(100))::BIGINT AS col_id", users_sql),
        "parts_suppliers": Workload(lambda r: long(r("lineitem"), "l_partkey", "l_suppkey"), _ids("supplier", "s_suppkey"), _units("part", "p_partkey"), "SELECT DISTINCT l_partkey AS unit_id, l_suppkey AS col_id FROM lineitem", supp_sql, "SELECT p_partkey AS unit_id FROM part"),
        "orders_lineflags": Workload(lambda r: long(_parts(r, r("lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_linestatus", "l_discount")), "l_orderkey", _flags()), None, orders, f"SELECT DISTINCT l_orderkey AS unit_id, {_FLAGS_SQL} AS col_id FROM lineitem JOIN part ON l_partkey = p_partkey", None, orders_sql),
        "documents_labels": Workload(lambda r: adapt.incidence_from_wide(r("labels"), "doc_id", ["quality", "toxic"]), lambda r: r("labels").sparkSession.sql("SELECT explode(array('quality', 'toxic')) AS col_id"), _units("labels", "doc_id"), "SELECT DISTINCT doc_id AS unit_id, 'quality' AS col_id FROM labels WHERE quality <> 0 UNION SELECT doc_id, 'toxic' FROM labels WHERE toxic <> 0", "SELECT unnest(['quality', 'toxic']) AS col_id", "SELECT DISTINCT doc_id AS unit_id FROM labels"),
        "customers_regions": Workload(lambda r: long(r("customer").join(r("nation"), F.col("c_nationkey") == F.col("n_nationkey")), "c_custkey", "n_regionkey"), _ids("region", "r_regionkey"), customers, "SELECT DISTINCT c_custkey AS unit_id, n_regionkey AS col_id FROM customer JOIN nation ON c_nationkey = n_nationkey", "SELECT r_regionkey AS col_id FROM region", customers_sql),
        "customers_balances": Workload(lambda r: adapt.incidence_from_bins(r("customer"), "c_custkey", "c_acctbal", -1000.0, 10000.0, 40), lambda r: r("customer").sparkSession.range(42).select(F.col("id").alias("col_id")), customers, "SELECT DISTINCT c_custkey AS unit_id, CASE WHEN c_acctbal < -1000 THEN 0 WHEN c_acctbal >= 10000 THEN 41 ELSE floor(40 * (c_acctbal + 1000) / 11000)::BIGINT + 1 END AS col_id FROM customer", "SELECT unnest(range(42))::BIGINT AS col_id", customers_sql),
    }
    return out


WORKLOADS = _make()

#: Domains of workloads whose columns are numbers fixed beforehand, as the tables have them: frame and SQL of col_id.
SPANNED: dict[str, tuple[Callable[[Reader], DataFrame], str]] = {
    "users_props": (lambda r: _span(r, "events", F.get_json_object("props", "$.k").cast("long")), "SELECT unnest(range(a, b + 1)) AS col_id FROM (SELECT min(k) AS a, max(k) AS b FROM (SELECT json_extract_string(props, '$.k')::BIGINT AS k FROM events))"),
    "vectors_dims": (lambda r: r("embeddings").select(F.explode(F.transform("embedding", lambda _, i: i)).alias("col_id")).distinct(), "SELECT DISTINCT unnest(range(len(embedding)))::INTEGER AS col_id FROM embeddings"),
}


def load(spark: SparkSession, sf_dir: str, name: str, runs: int = 1) -> "Loaded":
    return WORKLOADS[name].load(spark, sf_dir, runs)
