"""The count query and its bounds: domain, counts, row lengths, sensitivity, bounded contributions, neighbours."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.functions.keyed import keyed_uniform, least_drawn
from quietcount.sources.pinning import pinned, shared_dir


#: Beyond so many rows a rank is taken over ranges instead of in one sorting task.
LARGE = 2_000_000


def dense_position(df: DataFrame, order: list[Column], name: str, within: list[str] | None = None, large: bool = False) -> DataFrame:
    """0-based rank in an order, within groups if given.

    The plain form is a window, for up to LARGE rows a group.  `large` ranks without a task that sees all rows: range
    partitions by group and order, a count of each group's rows in each partition, and offsets; the frame is
    checkpointed so that both passes see the same partitions.
    """
    within = within or []
    if not large:
        return df.withColumn(name, (F.row_number().over(W.partitionBy(*within).orderBy(*order)) - 1).cast("int"))
    shared_dir(df.sparkSession)
    groups = [F.col(c) for c in within]
    ranged = df.repartitionByRange(*groups, *order).sortWithinPartitions(*groups, *order).withColumn("_at", F.monotonically_increasing_id()).checkpoint()
    ranged = ranged.withColumn("_part", F.shiftright("_at", 33))
    counts = ranged.groupBy(*within, "_part").agg(F.count(F.lit(1)).alias("_n"), F.min("_at").alias("_first"))
    before = W.partitionBy(*within).orderBy("_part").rowsBetween(W.unboundedPreceding, -1)  # over partitions, not rows
    offsets = counts.select(*within, "_part", "_first", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    placed = ranged.join(F.broadcast(offsets), [*within, "_part"])  # a row for each partition and group that meet
    return placed.withColumn(name, (F.col("_before") + F.col("_at") - F.col("_first")).cast("int")).drop("_at", "_part", "_before", "_first")


def column_domain(df: DataFrame, col: Column | str, large: bool = False) -> DataFrame:
    """The public universe of columns: (col_id, col_idx), numbered from 0 in the order of col_id."""
    col = F.col(col) if isinstance(col, str) else col
    ids = df.select(col.alias("col_id")).filter(F.col("col_id").isNotNull()).distinct()
    return dense_position(ids, [F.col("col_id").asc()], "col_idx", large=large)


def restrict(incidence: DataFrame, domain: DataFrame) -> DataFrame:
    """Cells of the domain's columns only."""
    return incidence.join(domain.select("col_id"), "col_id", "left_semi").select("unit_id", "col_id")


def column_counts(incidence: DataFrame, domain: DataFrame) -> DataFrame:
    """How many units touch each column of the domain; columns that nobody touches count 0."""
    seen = incidence.groupBy("col_id").agg(F.count(F.lit(1)).alias("cnt"))
    return domain.join(seen, "col_id", "left").select("col_idx", F.coalesce("cnt", F.lit(0)).cast("long").alias("cnt"))


def row_lengths(incidence: DataFrame) -> DataFrame:
    return incidence.groupBy("unit_id").agg(F.count(F.lit(1)).alias("n_cols"))


def sensitivity_l1(incidence: DataFrame) -> DataFrame:
    """The longest row observed.  It depends on the data: a release on it is marked as such."""
    return row_lengths(incidence).agg(F.coalesce(F.max("n_cols"), F.lit(1)).cast("long").alias("delta1"))


def run_ids(runs: DataFrame | int) -> list[int]:
    """Numbers of runs, from their count or their (small, driver-made) frame."""
    return list(range(1, runs + 1)) if isinstance(runs, int) else sorted(r["run"] for r in runs.collect())


def observed_delta(incidence: DataFrame) -> int:
    return int(sensitivity_l1(incidence).first()[0])


def sensitivity_lp(incidence: DataFrame, p: float) -> DataFrame:
    """For 0/1 rows the Lp sensitivity is the L1 one to the power 1/p."""
    return sensitivity_l1(incidence).select(F.pow(F.col("delta1").cast("double"), F.lit(1.0 / p)).alias("delta_p"))


def bound_contributions(incidence: DataFrame, most: int, key: str = "42") -> DataFrame:
    """Keep `most` keyed-random cells of each unit, so that a declared sensitivity holds.

    The rank is limited before the shuffle too: a task sends on `most` cells of a unit at most.
    """
    order = W.partitionBy("unit_id").orderBy("_u", "col_id")
    drawn = incidence.withColumn("_u", keyed_uniform(key, "cap", F.col("unit_id"), F.col("col_id")))
    return drawn.withColumn("_r", F.row_number().over(order)).filter(F.col("_r") <= most).select("unit_id", "col_id")


@dataclass
class Summary:
    """What releases need of the facts; every frame is as long as the domain (times runs), none as long as the facts."""

    counts: DataFrame  # col_idx, cnt
    picked: DataFrame  # run, col_idx, cs: counts of the column samples, columns without any left out
    delta: int
    d: int


def picks(pairs: DataFrame, runs: list[int], key: str, column: str = "col_idx", at_once: int = 16) -> DataFrame:
    """(run, unit_id, <column>, n_cols): one uniformly random cell of each unit, afresh in each run, and its row's length.

    The least hash of a unit's cells is an aggregate, partial before the shuffle, which repeats don't disturb.  Runs
    share the pass over the facts: a unit's least cells of `at_once` runs are one aggregate.  Of more runs each
    `at_once` are a key of it, so that the plan stays the same however many they are.
    """
    draw = lambda run: F.struct(keyed_uniform(key, "colpick", run, F.col("unit_id"), F.col("col_id")).alias("u"), column)
    if len(runs) <= at_once:
        names, by, laid = [F.lit(r) for r in runs], [], pairs
    else:
        sets = [tuple((runs[k : k + at_once] + [None] * at_once)[:at_once]) for k in range(0, len(runs), at_once)]
        names, by = [F.col(f"_run{i}") for i in range(at_once)], [f"_run{i}" for i in range(at_once)]
        laid = pairs.join(F.broadcast(pairs.sparkSession.createDataFrame(sets, ", ".join(f"{n} int" for n in by))))
    per = laid.groupBy("unit_id", *by).agg(F.count(F.lit(1)).alias("n_cols"), *[F.min(draw(r)).alias(f"_{i}") for i, r in enumerate(names)])
    each = F.explode(F.array(*[F.struct(r.alias("run"), F.col(f"_{i}.{column}").alias(column)) for i, r in enumerate(names)]))
    return per.select("unit_id", "n_cols", each.alias("p")).filter("p.run IS NOT NULL").select("p.run", "unit_id", f"p.{column}", "n_cols")


def summarise(incidence: DataFrame, domain: DataFrame, runs: int = 1, key: str = "42") -> Summary:
    """Counts, the longest row and column samples of distinct cells, from one pass over the facts.

    Cells are shuffled once as pairs (any unit's or column's pairs are spread), then combined by column, and by unit
    with partial aggregates.  The result is pinned, as all that follows hangs on it.
    """
    pairs = incidence.join(domain.select("col_id", "col_idx"), "col_id").select("unit_id", "col_id", "col_idx")
    counts = pairs.groupBy("col_idx").agg(F.count(F.lit(1)).alias("n")).select(F.lit(0).alias("run"), "col_idx", "n", F.lit(0).cast("long").alias("longest"))
    if runs:
        picked = picks(pairs, list(range(1, runs + 1)), key).groupBy("run", "col_idx").agg(F.count(F.lit(1)).alias("n"), F.max("n_cols").alias("longest"))
    else:
        picked = row_lengths(pairs).agg(F.max("n_cols").alias("longest")).select(F.lit(-2).alias("run"), F.lit(-1).alias("col_idx"), F.lit(0).cast("long").alias("n"), "longest")
    whole = domain.select(F.lit(-1).alias("run"), "col_idx", F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("longest"))
    table = pinned(counts.unionByName(picked).unionByName(whole))
    longest, d = table.agg(F.max("longest"), F.count(F.when(F.col("run") == -1, 1))).first()
    seen = table.filter("run = 0 OR run = -1").groupBy("col_idx").agg(F.sum("n").cast("long").alias("cnt"))
    return Summary(seen, table.filter("run > 0").select("run", "col_idx", F.col("n").alias("cs")), max(1, int(longest or 1)), int(d))


def units_once(rows: DataFrame) -> bool:
    """Whether no unit has two rows; reads the units only."""
    return rows.groupBy("unit_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").isEmpty()


def summarise_rows(rows: DataFrame, runs: int = 1, key: str = "42") -> tuple[Summary, DataFrame]:
    """The summary, and the domain of the columns observed, of rows (unit_id, cols), one for each unit, `cols` distinct strings.

    As `summarise`, but cells are never shuffled or joined: a unit's sampled cells are found where its row is read, and
    columns are counted by batches of rows, so that what is shuffled is a batch's columns.  Columns are numbered after that.
    """
    out = pa.schema([("run", pa.int32()), ("col_id", pa.string()), ("n", pa.int64()), ("longest", pa.int64())])

    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = batch.filter(pc.fill_null(pc.greater(pc.list_value_length(batch.column(1)), 0), False))
            if not len(batch):
                continue
            units, lists = batch.columns
            strings, sizes = lists.flatten(), pc.list_value_length(lists).cast(pa.int64())
            seen = strings.value_counts()
            most = pc.max(sizes).as_py()
            parts = [(0, seen.field("values"), seen.field("counts"), pa.repeat(pa.scalar(most), len(seen)))]
            for run in range(1, runs + 1):
                parts.append((run, strings.take(pa.array(least_drawn(key, "colpick", run, units, lists))), pa.repeat(pa.scalar(1), len(batch)), sizes))
            for run, cols, n, longest in parts:
                yield pa.RecordBatch.from_arrays([pa.repeat(pa.scalar(run, pa.int32()), len(cols)), cols, n, longest], schema=out)

    laid = rows.select(F.col("unit_id").cast("string").alias("unit_id"), "cols").mapInArrow(tally, "run int, col_id string, n long, longest long")
    table = pinned(laid.groupBy("run", "col_id").agg(F.sum("n").alias("n"), F.max("longest").alias("longest")))
    longest, d = table.filter("run = 0").agg(F.max("longest"), F.count(F.lit(1))).first()
    seen = table.filter("run = 0").select("col_id", F.col("n").alias("cnt"))
    columns = pinned(dense_position(seen, [F.col("col_id").asc()], "col_idx", large=d > LARGE))
    domain = columns.select("col_id", "col_idx")
    picked = pinned(table.filter("run > 0").join(domain, "col_id").select("run", "col_idx", F.col("n").alias("cs")))
    return Summary(columns.select("col_idx", "cnt"), picked, max(1, int(longest or 1)), int(d)), domain


def neighbour(incidence: DataFrame, unit) -> DataFrame:
    """The database without one individual."""
    return incidence.filter(F.col("unit_id") != F.lit(unit))


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cells in one of two databases only (symmetric difference)."""
    a, b = a.select("unit_id", "col_id"), b.select("unit_id", "col_id")
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def dataset_profile(incidence: DataFrame, domain: DataFrame, units: DataFrame) -> DataFrame:
    """n_rows, n_cols, delta1, avg_count, n_groups at group size delta1."""
    counts = column_counts(incidence, domain).agg(F.count(F.lit(1)).alias("n_cols"), F.sum("cnt").alias("ones"))
    rows = units.agg(F.count(F.lit(1)).alias("n_rows"))
    all_ = rows.join(counts).join(sensitivity_l1(incidence))
    return all_.select("n_rows", "n_cols", "delta1", F.round(F.col("ones") / F.col("n_cols"), 6).alias("avg_count"), F.floor(F.col("n_cols") / F.col("delta1")).cast("long").alias("n_groups"))


def one_pass(incidence: DataFrame, key: str = "42", run: int = 1) -> DataFrame:
    """A row per cell with its unit's length and whether the cell is the unit's sampled one, by one shuffle by unit.

    A unit's cells are one array here, so rows must be bounded; releases use `summarise`, which needs no such bound.
    """
    drawn = incidence.withColumn("_u", keyed_uniform(key, "colpick", F.lit(run), F.col("unit_id"), F.col("col_id")))
    per = drawn.groupBy("unit_id").agg(F.array_sort(F.collect_set(F.struct("_u", "col_id"))).alias("_cells"))
    out = per.select("unit_id", F.size("_cells").alias("n_cols"), F.posexplode("_cells").alias("_at", "_cell"))
    return out.select("unit_id", F.col("_cell.col_id").alias("col_id"), "n_cols", (F.col("_at") == 0).alias("sampled"))
