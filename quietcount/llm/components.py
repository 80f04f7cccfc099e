"""Connected components by alternating large-star and small-star steps, on edges that tasks have thinned to forests."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quietcount.llm.common import lean, pinned, unpin

#: A node with more than 1 / HUBS of all edges is a hub; there are 2 * HUBS of them at most.
HUBS = 512
#: So many edges are thinned at a time.
THINNED = 500_000


def _stars(u: np.ndarray, v: np.ndarray) -> pa.RecordBatch:
    """Edges from each node to the least one that it reaches by these edges."""
    nodes, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    top = list(range(len(nodes)))
    for a, b in zip(place[: len(u)].tolist(), place[len(u) :].tolist(), strict=True):
        while top[a] != a:
            top[a] = a = top[top[a]]
        while top[b] != b:
            top[b] = b = top[top[b]]
        if a < b:
            top[b] = a
        else:
            top[a] = b
    for i, t in enumerate(top):  # a node's top is no greater than itself, so it is final already
        top[i] = top[t]
    least = np.array(top, dtype=np.int64)
    moved = np.flatnonzero(least != np.arange(len(nodes)))
    return pa.RecordBatch.from_arrays([pa.array(nodes[moved]), pa.array(nodes[least[moved]])], ["u", "v"])


@lean
def _thinned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges of a task with the same components and no cycle among THINNED of them."""
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= THINNED:
            yield _stars(*(np.concatenate([b.column(i).to_numpy() for b in held]) for i in (0, 1)))
            held, n = [], 0
    if n:
        yield _stars(*(np.concatenate([b.column(i).to_numpy() for b in held]) for i in (0, 1)))


def _to_least(rows: DataFrame, least: DataFrame, total: int) -> DataFrame:
    """Rows (u, v) with their u's least neighbour m.  Rows of hubs meet it by broadcast, all others by shuffle."""
    spark = rows.sparkSession
    hubs = least.filter(F.col("n") > max(1, total // HUBS)).select("u", "m").collect()  # 2 * HUBS at most
    if not hubs:
        return rows.join(least.select("u", "m"), "u")
    known = F.broadcast(spark.createDataFrame(pa.table({"hub": [r["u"] for r in hubs], "hub_m": [r["m"] for r in hubs]})))
    marked = rows.join(known, F.col("u") == F.col("hub"), "left")
    # a hub's rows are dealt by v, and meet nothing
    dealt = marked.withColumn("key", F.when(F.col("hub").isNull(), F.col("u")).otherwise(F.col("v"))).withColumn("apart", F.col("hub").isNotNull())
    met = dealt.join(least.select(F.col("u").alias("key"), F.lit(False).alias("apart"), "m"), ["key", "apart"], "left")
    return met.select("u", "v", F.coalesce("hub_m", "m").alias("m"))


def _large_star(edges: DataFrame, total: int) -> DataFrame:
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count(F.lit(1)).alias("n"))
    return _to_least(both.filter(F.col("v") > F.col("u")), least, total).select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(edges: DataFrame, total: int) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n"))
    moved = _to_least(down, least, total).select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v")))


def _distinct(edges: DataFrame) -> DataFrame:
    """The edges, once each and without loops, pinned."""
    return pinned(edges.select("u", "v").filter("u <> v").distinct())


def _count(edges: DataFrame) -> tuple[int, bool]:
    """How many edges there are, and whether they all go from a node of one edge straight to its component's least one."""
    ends = edges.select(F.col("u").alias("x"), F.lit(1).alias("out"), F.lit(0).alias("into")).unionByName(edges.select(F.col("v").alias("x"), F.lit(0), F.lit(1)).toDF("x", "out", "into"))
    each = ends.groupBy("x").agg(F.sum("out").alias("out"), F.max("into").alias("into"))
    total, most = each.agg(F.sum("out"), F.max(F.col("out") + F.when(F.col("out") > 0, F.col("into")).otherwise(0))).first()
    return int(total or 0), int(most or 0) <= 1


def components(edges: DataFrame) -> DataFrame:
    """Edges (u long, v long) -> (node, component): every node with an edge, and the least node it reaches.

    Each task first thins the edges that it holds to stars.  Steps go on until all edges together are stars; their number
    grows with the square of the logarithm of the nodes at most.  Both halves of a step are written, so that no plan
    holds more than one of them.
    """
    edges = _distinct(edges.select("u", "v").filter("u <> v").mapInArrow(_thinned, "u long, v long"))
    total, done = _count(edges)
    while not done:
        large = _distinct(_large_star(edges, total))
        unpin(edges)
        edges = _distinct(_small_star(large, total))
        unpin(large)
        total, done = _count(edges)
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
        edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )
