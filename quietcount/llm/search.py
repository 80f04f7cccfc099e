"""Exact top-k inner-product search by an impact-ordered index, processed score at a time.

A block of vectors keeps postings: for every level of quantised impact (magnitude; levels halve from the largest down)
and every dimension, the rows whose component lies in that level, with its value.  Queries add segments to their
accumulators from the largest impact down.  What a row still lacks is bounded by the query's norm times the norm of
the row's components in the levels to come, and by the next level's impact times the sum of the query's magnitudes.
As soon as those bounds prove that all but a few rows stay below the k-th best, the rest of the postings is left unread
and the few are scored exactly from the stored vectors.  Where no bound can help, all postings are read, which is exact too.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Inner products beyond this are not exact in a double.
MOST = 2.0**53


def _matrix(column: pd.Series, width: int) -> np.ndarray:
    out = np.zeros((len(column), width), dtype=np.float64)
    for i, v in enumerate(column):
        out[i, : len(v)] = v
    return out


class ImpactIndex:
    """Vectors of one block as postings by impact level and dimension."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, levels: int = 10):
        self.ids, self.vectors = ids, vectors
        size = np.abs(vectors)
        self.top = float(size.max(initial=0.0))
        edges = [*(self.top * 0.5**level for level in range(levels)), 0.0]
        #: For each level: the largest impact after it, the norms of what rows have after it, and its postings.
        self.segments: list[tuple[float, np.ndarray, list[tuple[int, np.ndarray, np.ndarray]]]] = []
        for high, low in zip(edges[:-1], edges[1:], strict=True):
            inside = (size <= high) & (size > low)
            postings = [(int(j), rows, vectors[rows, j]) for j in np.flatnonzero(inside.any(axis=0)) for rows in (np.flatnonzero(inside[:, j]),)]
            if postings:
                after = np.where(size <= low, vectors, 0.0)
                self.segments.append((low, np.sqrt((after * after).sum(axis=1)), postings))

    def search(self, query_ids: np.ndarray, queries: np.ndarray, k: int, few: int = 64) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
        """For each query, exact scores and places of its best k rows (own id left out; of equal scores the smaller id
        comes first), and how many segments were read."""
        n, m = len(self.ids), len(queries)
        reach, norm = np.abs(queries).sum(axis=1), np.sqrt((queries * queries).sum(axis=1))
        if self.top * reach.max(initial=0.0) >= MOST:
            raise ValueError("components are too large for exact inner products")
        own = self.ids[None, :] == query_ids[:, None]
        sums = np.where(own, -np.inf, 0.0)
        waiting, read = np.arange(m), np.zeros(m, dtype=int)
        possible: dict[int, np.ndarray] = {}
        for low, after, postings in self.segments:
            added = np.zeros((len(waiting), n))
            for j, rows, values in postings:
                added[:, rows] += queries[waiting, j][:, None] * values[None, :]
            sums[waiting] += added
            read[waiting] += 1
            if n <= k:
                continue
            slack = np.minimum(norm[waiting, None] * after[None, :] * (1 + 1e-9), (reach[waiting] * low)[:, None])
            kth = np.partition(sums[waiting] - slack, n - k, axis=1)[:, n - k]
            maybe = sums[waiting] + slack >= kth[:, None]
            done = maybe.sum(axis=1) <= max(few, k)
            for row in np.flatnonzero(done):
                possible[int(waiting[row])] = np.flatnonzero(maybe[row])
            waiting = waiting[~done]
            if not len(waiting):
                break
        found = []
        for q in range(m):
            at = possible.get(q)
            if at is None:
                kth = np.partition(sums[q], n - k)[n - k] if n > k else -np.inf
                at = np.flatnonzero(sums[q] >= kth)
            at = at[~own[q, at]]
            exact = self.vectors[at].astype(np.int64) @ queries[q].astype(np.int64)
            best = np.lexsort((self.ids[at], -exact))[:k]
            found.append((exact[best], at[best]))
        return found, read


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, block_rows: int = 8192, query_rows: int = 50_000) -> DataFrame:
    """(vec_id, v) frames -> query_id, rank, vec_id, score.

    Rows whose id or vector is null are left out.  Vectors of unequal length meet as if padded by zeros; a query with
    fewer than k other rows gets them all; an empty table gives no rows.  Equal scores rank by vec_id, then by vector.
    Every row of a repeated query id is a query of its own (its lists come one after the other under that id), and
    no row with a query's id is its answer; repeated candidates each take a rank.  Inner products that could pass 53
    bits raise an error.  Other columns are ignored.

    Each block of vectors is indexed once for `query_rows` queries, which are sent to it; only beyond that many queries
    are blocks copied.
    """
    vectors, queries = (x.filter(F.col("vec_id").isNotNull() & F.col("v").isNotNull()).select("vec_id", "v") for x in (vectors, queries))
    n, m = vectors.count(), queries.count()
    v_blocks, q_blocks = max(1, -(-n // block_rows)), max(1, -(-m // query_rows))
    part = lambda count: F.pmod(F.xxhash64("vec_id", "v"), F.lit(count)).cast("long")
    every = lambda count: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(count - 1).cast("long")))
    numbered = queries.withColumn("no", F.row_number().over(W.partitionBy("vec_id").orderBy("v")))
    left = vectors.select(part(v_blocks).alias("vb"), every(q_blocks).alias("qb"), "vec_id", "v")
    right = numbered.select(every(v_blocks).alias("vb"), part(q_blocks).alias("qb"), "vec_id", "no", "v")

    def block(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        out = {"query_id": [], "no": [], "vec_id": [], "score": []}
        if len(a) and len(b):
            a, b = a.sort_values("vec_id", kind="stable"), b.sort_values(["vec_id", "no"])
            width = max(max(map(len, a["v"])), max(map(len, b["v"])), 1)
            index = ImpactIndex(a["vec_id"].to_numpy(), _matrix(a["v"], width))
            ids, no = b["vec_id"].to_numpy(), b["no"].to_numpy()
            for start in range(0, len(ids), 128):
                part = slice(start, start + 128)
                found, _ = index.search(ids[part], _matrix(b["v"].iloc[part], width), k)
                for qid, number, (scores, at) in zip(ids[part], no[part], found, strict=True):
                    out["query_id"].append(np.full(len(at), qid))
                    out["no"].append(np.full(len(at), number))
                    out["vec_id"].append(index.ids[at])
                    out["score"].append(scores)
        return pd.DataFrame({c: np.concatenate(x).astype("int64") if x else np.zeros(0, dtype="int64") for c, x in out.items()})

    best = left.groupBy("vb", "qb").cogroup(right.groupBy("vb", "qb")).applyInPandas(block, "query_id long, no long, vec_id long, score long")
    order = W.partitionBy("query_id", "no").orderBy(F.col("score").desc(), "vec_id")
    ranked = best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def integer_vectors(embeddings: DataFrame, scale: int = 256) -> DataFrame:
    """vec_id, v: floor(scale * x) of vectors without null or non-finite parts."""
    bad = F.exists("embedding", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    whole = F.transform("embedding", lambda x: F.floor(x.cast("double") * scale).cast("long"))
    return embeddings.filter(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).filter(~bad).select(F.col("vec_id").cast("long").alias("vec_id"), whole.alias("v"))


def op9_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = integer_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    return top_k(vectors, vectors.filter(F.col("vec_id") % 50 == 0))


OP9_SQL = """
WITH v AS (
  SELECT vec_id, [floor(256 * x::DOUBLE) for x in embedding] AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len([x for x in embedding if x IS NULL OR NOT isfinite(x)]) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= 5
"""
