"""Sharding by Karmarkar-Karp differencing, in levels.

Documents with equal texts form an indivisible group.  Groups are dealt into blocks of bounded size; each block is
differenced down to one partial partition with as many bins as there are shards.  Partial partitions of blocks are
differenced again, a bounded number at a time, until one is left, so no task and never the driver sees all groups.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.llm.common import pinned, read_documents, signed_crc


def difference(sums: np.ndarray) -> np.ndarray:
    """Combine partial partitions (one row of bin sums each) into one; returns the final bin of each row's bins.

    The two rows of largest spread are merged, lightest bins of one onto heaviest of the other, until one row remains.
    """
    n, k = sums.shape
    if n == 0:
        return np.zeros((0, k), dtype=np.int64)
    live = {i: sums[i].astype(np.int64) for i in range(n)}
    heap = [(-int(v.max() - v.min()), i) for i, v in live.items()]
    heapq.heapify(heap)
    merges = []
    fresh = n
    while len(heap) > 1:
        _, a = heapq.heappop(heap)
        _, b = heapq.heappop(heap)
        up = np.argsort(live[a], kind="stable")
        down = np.argsort(-live[b], kind="stable")
        both = live.pop(a)[up] + live.pop(b)[down]
        live[fresh] = both
        heapq.heappush(heap, (-int(both.max() - both.min()), fresh))
        merges.append((a, b, up.astype(np.uint16), down.astype(np.uint16)))
        fresh += 1
    names = {fresh - 1: np.arange(k)}
    for node, (a, b, up, down) in zip(range(fresh - 1, n - 1, -1), reversed(merges), strict=True):
        own = names.pop(node)
        for child, order in ((a, up), (b, down)):
            names[child] = np.empty(k, dtype=np.int64)
            names[child][order] = own
    return np.stack([names[i] for i in range(n)])


def shard_groups(groups: DataFrame, shards: int, block_groups: int = 8192, fan_in: int = 256) -> DataFrame:
    """(key binary, bytes long) -> (key, shard).  Equal input gives equal output, whatever the partitioning."""
    n = groups.count()
    blocks = max(1, -(-n // block_groups))

    def in_block(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("key", ignore_index=True)
        sums = np.zeros((len(pdf), shards), dtype=np.int64)
        sums[:, -1] = pdf["bytes"]
        return pdf.assign(bin=difference(sums)[:, -1].astype("int32"))

    dealt = groups.select("key", "bytes", F.pmod(F.xxhash64("key"), F.lit(blocks)).cast("long").alias("block"))
    binned = pinned(dealt.groupBy("block").applyInPandas(in_block, "key binary, bytes long, block long, bin int"))
    sums = binned.groupBy("block", "bin").agg(F.sum("bytes").alias("bytes"))
    path = None
    while path is None or blocks > 1:
        uppers = max(1, -(-blocks // fan_in))

        def across(pdf: pd.DataFrame) -> pd.DataFrame:
            upper = pdf["upper"].iloc[0]
            names = np.unique(pdf["block"])
            table = np.zeros((len(names), shards), dtype=np.int64)
            table[np.searchsorted(names, pdf["block"]), pdf["bin"]] = pdf["bytes"]
            final = difference(table)
            return pd.DataFrame({"block": np.repeat(names, shards), "bin": np.tile(np.arange(shards, dtype="int32"), len(names)), "upper": upper, "to_bin": final.ravel().astype("int32"), "bytes": table.ravel()})

        step = pinned(sums.withColumn("upper", F.pmod(F.col("block"), F.lit(uppers))).groupBy("upper").applyInPandas(across, "block long, bin int, upper long, to_bin int, bytes long"))
        lift = step.select("block", "bin", "upper", "to_bin")
        path = lift if path is None else path.join(lift.toDF("upper", "to_bin", "next", "next_bin"), ["upper", "to_bin"]).select("block", "bin", F.col("next").alias("upper"), F.col("next_bin").alias("to_bin"))
        sums = step.groupBy(F.col("upper").alias("block"), F.col("to_bin").alias("bin")).agg(F.sum("bytes").alias("bytes"))
        blocks = uppers
    return binned.join(path, ["block", "bin"]).select("key", F.col("to_bin").alias("shard"))


def shard_by_bytes(docs: DataFrame, shards: int = 40, slot_rows: int = 20_000, hot_share: int = 512, **levels) -> DataFrame:
    """Every row's shard and gapless slot under the law `bytes`.

    A null text has no bytes and forms one group with other null texts; a very long text is a group like any other; an
    empty table gives no rows; repeated rows each take a slot; other columns are ignored.  A group with more than 1/`hot_share` of all rows is joined by broadcast (there can be no more
    than `hot_share` of them), so that no task gathers its rows; all other groups are joined by shuffle.
    """
    key = F.coalesce(F.unhex(F.sha2("text", 256)), F.lit(b""))
    size = (F.coalesce(F.octet_length("text"), F.lit(0)) + 16).cast("long")
    rows = pinned(docs.select("doc_id", size.alias("size"), signed_crc(F.col("text")).alias("text_crc32"), key.alias("key")))
    groups = pinned(rows.groupBy("key").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n")))
    n = groups.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    placed = shard_groups(groups, shards, **levels)
    hot = groups.filter(F.col("n") > max(1, n // hot_share)).select("key")
    hot_placed = F.broadcast(placed.join(F.broadcast(hot), "key", "left_semi"))
    cold = rows.join(F.broadcast(hot), "key", "left_anti").join(placed, "key")
    out = rows.join(hot_placed, "key").unionByName(cold).select("doc_id", "size", "text_crc32", "shard")
    buckets = max(1, -(-n // (shards * slot_rows)))
    out = pinned(out.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "size", "text_crc32"), F.lit(buckets)).cast("long")))
    counts = out.groupBy("shard", "bucket").agg(F.count(F.lit(1)).alias("in_bucket"))
    before = W.partitionBy("shard").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    offsets = counts.select("shard", "bucket", F.coalesce(F.sum("in_bucket").over(before), F.lit(0)).alias("offset"))
    own = F.row_number().over(W.partitionBy("shard", "bucket").orderBy("doc_id", "size", "text_crc32"))
    out = out.join(offsets, ["shard", "bucket"]).withColumn("slot", F.col("offset") + own - 1)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def op5_karmarkar_karp_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_by_bytes(read_documents(spark, sf_dir))
