"""Mixing sources to target weights, with DataFrame functions only.

Each document gets a hash-random key.  Within its source, documents are taken in key order: whole epochs first, then
the part of one more epoch that reaches the source's budget exactly.  The order is never sorted by one task: equal
widths of the key's range make buckets of nearly equal row counts, sums of buckets give each bucket's offset, and a
running sum inside the bucket gives the rest of the prefix sum.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from quietcount.llm.common import fresh, pinned, read_documents, word_count

_KEYS = 1 << 32


def _key(doc_id: Column) -> Column:
    return F.md5(F.coalesce(doc_id.cast("string"), F.lit("")))


def source_targets(sized: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most_epochs: int = 3) -> DataFrame:
    """One row per source: rank (by code point, null last), rows, source_size, target, epochs, rest.

    Targets are the total shared by weight, where none exceeds `most_epochs` times its source's size.  The level that
    resharing converges to is found in one pass: sources sorted by cap per weight are full exactly as long as the
    level left for the others lies above their own cap per weight.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_rows"))
    ranked = per.withColumn("rank", F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())))
    cycle = F.array(*[F.lit(int(w)) for w in weights])
    ranked = ranked.withColumn("weight", F.element_at(cycle, ((F.col("rank") - 1) % len(weights) + 1).cast("int")).cast("long"))
    ranked = ranked.withColumn("cap", F.col("source_size") * most_epochs)
    order = W.orderBy(F.col("cap") / F.col("weight"), "rank").rowsBetween(W.unboundedPreceding, -1)
    every = W.partitionBy()
    level = ranked.select(
        "*",
        F.sum("source_size").over(every).alias("total"),
        F.sum("weight").over(every).alias("all_weight"),
        F.coalesce(F.sum("cap").over(order), F.lit(0)).alias("cap_before"),
        F.coalesce(F.sum("weight").over(order), F.lit(0)).alias("weight_before"),
    ).withColumn("full", F.col("total") - F.col("cap_before") > F.col("cap") / F.col("weight") * (F.col("all_weight") - F.col("weight_before")))
    level = level.select(
        "*",
        F.sum(F.when(F.col("full"), F.col("cap")).otherwise(0)).over(every).alias("cap_full"),
        F.sum(F.when(F.col("full"), F.col("weight")).otherwise(0)).over(every).alias("weight_full"),
    )
    share = (F.col("total") - F.col("cap_full")).cast("double") / (F.col("all_weight") - F.col("weight_full")).cast("double")
    target = F.when(F.col("full"), F.col("cap").cast("double")).otherwise(F.col("weight").cast("double") * share)
    level = level.withColumn("target", target).withColumn("budget", F.floor(F.col("target") + 0.5).cast("long"))
    epochs = F.when(F.col("source_size") > 0, F.expr("budget div source_size")).otherwise(F.lit(0)).cast("long")
    level = level.withColumn("epochs", epochs).withColumn("rest", F.col("budget") - F.col("epochs") * F.col("source_size"))
    return level.select("source", "rank", "n_rows", "source_size", "target", "epochs", "rest")


def mix_sources(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most_epochs: int = 3, bucket_rows: int = 20_000, carry: Column | None = None) -> DataFrame:
    """doc_id, size, source_size, target, taken (and `carried`, a small column of the input, if asked for).

    Null texts have size 0 and take nothing, very long ones count all their words; null sources are one source, ranked
    last; an empty table gives no rows.  Rows with the same doc_id are told apart by size only, and equal ones are
    interchangeable.  Extra columns are ignored.  Only ids, sizes and what is carried are exchanged.
    """
    slim = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), *([carry.alias("carried")] if carry is not None else []))
    sized = rows = pinned(slim)
    targets = source_targets(sized, weights, most_epochs)

    def placed(frame: DataFrame) -> DataFrame:
        known = targets.select(F.col("source").alias("_source"), "rank", "n_rows", "source_size", "target", "epochs", "rest")
        frame = frame.join(known, F.col("source").eqNullSafe(F.col("_source"))).withColumn("key", _key(F.col("doc_id")))
        spread = F.ceil(F.col("n_rows") / F.lit(float(bucket_rows)))
        at = F.conv(F.substring("key", 1, 8), 16, 10).cast("double") / F.lit(float(_KEYS))
        return frame.withColumn("bucket", F.floor(at * spread).cast("long"))

    sums = placed(sized).groupBy("rank", "bucket").agg(F.sum("size").alias("in_bucket"))
    before = W.partitionBy("rank").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    offsets = sums.select(F.col("rank").alias("_rank"), F.col("bucket").alias("_bucket"), F.coalesce(F.sum("in_bucket").over(before), F.lit(0)).alias("offset"))
    laid = placed(rows)
    laid = laid.join(offsets, (F.col("rank") == F.col("_rank")) & (F.col("bucket") == F.col("_bucket")))
    inside = W.partitionBy("rank", "bucket").orderBy("key", "doc_id", "size").rowsBetween(W.unboundedPreceding, 0)
    ahead = F.col("offset") + F.sum("size").over(inside) - F.col("size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - ahead))
    out = laid.withColumn("taken", (F.col("epochs") * F.col("size") + part).cast("long"))
    return out.select("doc_id", "size", "source_size", "target", "taken", *(["carried"] if carry is not None else []))


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: each document as often as it is taken, its last part counting as a copy from one half upwards.

    Documents without words have no share of a word budget, so one copy of each stays.  Rows are known by two hashes
    over all their columns: the plan is made on those, and texts meet only the copies that they are due.  Rows that
    are alike in all columns give one row as often as all of them are taken.
    """
    one, two, copies, alike = fresh(docs, "key_one", "key_two", "copies", "alike")
    whole = [F.col(f"`{c}`") for c in docs.columns]
    keys = F.struct(F.xxhash64(F.lit(1), *whole).alias("one"), F.xxhash64(F.lit("two"), *reversed(whole)).alias("two"))
    plan = mix_sources(docs, carry=keys, **options)
    often = F.when(F.col("size") == 0, F.lit(1)).otherwise(F.floor((F.col("taken") * 2 + F.col("size")) / (F.col("size") * 2))).cast("int")
    due = plan.select(F.col("carried.one").alias(one), F.col("carried.two").alias(two), often.alias(copies))
    due = pinned(due.groupBy(one, two).agg(F.sum(copies).cast("int").alias(copies), F.count(F.lit(1)).alias(alike)).filter(F.col(copies) > 0))
    laid = docs.withColumn(one, keys["one"]).withColumn(two, keys["two"])
    single = laid.join(due.filter(F.col(alike) == 1), [one, two])
    many = due.filter(F.col(alike) > 1)
    repeated = laid.join(many.select(one, two), [one, two], "left_semi").dropDuplicates([one, two]).join(many, [one, two])
    laid = single.unionByName(repeated)
    return laid.withColumn(alike, F.explode(F.sequence(F.lit(1), F.col(copies)))).select(*whole)


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(read_documents(spark, sf_dir))


OP7_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents),
per AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (SELECT *, row_number() OVER (ORDER BY source ASC NULLS LAST) AS rank FROM per),
weighed AS (SELECT *, CASE (rank - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight, 3 * source_size AS cap FROM ranked),
before AS (
  SELECT *, sum(source_size) OVER () AS total, sum(weight) OVER () AS all_weight,
    coalesce(sum(cap) OVER o, 0) AS cap_before, coalesce(sum(weight) OVER o, 0) AS weight_before
  FROM weighed WINDOW o AS (ORDER BY cap::DOUBLE / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
filled AS (SELECT *, (total - cap_before)::DOUBLE > cap::DOUBLE / weight * (all_weight - weight_before)::DOUBLE AS is_full FROM before),
level AS (
  SELECT *, sum(CASE WHEN is_full THEN cap ELSE 0 END) OVER () AS cap_full, sum(CASE WHEN is_full THEN weight ELSE 0 END) OVER () AS weight_full
  FROM filled),
targets AS (
  SELECT source, source_size, CASE WHEN is_full THEN cap::DOUBLE
    ELSE weight::DOUBLE * ((total - cap_full)::DOUBLE / (all_weight - weight_full)::DOUBLE) END AS target FROM level),
budgets AS (SELECT *, floor(target + 0.5)::BIGINT AS budget FROM targets),
laid AS (
  SELECT s.doc_id, s.size, b.source_size, b.target,
    CASE WHEN b.source_size > 0 THEN b.budget // b.source_size ELSE 0 END AS epochs,
    CASE WHEN b.source_size > 0 THEN b.budget % b.source_size ELSE 0 END AS rest,
    sum(s.size) OVER (PARTITION BY s.source ORDER BY md5(s.doc_id::VARCHAR), s.doc_id, s.size ROWS UNBOUNDED PRECEDING) - s.size AS ahead
  FROM sized s JOIN budgets b ON s.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target,
  (epochs * size + greatest(0, least(size, rest - ahead)))::BIGINT AS taken
FROM laid
"""
