"""Releases of event streams, window by window (an extension: the reference publishes once).

Every window's counts by event type are one release of that window's cells, in which a user contributes at most `cap`
types.  All types are released for every window from the first one on, touched or not, so that the presence of a row
tells nothing.  Windows hold different cells but the same users, so budgets add up over windows; sliding windows also
share cells, which the sum covers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from quietcount.functions.keyed import keyed_laplace, keyed_uniform
from quietcount.operators.budget import Ledger, release_key

#: The public universe of event types.
TYPES = ["click", "error", "purchase", "signup", "view"]


def _day(ts: str = "ts"):
    return F.datediff(F.col(ts), F.lit("1970-01-01").cast("date"))


def _bounded(cells: DataFrame, at: str, name: Column, cap: int, key: str) -> DataFrame:
    """At most `cap` keyed-random types of each user in each window."""
    drawn = cells.withColumn("u", keyed_uniform(key, "cap", name, F.col("user_id"), F.col("event_type")))
    return drawn.withColumn("r", F.row_number().over(W.partitionBy(at, "user_id").orderBy("u", "event_type"))).filter(F.col("r") <= cap)


def _released(bounded: DataFrame, at: str, every: DataFrame, name: Column, scale: float, key: str) -> DataFrame:
    """Noisy counts of all types for every window of `every`."""
    counts = bounded.groupBy(at, "event_type").agg(F.count(F.lit(1)).alias("cnt"))
    types = every.select(at, F.explode(F.array(*[F.lit(t) for t in TYPES])).alias("event_type"))
    noise = keyed_laplace(key, "window", scale, name, F.col("event_type"))
    return types.join(counts, [at, "event_type"], "left").select(at, "event_type", (F.coalesce("cnt", F.lit(0)) + noise).alias("released"))


def batch_release(events: DataFrame, cap: int, eps: float, key: str = "42") -> DataFrame:
    """The daily release of a finished stream, as a batch."""
    cells = events.select(_day().alias("day"), "user_id", "event_type").filter(F.col("event_type").isin(TYPES)).dropDuplicates(["day", "user_id", "event_type"])
    ends = events.agg(F.min(_day()).alias("a"), F.max(_day()).alias("b"))
    days = ends.filter("a IS NOT NULL").select(F.explode(F.sequence("a", "b")).alias("day"))
    return _released(_bounded(cells, "day", F.col("day"), cap, key), "day", days, F.col("day"), cap / eps, key)


_DAYS = "SELECT DISTINCT date_diff('day', DATE '1970-01-01', ts::DATE)::INTEGER AS day, user_id, event_type FROM events WHERE list_contains({types}, event_type)"
#: Session starts carried to each event: a new session starts when nothing came for the gap.
_SESSIONS = """SELECT DISTINCT date_diff('day', DATE '1970-01-01', first_ts::DATE)::INTEGER AS day, user_id, event_type FROM (
  SELECT user_id, event_type, min(ts) OVER (PARTITION BY user_id, no) AS first_ts FROM (
    SELECT *, sum(is_new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS no FROM (
      SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS is_new
      FROM events WHERE list_contains({types}, event_type))))"""


def batch_sql(cap: int, eps: float, sessions: bool = False) -> str:
    from quietcount.plans.oracle import laplace, uniform

    return f"""WITH cells AS ({(_SESSIONS if sessions else _DAYS).format(types=TYPES)}),
      kept AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY day, user_id ORDER BY {uniform('cap', 'day', 'user_id', 'event_type')}, event_type) AS r FROM cells) WHERE r <= {cap}),
      days AS (SELECT unnest(range(a, b + 1))::INTEGER AS day FROM (SELECT min(day) AS a, max(day) AS b FROM (SELECT ts::DATE AS d, date_diff('day', DATE '1970-01-01', ts::DATE)::INTEGER AS day FROM events))),
      cnt AS (SELECT d.day, t.event_type, count(k.user_id) AS cnt FROM days d CROSS JOIN (SELECT unnest({TYPES!r}) AS event_type) t
        LEFT JOIN kept k ON k.day = d.day AND k.event_type = t.event_type GROUP BY ALL)
      SELECT day, event_type, round(cnt + {laplace(f'{cap} / {eps!r}', 'window', 'day', 'event_type')}, 4) + 0.0 AS released FROM cnt"""


def session_release(events: DataFrame, cap: int, eps: float, gap: str = "6 hours", key: str = "42") -> DataFrame:
    """Releases of finished sessions by the day they start: users who touch a type in such a session, for all types."""
    span = F.session_window(F.col("ts").cast("timestamp"), gap)
    sessions = events.filter(F.col("event_type").isin(TYPES)).groupBy(span.alias("span"), "user_id").agg(F.collect_set("event_type").alias("types"))
    cells = sessions.select(_day("span.start").alias("day"), "user_id", F.explode("types").alias("event_type")).dropDuplicates(["day", "user_id", "event_type"])
    ends = events.agg(F.min(_day()).alias("a"), F.max(_day()).alias("b"))
    days = ends.filter("a IS NOT NULL").select(F.explode(F.sequence("a", "b")).alias("day"))
    return _released(_bounded(cells, "day", F.col("day"), cap, key), "day", days, F.col("day"), cap / eps, key)


def windowed_release(events: DataFrame, path: str, checkpoint: str, cap: int, eps: float, *, secret: str, ledger: Ledger, dataset: str = "events", width_s: int = 86_400, slide_s: int | None = None, late: str = "2 hours") -> StreamingQuery:
    """A stream of releases: late rows are dropped by the watermark, repeats count once, and each closed window is
    bounded, noised and written once, at `eps` a window.  Collecting a user's types is bounded by the number of types.

    Windows tumble, or slide by `slide_s` seconds.  All of a window's rows close together, so it is published once.
    Noise is keyed by window and type, so a batch that is tried again writes the same values to the same place
    (path/batch=number), and its windows are charged once.  Windows that no event touches are filled in when the next
    one closes.
    """
    step = slide_s or width_s
    seen = events.withColumn("ts", F.col("ts").cast("timestamp")).filter(F.col("event_type").isin(TYPES)).withWatermark("ts", late)
    span = F.window("ts", f"{width_s} seconds", f"{step} seconds")
    per_user = seen.groupBy(span.alias("span"), "user_id").agg(F.collect_set("event_type").alias("types"))
    key = release_key(secret, dataset, "user_id", "stream", cap, eps, width_s, step)

    def publish(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        tall = batch.select(F.unix_timestamp("span.start").alias("start"), "user_id", F.explode("types").alias("event_type")).persist()
        first, last = tall.agg(F.min("start"), F.max("start")).first()
        if last is not None:
            place = spark._jvm.org.apache.hadoop.fs.Path(path)
            if place.getFileSystem(spark._jsc.hadoopConfiguration()).exists(place):
                old = spark.read.option("basePath", path).parquet(path).filter(F.col("batch") != number).agg(F.max("start")).first()[0]
                first = first if old is None else old + step
            windows = spark.range(first, last + 1, step).select(F.col("id").alias("start"))
            for begin in range(first, last + 1, step):
                if not any(e[1] == dataset and e[3] == f"window {begin}" for e in ledger.entries):
                    ledger.record(dataset, "user_id", f"window {begin}", eps, 0.0, cap, "enforced")
            out = _released(_bounded(tall, "start", F.col("start"), cap, key), "start", windows, F.col("start"), cap / eps, key)
            out.write.mode("overwrite").parquet(f"{path}/batch={number}")
        tall.unpersist()

    return per_user.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(publish).start()
