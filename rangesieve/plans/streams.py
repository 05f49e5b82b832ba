"""Streaming queries: each plays a table as a stream to its end and returns what the sink holds."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import hashing as H
from ..sources.planted import CONFIG_A
from ..sources.tables import committed, load, scratch_dir
from ..spec import FilterSpec
from ..streaming import dedup as D
from ..streaming.discover import MicroBatchMotifs
from ..streaming.feed import Feed, in_slices
from .core import BASE_A, EV_KEY, _orders, dedup_sql, ev_key, lanes_sql, md5_sql

QUERIES: dict = {}
SQL: dict = {}
SLICES = 4


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


EVENT = FilterSpec(k=6, slot_bits=12, record_bits=60)
EVENT_SQL = dedup_sql(
    lanes_sql("l", "e", "event_id", EVENT, lambda p: f"(bits >> {p}) & 1 = 1"), "event_id", EVENT.need,
    f"e AS (SELECT event_id, {md5_sql(EV_KEY)} AS bits FROM events), ",
)


def _events(spark, d):
    return load(spark, d, "events").select("event_id", "user_id", "event_type", "props", F.col("ts").cast("timestamp").alias("ts"))


def _slots(rows):
    bits = rows.select("event_id", H.md5_int(ev_key()).alias("bits"))
    return bits.select("event_id", H.sampled_slots(EVENT, H.long_bit("bits")).alias("slots"))


@query(EVENT_SQL)
def q_stream_dedup(spark, d):
    """Micro-batches with marks in versioned folders; equals the batch method in the same order."""
    events = _events(spark, d)
    feed, sieve = Feed(spark, events.schema), D.MicroBatchDedup(spark, "event_id", "event_id", EVENT.need, compact_every=2)
    feed.play(in_slices(events, F.col("event_id"), SLICES), lambda s: _slots(s).writeStream.foreachBatch(sieve))
    return sieve.verdicts(spark)


@query(EVENT_SQL)
def q_stream_lane_state(spark, d):
    """The same with lane bitmaps as keyed streaming state."""
    events, out = _events(spark, d), scratch_dir(spark, "lane-hits")
    feed = Feed(spark, events.schema)
    feed.play(
        in_slices(events, F.col("event_id"), SLICES),
        lambda s: D.lane_hits(_slots(s).withColumn("o", F.col("event_id")), "event_id", "o").writeStream.format("parquet").option("path", out),
    )
    hits = spark.read.parquet(out).groupBy("event_id").agg(F.sum("hit").cast("int").alias("hits"))
    return hits.withColumn("redundant", F.col("hits") >= EVENT.need)


@query("SELECT DISTINCT user_id, event_type, props FROM events")
def q_stream_exact(spark, d):
    """Baseline: one row for each key, with the keys as state."""
    events, out = _events(spark, d), scratch_dir(spark, "stream-exact")
    keys = ["user_id", "event_type", "props"]
    Feed(spark, events.schema).play(
        in_slices(events, F.col("event_id"), SLICES),
        lambda s: D.exact_stream(s, keys).select(keys).writeStream.format("parquet").option("path", out),
    )
    return spark.read.parquet(out)


@query(
    "WITH b AS (SELECT min(epoch_us(ts)) AS lo, max(epoch_us(ts)) AS hi FROM events), "
    f"s AS (SELECT ts, epoch_us(ts) >= lo + (hi - lo + 1) * 1 // {SLICES} AND epoch_us(ts) < lo + (hi - lo + 1) * 2 // {SLICES} AS held FROM events, b), "
    "w AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM s WHERE NOT held), "
    "t AS (SELECT date_trunc('day', ts) AS day, CASE WHEN held AND date_trunc('day', ts) + INTERVAL 1 DAY <= mark THEN 1 ELSE 0 END AS late FROM s, w) "
    "SELECT CAST(CAST(day AS DATE) AS VARCHAR) AS day, count(*) AS n, CAST(sum(late) AS BIGINT) AS n_late FROM t GROUP BY 1"
)
def q_stream_late(spark, d):
    """Rows of each day, and those left out because their slice landed last, behind the watermark."""
    events, out = _events(spark, d), scratch_dir(spark, "stream-late")
    slices = in_slices(events, F.unix_micros("ts"), SLICES)
    if len(slices) == SLICES:
        slices = [slices[0], *slices[2:], slices[1]]

    def keep(batch, number):
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    Feed(spark, events.schema).play(
        slices, lambda s: D.windowed_counts(s, "ts", "1 hour", "1 day").writeStream.outputMode("update").foreachBatch(keep)
    )
    # an update replaces the count of a window, so the largest one is the last
    counted = spark.read.schema("start timestamp, n long").parquet(f"{out}/*").groupBy("start").agg(F.max("n").alias("counted"))
    every = events.groupBy(F.date_trunc("day", "ts").alias("start")).agg(F.count("*").alias("n"))
    return every.join(counted, "start", "left").select(
        F.col("start").cast("date").cast("string").alias("day"), "n", (F.col("n") - F.coalesce("counted", F.lit(0))).alias("n_late")
    )


@query()
def q_stream_motifs(spark, d):
    """Range motifs from a cold start, one micro-batch for each slice of the orders."""
    rows = _orders(spark, d, CONFIG_A, BASE_A).select("record_id", F.col("record_id").cast("long").alias("o"), "slots")
    rows = committed(rows, "planted")
    feed, sieve = Feed(spark, rows.schema), MicroBatchMotifs(spark, BASE_A)
    feed.play(in_slices(rows, F.col("o"), SLICES), lambda s: s.writeStream.foreachBatch(sieve))
    return sieve.answers(spark)


@query("SELECT e.event_id, c.c_custkey IS NOT NULL AS known, c.c_nationkey FROM events e LEFT JOIN customer c ON e.user_id = c.c_custkey")
def q_stream_static_probe(spark, d):
    """A stream of events against a static table."""
    events, out = _events(spark, d), scratch_dir(spark, "stream-static")
    static = load(spark, d, "customer").select("c_custkey", "c_nationkey")
    Feed(spark, events.schema).play(
        in_slices(events, F.col("event_id"), SLICES),
        lambda s: s.join(static, s["user_id"] == static["c_custkey"], "left")
        .select("event_id", F.col("c_custkey").isNotNull().alias("known"), "c_nationkey").writeStream.format("parquet").option("path", out),
    )
    return spark.read.parquet(out)
