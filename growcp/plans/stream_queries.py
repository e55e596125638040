"""Queries that run streams over what is there; their SQL is the batch equivalent."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from growcp.operators import decompose, snapshots, tensor
from growcp.plans import sql_text as q
from growcp.plans.registry import query
from growcp.plans.tensor_queries import SHAPE, integer_factor
from growcp.session import staging_root
from growcp.sources import workloads as w
from growcp.sources.formats import FactorStore, schema
from growcp.streaming import streams

def rows_():
    return F.count(F.lit(1))


def _events(spark, d):
    return streams.read_events(spark, f"{d}/events.parquet")


@query("stream_file_replay", "SELECT event_id, user_id, event_type FROM events")
def stream_file_replay(spark, d):
    return streams.drain(_events(spark, d).select("event_id", "user_id", "event_type"))


@query("stream_tumbling", f"SELECT {q.HOUR} AS hour_no, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, d):
    hours = _events(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "event_type").agg(rows_().alias("n"))
    return streams.drain(hours, "complete").select(streams.hour_index("window.start", w.EVENTS_FROM).alias("hour_no"), "event_type", "n")


@query("stream_sliding", "SELECT s AS started, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) GROUP BY 1")
def stream_sliding(spark, d):
    days = _events(spark, d).groupBy(F.window("ts", "2 days", "1 day")).agg(rows_().alias("n"))
    return streams.drain(days, "complete").select(F.col("window.start").alias("started"), "n")


@query(
    "stream_session",
    """WITH o AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    n AS (SELECT user_id, sum(opens) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT user_id, n, count(*) AS sessions FROM (SELECT user_id, k, count(*) AS n FROM n GROUP BY 1, 2) GROUP BY 1, 2""",
)
def stream_session(spark, d):
    own = _events(spark, d).withWatermark("ts", "1 day").groupBy(F.session_window("ts", "6 hours"), "user_id").agg(rows_().alias("n"))
    return streams.drain(own, "complete").groupBy("user_id", "n").agg(rows_().alias("sessions"))


@query("stream_dedup", "SELECT DISTINCT event_id FROM events")
def stream_dedup(spark, d):
    twice = _events(spark, d).unionByName(_events(spark, d)).withWatermark("ts", "60 days")
    return streams.drain(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


@query("stream_slice_state", "SELECT user_id, count(*) AS nnz FROM events GROUP BY 1")
def stream_slice_state(spark, d):
    return streams.drain(_events(spark, d).groupBy("user_id").agg(rows_().alias("nnz")), "complete")


@query("stream_slice_counter", 'SELECT user_id AS "slice", count(*) AS nnz FROM events GROUP BY 1')
def stream_slice_counter(spark, d):
    return streams.drain(streams.slice_counters(_events(spark, d), "user_id"), "update", store=streams.STATE_STORE).groupBy("slice").agg(F.max("nnz").alias("nnz"))


@query("stream_late_side", f"SELECT late, count(*) AS n FROM (SELECT user_id < 40 AND {q.HOUR} < 360 AS late FROM (SELECT DISTINCT user_id, date_trunc('hour', ts) AS ts FROM events)) GROUP BY 1")
def stream_late_side(spark, d):
    counts = []

    def each(batch, number):
        coo = tensor.from_table(batch, [F.col("user_id"), streams.hour_index("ts", w.EVENTS_FROM)], F.lit(1), "count")
        fresh, late = streams.split_late(coo, (40, 360))
        counts.extend([(False, fresh.count()), (True, late.count())])

    streams.drain(_events(spark, d), each=each)
    return spark.createDataFrame(counts, "late boolean, n long").groupBy("late").agg(F.sum("n").alias("n")).where("n > 0")


@query("stream_score", f"SELECT event_type, sum({q.factor('user_id', 0, 1)}) AS score FROM events GROUP BY 1")
def stream_score(spark, d):
    last = w.table(spark, d, "events").agg(F.max("user_id")).first()[0]
    users = integer_factor(spark, 1, 0 if last is None else last + 1).select(F.col("idx").alias("user_id"), "f0")
    return streams.drain(_events(spark, d).join(users, "user_id", "left").select("event_type", "f0")).groupBy("event_type").agg(F.sum("f0").alias("score"))


@query("stream_interval_join", "SELECT a.event_id AS view_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def stream_interval_join(spark, d):
    seen = _events(spark, d).where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("viewer"), F.col("ts").alias("seen")).withWatermark("seen", "60 days")
    bought = _events(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("buyer"), F.col("ts").alias("bought")).withWatermark("bought", "60 days")
    near = F.expr("viewer = buyer AND bought >= seen AND bought <= seen + INTERVAL 6 HOURS")
    return streams.drain(seen.join(bought, near).select("view_id", "purchase_id"))


@query("stream_incremental_cp")
def stream_incremental_cp(spark, d):
    """Growth steps of the market tensor as micro-batches; the last version's rows, as the batch sequence gives them."""
    root = streams.replay_by_box(spark, w.market(spark, d), SHAPE, (0.75, 0.9, 1.0))
    store = FactorStore(spark, f"{staging_root(spark)}/growcp-{uuid.uuid4().hex}/factors")
    shapes = [snapshots.cuts(SHAPE, f) for f in (0.75, 0.9, 1.0)]
    seen: list[int] = []

    def shape_of(_):
        seen.append(1)
        return shapes[len(seen) - 1]

    step = streams.IncrementalStream(store, decompose.IncrementalCP(rank=3, max_iter=3, parts=3), [F.col(f"i{n}") for n in (1, 2, 3)], F.col("v"), shape_of)
    streams.drain(spark.readStream.schema(schema(3)).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(root), each=step)
    return store.load(2).rows(spark)
