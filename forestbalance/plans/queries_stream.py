"""Streams, run to their end over the events table and compared with the batch answer."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from forestbalance.config import RepartitionConfig
from forestbalance.plans.registry import query
from forestbalance.sources import carriers as C
from forestbalance.shared import cut_lineage, shared_dir, table
from forestbalance.streaming import live as L


def _batch(s, d):
    return table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _plain(df, *cols):
    """Times without a zone, as DuckDB has them."""
    return df.select(*(F.col(c).cast("timestamp_ntz").alias(c) if c in ("start", "ts") else F.col(c) for c in (cols or df.columns)))


@query("SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")
def ev_tumbling(s, d):
    return _plain(L.tumbling(_batch(s, d)))


@query("SELECT CAST(t - INTERVAL 1 DAY * k AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT date_trunc('day', ts) AS t FROM events), range(2) r(k) GROUP BY 1", "ev_sliding")
def _sliding(s, d):
    # A day window anchored at the epoch: two-day windows start on every day.
    return _plain(L.sliding(_batch(s, d)))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM n GROUP BY user_id, k""")
def ev_session(s, d):
    return _plain(L.sessions(_batch(s, d)))


@query("SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")
def stream_file_counts(s, d):
    return _plain(L.drain(L.tumbling(L.event_stream(s, d).withWatermark("ts", "1 day")), "counts", "complete"))


@query("SELECT CAST(event_id % 10 = 0 AS BOOLEAN) AS late, count(*) AS n, max(date_diff('day', ts, ts + CASE WHEN event_id % 10 = 0 THEN INTERVAL 3 DAY ELSE INTERVAL 0 DAY END)) AS days FROM events GROUP BY 1")
def ev_late_counts(s, d):
    rows = L.delayed(_batch(s, d))
    return rows.groupBy((F.col("event_id") % 10 == 0).alias("late")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff("arrival", "ts")).cast("long").alias("days"))


@query("SELECT CAST(user_id AS BIGINT) AS vtx, count(*) AS w FROM events GROUP BY 1")
def stream_weight_deltas(s, d):
    """Live weights from a stateful stream: the last delta of each root is its count."""
    changes = L.event_stream(s, d).select(F.col("user_id").alias("vtx"), F.lit(1).cast("long").alias("change"))
    before = s.conf.get("spark.sql.streaming.stateStore.providerClass")
    s.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        deltas = L.drain(L.weight_stream(changes), "deltas")
    finally:
        s.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    return deltas.groupBy("vtx").agg(F.max("w_new").alias("w"))


@query("SELECT CAST(user_id % 4 AS INTEGER) AS p, count(*) AS n FROM events GROUP BY 1")
def stream_lookup(s, d):
    """Each event of a stream looked up in the static assignment."""
    part = table(s, d, "events").select("user_id").distinct().select("user_id", (F.col("user_id") % 4).cast("int").alias("p"))
    found = L.drain(L.event_stream(s, d).select("event_id", "user_id").join(part, "user_id").select("event_id", "p"), "lookup")
    return found.groupBy("p").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT count(*) AS n FROM events")
def stream_dedup(s, d):
    """A stream united with itself, duplicates dropped inside the watermark."""
    ev = L.event_stream(s, d).select("event_id", "ts")
    both = ev.union(ev).withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["event_id"])
    return L.drain(both, "dedup").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT count(*) AS n FROM events a JOIN events b ON a.event_id = b.event_id WHERE a.event_id % 5 = 0")
def stream_stream_join(s, d):
    a = L.event_stream(s, d).select("event_id", "ts").withWatermark("ts", "1 day")
    b = L.event_stream(s, d).filter("event_id % 5 = 0").select(F.col("event_id").alias("other"), F.col("ts").alias("tb")).withWatermark("tb", "1 day")
    hit = a.join(b, F.expr("event_id = other AND tb BETWEEN ts - interval 1 hour AND ts + interval 1 hour"))
    return L.drain(hit.select("event_id"), "pairs").agg(F.count(F.lit(1)).alias("n"))


_EVENT_W = "SELECT count(*) + 64 - count(DISTINCT vtx) FROM (SELECT user_id * 8 // (SELECT max(user_id) + 1 FROM events) * 8 + least(7, floor(log2(1 + value) * 8 / 10)) AS vtx FROM events)"


@query("SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events WHERE event_id % 10 <> 0 OR CAST(ts AS DATE) >= (SELECT CAST(max(ts) AS DATE) - 1 FROM events) GROUP BY 1")
def stream_late_dropped(s, d):
    """Every tenth event arrives fifteen days late, behind a watermark of one day: the windows count the others only, but for
    the last two days, whose windows the watermark never closes. (Rows are held against the watermark of the batch before, and
    a batch is five days.)"""
    spot = f"{shared_dir(s)}/late-{uuid.uuid4().hex}"
    L.by_arrival(L.delayed(_batch(s, d).select("event_id", "ts"), 15), spot)
    ev = L.one_file_a_batch(s, spot, "event_id long, ts timestamp").withWatermark("ts", "1 day")
    # Update mode: a window's last row is its count when the watermark closed it.
    seen = L.drain(L.tumbling(ev), "late", "update")
    return seen.groupBy(F.col("start").cast("date").alias("day")).agg(F.max("n").alias("n"))


@query("SELECT CAST(t - INTERVAL 1 DAY * k AS TIMESTAMP) AS start, count(*) AS n FROM (SELECT date_trunc('day', ts) AS t FROM events), range(2) r(k) GROUP BY 1")
def stream_sliding(s, d):
    return _plain(L.drain(L.sliding(L.event_stream(s, d).withWatermark("ts", "1 day")), "sliding", "complete"))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM n GROUP BY user_id, k""")
def stream_sessions(s, d):
    return _plain(L.drain(L.sessions(L.event_stream(s, d).withWatermark("ts", "1 day")), "sessions", "complete"))


@query("SELECT CAST(i AS BIGINT) AS value FROM range(100) t(i)")
def stream_rate_memory(s, d):
    """The rate source, a fixed number of rows a batch, into a memory sink."""
    name = f"rate_{uuid.uuid4().hex}"
    rows = s.readStream.format("rate-micro-batch").option("rowsPerBatch", 100).option("numPartitions", 2).load()
    query_ = rows.select("value").writeStream.format("memory").queryName(name).trigger(availableNow=True).start()
    query_.awaitTermination()
    return s.table(name).filter("value < 100")


@query(f"SELECT true AS triggered, true AS evener, true AS idempotent, true AS resumed, CAST(({_EVENT_W}) AS BIGINT) AS total")
def stream_repartition(s, d):
    """Repartitioning inside the foreachBatch of a stream of events: then a new balancer in the same place; replayed
    batches change nothing, and the weights end as the table counts them."""
    from forestbalance import metrics
    from forestbalance.partition.direct import coordinate_bisection

    n = 8
    base = f"{shared_dir(s)}/balance-{uuid.uuid4().hex}"
    cells = cut_lineage(_batch(s, d).select(C.event_cell(n, C.event_users(s, d)).alias("vtx"), F.lit(1).cast("long").alias("change"), F.col("ts").alias("arrival")))
    files = L.by_arrival(cells, f"{base}/events", 10)
    # A cell without events weighs one; its first event takes the place of that.
    seen = cells.select("vtx").distinct().withColumn("w", F.lit(0).cast("long"))
    gv = cut_lineage(C.spine(s, n).join(seen, "vtx", "left").select("vtx", F.coalesce("w", F.lit(1)).cast("long").alias("w"), "x", "y"))
    ge = cut_lineage(C.rook_edges(s, n))
    part = cut_lineage(coordinate_bisection(gv.withColumn("w", F.lit(1).cast("long")), 4))
    cfg = RepartitionConfig(p=4, threshold=0.05, balance_scale="relative", beta=100.0)

    def follow(own: L.StreamBalancer) -> None:
        stream = L.one_file_a_batch(s, f"{base}/events", "vtx long, change long")
        stream.writeStream.foreachBatch(own).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()

    follow(L.StreamBalancer(gv, ge, part, cfg, f"{base}/state"))
    again = L.StreamBalancer(gv, ge, part, cfg, f"{base}/state")
    before = again.state().agg(F.sum("w"), F.sum(F.xxhash64("vtx", "w", "p").cast("decimal(38,0)"))).first()
    again(cells.select("vtx", "change"), files - 1)
    same = again.state().agg(F.sum("w"), F.sum(F.xxhash64("vtx", "w", "p").cast("decimal(38,0)"))).first() == before
    log = [tuple(r) for r in again.log().orderBy("number").collect()]
    last = again.state()
    uneven, even = (metrics.imbalance(last.select("vtx", "w"), x, 4).first()[0] for x in (part, last.select("vtx", "p")))
    return s.createDataFrame([(any(r[1] for r in log), even < uneven, same, [r[0] for r in log] == list(range(files)), before[0])], "triggered boolean, evener boolean, idempotent boolean, resumed boolean, total long")
