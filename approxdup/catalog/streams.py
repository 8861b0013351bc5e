"""Streaming queries, each drained over what is available and compared with its batch form."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..runtime import shared_folder
from ..sources.tables import read_table
from ..streaming import streams as T
from . import sql as S
from .core import prep

Q: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        Q[f"stream_{name}"] = (f, sql)
        return f

    return add


def events(spark, sf):
    e = read_table(spark, sf, "events", ["event_id", "ts", "user_id", "event_type"])
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


@query("tumbling", "SELECT event_type, epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, count(*) AS n FROM events GROUP BY ALL")
def tumbling(spark, sf):
    out = T.drain(T.tumbling(T.replay(events(spark, sf), "ts")), "complete")
    return out.select("event_type", F.unix_seconds("w.start").alias("start"), "n")


@query("sliding", "SELECT event_type, epoch(time_bucket(INTERVAL 30 MINUTES, ts))::BIGINT - 1800 * k AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
def sliding(spark, sf):
    out = T.drain(T.tumbling(T.replay(events(spark, sf), "ts"), "1 hour", "30 minutes"), "complete")
    return out.select("event_type", F.unix_seconds("w.start").alias("start"), "n")


@query("sessions", """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def sessions(spark, sf):
    out = T.drain(T.sessions(T.replay(events(spark, sf), "ts")), "complete")
    return out.select("user_id", F.unix_seconds("w.start").alias("start"), "n")


@query("exact", "SELECT DISTINCT user_id, event_type FROM events")
def exact(spark, sf):
    e = events(spark, sf)
    return T.drain(T.exact_in_watermark(T.replay(e, "ts"), ["user_id", "event_type"], "10000 days")).select("user_id", "event_type")


@query("late_data")
def late_data(spark, sf):
    """Latest rows first: rows behind the watermark are dropped, and the progress metrics say how many."""
    e = events(spark, sf)
    newest_first = e.withColumn("o", -F.unix_seconds("ts"))
    path = f"{shared_folder(spark)}/approxdup/{uuid.uuid4().hex}-late"
    newest_first.repartitionByRange(3, "o").write.parquet(path)
    stream = T.read_stream(spark, path, newest_first.schema, 1).withWatermark("ts", "1 minute")
    progress: list = []
    kept = T.drain(stream.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")), "update", progress=progress)
    dropped = sum(o.get("numRowsDroppedByWatermark", 0) for p in progress for o in p.get("stateOperators", []))
    best = kept.groupBy("w").agg(F.max("n").alias("n")).agg(F.sum("n").alias("counted"))
    return best.select("counted", F.lit(int(dropped)).alias("dropped_groups"))


@query("queue")
def queue(spark, sf):
    p = prep(spark, sf).select("record_id", "sort_key", "author_text", "title", "proceeding", "year")
    return T.drain(T.queue_per_block(T.replay(p, "sort_key", 2)))


@query("static_join", f"WITH {S.PREP}, k AS (SELECT sort_key, min(record_id) AS known_id FROM prep GROUP BY sort_key) SELECT record_id, known_id FROM prep JOIN k USING (sort_key)")
def static_join(spark, sf):
    p = prep(spark, sf).select("record_id", "sort_key")
    clean = p.groupBy("sort_key").agg(F.min("record_id").alias("record_id"))
    return T.drain(T.against_clean(T.replay(p), clean))


@query("stream_join", "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 MINUTES")
def stream_join(spark, sf):
    e = events(spark, sf)
    return T.drain(T.within(T.replay(e, "ts", 2), T.replay(e, "ts", 2)))


@query("update_mode", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def update_mode(spark, sf):
    out = T.drain(T.replay(events(spark, sf), "ts").groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "update")
    return out.groupBy("event_type").agg(F.max("n").alias("n"))  # the last update of a count is its greatest


@query("upsert", f"WITH {S.PREP} SELECT record_id, sort_key FROM prep")
def upsert(spark, sf):
    """Each record twice, in two batches: the table keeps one."""
    p = prep(spark, sf).select("record_id", "sort_key")
    path = f"{shared_folder(spark)}/approxdup/{uuid.uuid4().hex}-upsert"
    folder = f"{path}/in"
    p.coalesce(1).write.mode("append").parquet(folder)
    p.coalesce(1).write.mode("append").parquet(folder)
    seen: list[int] = []
    run = T.upsert_clean(f"{path}/table")
    T.drain(T.read_stream(spark, folder, p.schema, 1), each=lambda b, e: (run(b, e), seen.append(e)))
    return spark.read.schema(p.schema).parquet(f"{path}/table/version={max(seen)}")
