"""Structured Streaming forms: windows, exact duplicates, the queue per key block, joins, sinks."""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import MatchConfig, QueueConfig
from ..operators.criteria import Record
from ..operators.scan import QueueScan
from ..runtime import shared_folder


def read_stream(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path)


def replay(df: DataFrame, order: str | None = None, files: int = 4) -> DataFrame:
    """``df`` as a stream of ``files`` files in the order of a column (or as it comes)."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/approxdup/{uuid.uuid4().hex}-replay"
    parts = df.repartitionByRange(files, order).sortWithinPartitions(order) if order else df.repartition(files)
    parts.write.parquet(path)
    return read_stream(spark, path, df.schema)


def drain(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None, progress: list | None = None) -> DataFrame:
    """Run ``stream`` over all that is available and read what it gave.

    Batches are written to the shared folder by epoch, so a batch that is run again replaces itself;
    in ``complete`` mode the last epoch is the result.
    """
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/approxdup/{uuid.uuid4().hex}-stream"
    done: list[int] = []

    def write(batch: DataFrame, epoch: int) -> None:
        if each:
            each(batch, epoch)
        batch.write.mode("overwrite").parquet(f"{base}/out/epoch={epoch}")
        done.append(epoch)

    q = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    if progress is not None:
        progress.extend(json.loads(p.json) for p in q.recentProgress)
    if not done:
        return spark.createDataFrame([], stream.schema)
    out = spark.read.schema(stream.schema).parquet(*[f"{base}/out/epoch={e}" for e in ([max(done)] if mode == "complete" else sorted(set(done)))])
    return out


def tumbling(events: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Events and repeated keys for each window."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct("user_id").alias("users"))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def exact_in_watermark(events: DataFrame, keys: list[str], delay: str = "10 days") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def queue_per_block(records: DataFrame, queue: QueueConfig = QueueConfig(), match: MatchConfig = MatchConfig(), ttl_ms: int | None = None) -> DataFrame:
    """Pairs of a stream of prepared records: one bounded queue for each block of the key, by arrival.

    State is the queue alone.  With ``ttl_ms`` a block that stays silent for so long in processing time
    loses it; such a stream always has another batch to run, so it is for continuous triggers only.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        scan = QueueScan(queue, match)
        if state.exists:
            scan.restore(state.get[0])
        out = []
        for pdf in batches:
            for r in pdf.sort_values(["sort_key", "record_id"]).itertuples():
                rec = Record(int(r.record_id), 0, (r.sort_key, r.author_text or "", r.title or "", r.proceeding or ""), None if pd.isna(r.year) else int(r.year))
                out += [(m.id, rec.id, round(s, 6)) for m, s, _ in scan.feed(rec)]
        state.update((scan.state(),))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame(out, columns=["id1", "id2", "score"]).astype({"id1": "int64", "id2": "int64", "score": "float64"})

    blocks = records.withColumn("block", F.substring("sort_key", 1, 3))
    return blocks.groupBy("block").applyInPandasWithState(step, "id1 long, id2 long, score double", "queue string", "append", "ProcessingTimeTimeout" if ttl_ms else "NoTimeout")


def against_clean(records: DataFrame, clean: DataFrame) -> DataFrame:
    """New records whose key stands in the clean table already."""
    known = clean.select("sort_key", F.col("record_id").alias("known_id"))
    return records.join(known, "sort_key").select("record_id", "known_id")


def within(left: DataFrame, right: DataFrame, minutes: int = 5, delay: str = "1 day") -> DataFrame:
    """Events of one key at most ``minutes`` apart in two streams."""
    a = left.select(F.col("event_id").alias("e1"), F.col("user_id").alias("u1"), F.col("ts").alias("t1")).withWatermark("t1", delay)
    b = right.select(F.col("event_id").alias("e2"), F.col("user_id").alias("u2"), F.col("ts").alias("t2")).withWatermark("t2", delay)
    return a.join(b, F.expr(f"u1 = u2 and t2 > t1 and t2 <= t1 + interval {minutes} minutes")).select("e1", "e2")


def upsert_clean(path: str, key: str = "record_id") -> Callable[[DataFrame, int], None]:
    """foreachBatch function: a batch's rows replace those of the same key under ``path``, one version for each epoch."""

    def run(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        new = batch.dropDuplicates([key])
        if epoch:
            old = spark.read.parquet(f"{path}/version={epoch - 1}")
            new = old.join(new.select(key), key, "left_anti").unionByName(new)
        new.write.mode("overwrite").parquet(f"{path}/version={epoch}")

    return run
