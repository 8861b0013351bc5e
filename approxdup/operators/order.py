"""Total order of records over range partitions, with global ranks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import staged


def order_records(df: DataFrame, chunks: int, key: str = "sort_key", id: str = "record_id") -> DataFrame:
    """``df`` with chunk_id and seq: sorted by (key, id) into ``chunks`` ranges, ranked from 0.

    chunk_rows, next_chunk (null for the last) and to_end (ranks to the end of the chunk, 1 for its last
    row) come along.  The number of ranges is given, so adaptive execution does not merge them; the id
    splits hot keys.  ``df`` is read twice, once for the bounds of the ranges, so it should be stored.
    Sampled bounds could move if computed again, hence the result is written before it is ranked.
    The ranking sums one count for each chunk; no window spans the table.
    """
    ordered = df.repartitionByRange(chunks, F.col(key), F.col(id)).sortWithinPartitions(key, id)
    ordered = ordered.withColumn("chunk_id", F.spark_partition_id())
    ordered = ordered.withColumn("__at", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))
    ordered = staged(ordered, "ordered")
    counts = ordered.groupBy("chunk_id").agg(F.count(F.lit(1)).alias("chunk_rows"))
    by_chunk = Window.orderBy("chunk_id")  # one row for each chunk
    starts = counts.select("chunk_id", F.coalesce(F.sum("chunk_rows").over(by_chunk.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__start"), "chunk_rows", F.lead("chunk_id").over(by_chunk).alias("next_chunk"))
    # one row of 28 bytes for each chunk
    placed = ordered.join(F.broadcast(starts), "chunk_id")
    return placed.withColumns({"seq": F.col("__start") + F.col("__at"), "to_end": F.col("chunk_rows") - F.col("__at")}).drop("__start", "__at")
