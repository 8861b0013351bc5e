"""Session helpers: shared storage for cutting lineage, and size-driven partition counts."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder every executor can see.

    ``spark.checkpoint.dir`` names it on a cluster.  Only where the session runs in one process
    (``local[...]``: tests, a laptop) a folder on this machine may stand in for it, once a session;
    anywhere else a missing setting is an error, since executors would not find each other's files.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = getattr(spark, "_approxdup_folder", None)
    if own is None:
        own = os.path.join(tempfile.gettempdir(), f"approxdup-{uuid.uuid4().hex}")
        spark._approxdup_folder = own
    return own


def staged(df: DataFrame, label: str = "t", partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends at durable files."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/approxdup/{uuid.uuid4().hex}-{label}"
    writer = df.write.mode("error")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._approxdup_path = path
    return out


def discard(df: DataFrame) -> None:
    """Remove the files of a staged table that nothing reads any more; other tables are left alone."""
    path = getattr(df, "_approxdup_path", None)
    if path is not None:
        jvm, spark = df.sparkSession._jvm, df.sparkSession
        there = jvm.org.apache.hadoop.fs.Path(path)
        there.getFileSystem(spark._jsc.hadoopConfiguration()).delete(there, True)


def release(spark: SparkSession) -> None:
    """Remove everything staged under the shared folder: for the end of a job, when all results are written."""
    there = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_folder(spark)}/approxdup")
    there.getFileSystem(spark._jsc.hadoopConfiguration()).delete(there, True)


TEXTS_PER_BATCH = 1000


def small_batches(spark: SparkSession) -> None:
    """At most ``TEXTS_PER_BATCH`` rows in an Arrow batch, unless the session asks for fewer.

    Whole texts are long: ten thousand of them, the session's default, would fill tens of megabytes on
    either side of every task, or gigabytes where texts are books.  The setting is one that a running
    session may change; it holds for later queries too and changes no result.
    """
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name, "10000")) <= TEXTS_PER_BATCH:
        spark.conf.set(name, str(TEXTS_PER_BATCH))


def default_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def partitions_for(spark: SparkSession, amount: float, per_partition: float, least: int | None = None) -> int:
    """Partitions so that each gets about ``per_partition`` of ``amount``; never below the session's own."""
    least = default_partitions(spark) if least is None else least
    return int(max(1, least, -(-amount // per_partition)))
