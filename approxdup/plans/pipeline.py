"""The whole method: preprocess, detect, eliminate."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import PipelineConfig
from ..functions.text import KeySpec, key_column, standardize_authors
from ..operators.eliminate import clean, group_pairs, removed
from ..operators.order import order_records
from ..operators.scan import queue_scan, total_stats
from ..runtime import default_partitions, staged

ROWS_PER_CHUNK = 200_000
LEAST_ROWS, WAVES = 8_192, 8  # chunks are no smaller than that, and no more than so many for each partition unless they are full


def chunks_for(rows: int, partitions: int, least: int = LEAST_ROWS) -> int:
    """Chunks of a scan: one for each partition, several where they stay long.

    A chunk is as long as its slowest records make it, and one whose guessed queue was wrong runs again as a
    whole, so several for each partition even out the work.  Any number gives the same pairs.
    """
    return max(partitions, -(-rows // ROWS_PER_CHUNK), min(rows // least, WAVES * partitions))


def prepare(records: DataFrame, cfg: PipelineConfig = PipelineConfig()) -> DataFrame:
    """Records with authors_std, author_text and sort_key.  Only compared fields go on from here."""
    std = standardize_authors(F.col("authors"), cfg.names) if cfg.names else F.col("authors")
    out = records.withColumn("authors_std", std)
    return out.withColumns({"author_text": F.coalesce(F.array_join("authors_std", ", "), F.lit("")), "sort_key": key_column(cfg.key)})


def prepared_and_ordered(records: DataFrame, cfg: PipelineConfig, scans: int = 1) -> DataFrame:
    """The compared fields, sorted and ranked; they are stored first, so whole texts are read once.

    ``scans``: how many will go over every chunk, which makes shorter chunks worth their warm-up.
    """
    narrow = prepare(records, cfg).select("record_id", "sort_key", "author_text", "title", "proceeding", "year", *(["cluster_id"] if "cluster_id" in records.columns else []))
    return stored_in_order(staged(narrow, "prepared"), cfg, scans)


def stored_in_order(narrow: DataFrame, cfg: PipelineConfig, scans: int = 1) -> DataFrame:
    """As ``prepared_and_ordered``, of prepared records that are stored already."""
    chunks = cfg.chunks or chunks_for(narrow.count(), default_partitions(narrow.sparkSession), max(LEAST_ROWS // 4, LEAST_ROWS // scans))
    if cfg.order == "id":
        keyed = order_records(narrow.withColumn("__none", F.lit("")), chunks, "__none")
        return keyed.drop("__none")
    return order_records(narrow, chunks)


@dataclass
class PipelineResult:
    pairs: DataFrame
    groups: DataFrame
    removed: DataFrame
    clean: DataFrame
    stats: DataFrame
    rounds: int
    seconds: dict[str, float] = field(default_factory=dict)


def timed(seconds: dict[str, float], stage: str, body: Callable):
    began = time.perf_counter()
    out = body()
    seconds[stage] = time.perf_counter() - began
    return out


def run(records: DataFrame, cfg: PipelineConfig = PipelineConfig(), verify: Callable[[DataFrame], DataFrame] | None = None) -> PipelineResult:
    """All three stages; pairs and groups are written once, so each result reads files.

    ``verify`` takes the found pairs (id1, id2, ...) and returns those to keep: a last check on what
    the records stand for, such as whole texts, before anything is removed.
    """
    seconds: dict[str, float] = {}
    ordered = timed(seconds, "preprocess", lambda: prepared_and_ordered(records, cfg))
    scan = timed(seconds, "detect", lambda: queue_scan(ordered, cfg.queue, cfg.match, cfg.stitch, cfg.warmup))
    pairs = timed(seconds, "verify", lambda: staged(verify(scan.pairs), "verified")) if verify else scan.pairs
    groups = timed(seconds, "group", lambda: staged(group_pairs(pairs, cfg.grouping), "groups"))
    ranking = ordered.select("record_id", "year", "seq")
    gone = timed(seconds, "eliminate", lambda: staged(removed(ranking, groups, cfg.survivor), "removed"))
    return PipelineResult(pairs, groups, gone, clean(records, gone), total_stats(scan.stats), scan.rounds, seconds)


def multi_pass(records: DataFrame, keys: list[KeySpec], cfg: PipelineConfig = PipelineConfig()) -> DataFrame:
    """Pairs found under any of several keys, each pair once with its best score."""
    out = None
    for spec in keys:
        one = PipelineConfig(cfg.names, spec, "key", cfg.queue, cfg.match, cfg.chunks, cfg.stitch, cfg.warmup, cfg.grouping, cfg.survivor)
        pairs = queue_scan(prepared_and_ordered(records, one), one.queue, one.match, one.stitch, one.warmup).pairs
        # a pair may be met in either direction by different orders
        pairs = pairs.select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2"), "score")
        out = pairs if out is None else out.unionByName(pairs)
    return out.groupBy("id1", "id2").agg(F.max("score").alias("score"))
