"""Deterministic dirty copies with known truth, as expressions and as a data source."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

OPS = ("insert", "delete", "substitute", "transpose", "missing", "abbreviate", "reorder", "year")
TRUTH_OFFSET = 1 << 40  # ids of copies start here


def _typo(c: Column, at: Column, op: str) -> Column:
    before, after = F.substring(c, F.lit(1), at - 1), F.substring(c, at + 1, F.lit(1 << 30))
    here = F.substring(c, at, F.lit(1))
    return {
        "insert": F.concat(before, here, here, after),
        "delete": F.concat(before, after),
        "substitute": F.concat(before, F.lit("x"), after),
        "transpose": F.concat(before, F.substring(c, at + 1, F.lit(1)), here, F.substring(c, at + 2, F.lit(1 << 30))),
    }[op]


def make_dirty(records: DataFrame, rate: float = 0.3, ops: tuple[str, ...] = OPS, seed: int = 7) -> DataFrame:
    """``records`` and a damaged copy of about ``rate`` of them; columns true_group and op are added.

    Every choice is a hash of the id and the seed, so reruns and partitionings agree.
    """
    pick = lambda salt, n: F.pmod(F.xxhash64("record_id", F.lit(seed * 100 + salt)), F.lit(n)).cast("int")
    clean = records.withColumns({"true_group": F.col("record_id"), "op": F.lit("none")})
    chosen = clean.where(pick(1, 1_000_000) < int(rate * 1_000_000)).withColumn("op", F.element_at(F.array(*map(F.lit, ops)), pick(2, len(ops)) + 1))
    at = F.pmod(F.xxhash64("record_id", F.lit(seed * 100 + 3)), F.greatest(F.length("title"), F.lit(1))).cast("int") + 1
    title = F.col("title")
    for op in ("insert", "delete", "substitute", "transpose"):
        if op in ops:
            title = F.when(F.col("op") == op, _typo(F.col("title"), at, op)).otherwise(title)
    words = F.split("proceeding", " ")
    proceeding = F.when(F.col("op") == "missing", F.lit(None)).when(F.col("op") == "reorder", F.array_join(F.reverse(words), " ")).otherwise(F.col("proceeding"))
    short = F.transform("authors", lambda a: F.concat(F.substring(a, 1, 1), F.lit(". "), F.substring_index(a, " ", -1)))
    copies = chosen.withColumns({
        "title": title, "proceeding": proceeding,
        "authors": F.when(F.col("op") == "abbreviate", short).otherwise(F.col("authors")),
        "year": F.when(F.col("op") == "year", F.col("year") + 1).otherwise(F.col("year")).cast("int"),
        "record_id": F.col("record_id") + F.lit(TRUTH_OFFSET),
    })
    return clean.unionByName(copies)


class DirtySource(DataSource):
    """``spark.read.format("dirty_records")``: synthetic records with damaged copies, by rows, rate and seed."""

    @classmethod
    def name(cls) -> str:
        return "dirty_records"

    def schema(self) -> str:
        return "record_id long, authors array<string>, title string, proceeding string, year int, true_group long"

    def reader(self, schema: StructType) -> "DirtyReader":
        return DirtyReader(self.options)


class DirtyReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.rows, self.every = int(options.get("rows", 100)), int(options.get("every", 4))
        self.parts = int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition):
        for i in range(partition.value, self.rows, self.parts):
            h = (i * 2654435761) & 0xFFFFFFFF
            word = lambda k: "".join(chr(97 + (h >> (j * 3 + k)) % 26) for j in range(6))  # noqa: B023, E731
            title = f"{word(0)} {word(1)} {word(2)}"
            yield (i, [f"{word(3)} {word(4)}"], title, word(5), 1970 + h % 40, i)
            if i % self.every == 0:
                yield (i + self.rows, [f"{word(3)} {word(4)}"], title[:3] + "x" + title[4:], word(5), 1970 + h % 40, i)


def make_marked(records: DataFrame, every: int = 5) -> DataFrame:
    """``records`` (record_id, authors, title, proceeding, year) and, of every ``every``-th id, a copy with a wrong fourth symbol.

    What ``dirty_records`` does to words of its own, done to a given table; true_group names the original.
    """
    clean = records.select("record_id", "authors", "title", "proceeding", "year", F.col("record_id").alias("true_group"))
    wrong = F.concat(F.substring("title", 1, 3), F.lit("x"), F.substring(F.col("title"), F.lit(5), F.length("title")))
    copies = clean.where(F.pmod("record_id", F.lit(every)) == 0).withColumns({"record_id": F.col("record_id") + F.lit(TRUTH_OFFSET), "title": wrong})
    return clean.unionByName(copies)
