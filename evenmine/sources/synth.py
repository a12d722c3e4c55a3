"""Synthetic retail baskets: patterns of correlated items, corrupted at random.

Every random number is a hash of (seed, purpose, ids), so the rows do not depend on how
they are partitioned.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Defaults of the experiment's data: items, mean basket size, patterns, mean pattern size, corruption.
ITEMS, SIZE, PATTERNS, PATTERN_SIZE, CORRUPTION = 5000, 20, 400, 4, 0.35


def uniform(seed: int, *parts: Column | int | str) -> Column:
    """Uniform in [0, 1) as a hash of its parts."""
    cols = [p if isinstance(p, Column) else F.lit(p) for p in parts]
    return F.pmod(F.xxhash64(F.lit(seed), *cols), F.lit(1 << 52)) / float(1 << 52)


def lines(spark: SparkSession, baskets: int, items: int = ITEMS, size: int = SIZE, patterns: int = PATTERNS, pattern_size: int = PATTERN_SIZE, corruption: float = CORRUPTION, seed: int = 42) -> DataFrame:
    """Distinct (tid, item) lines. A basket draws patterns, weighted towards the first ones, and keeps each of their items with chance 1 - corruption."""
    rows = spark.range(baskets).withColumnRenamed("id", "tid")
    wanted = F.greatest(F.lit(1), F.round(size * (0.5 + uniform(seed, "n", F.col("tid"))) / (pattern_size * (1 - corruption))).cast("int"))
    draws = rows.withColumn("j", F.explode(F.sequence(F.lit(1), wanted)))
    pick = F.floor(F.pow(uniform(seed, "p", F.col("tid"), F.col("j")), 2.0) * patterns).cast("int")
    parts = draws.withColumn("pattern", pick).withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(pattern_size))))
    # A pattern shares half of its items with the one before it.
    source = F.when(uniform(seed, "c", F.col("pattern"), F.col("i")) < 0.5, F.col("pattern") - 1).otherwise(F.col("pattern"))
    item = F.floor(F.pow(uniform(seed, "i", source, F.col("i")), 1.5) * items).cast("int")
    kept = parts.where(uniform(seed, "k", F.col("tid"), F.col("j"), F.col("i")) >= corruption)
    return kept.select("tid", F.lpad(item.cast("string"), 5, "0").alias("item")).distinct()


#: The experiments' data in a form that any SQL engine reproduces: items, scale of their falling popularity, least size and
#: spread of a basket (mean 20), percents of baskets that hold a pattern, patterns of two among them (three to a triangle).
RETAIL_ITEMS, RETAIL_SCALE, RETAIL_LEAST, RETAIL_SPREAD, RETAIL_PATTERNS, RETAIL_PAIRS = 5000, 1000, 15, 11, 46, 42


def _word(text: Column) -> Column:
    """32 random bits of a text, as a number."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def retail(tids: DataFrame) -> DataFrame:
    """Distinct lines (tid, item) of baskets of about 20 of 5000 items for the given ids. A basket is made whole
    in one row, so nothing but the ids is exchanged to make its lines distinct.

    Popularity falls exponentially, so that some thousand items pass 0.7 %, and by chance
    alone no pair does. One basket in a hundred holds a given pattern. The patterns of two
    make triangles, whose third sides make candidates of three that are not large; the
    patterns of three are large.
    """
    tids = tids.where(F.col("tid").isNotNull()).select("tid").distinct()
    tid = F.col("tid").cast("string")
    size = RETAIL_LEAST + _word(F.concat(tid, F.lit(":n"))) % RETAIL_SPREAD
    draw = lambda j: F.floor(-RETAIL_SCALE * F.log((_word(F.concat(tid, F.lit(":"), j.cast("string"))) + 0.5) / 4294967296.0)).cast("long") % RETAIL_ITEMS
    chance = F.transform(F.sequence(F.lit(1).cast("long"), size), draw)
    p = F.col("p")
    base, side = F.floor(p / 3).cast("long") * 20, p % 3
    pair = F.array(base + side * 5 + 1, base + (side + 1) % 3 * 5 + 1)
    start = 500 + 20 * (p - RETAIL_PAIRS)
    planted = F.when(p < RETAIL_PAIRS, pair).when(p < RETAIL_PATTERNS, F.array(start + 1, start + 6, start + 11)).otherwise(F.array().cast("array<bigint>"))
    whole = tids.select("tid", chance.alias("c"), (_word(F.concat(tid, F.lit(":p"))) % 100).alias("p"))
    lines = whole.select("tid", F.explode(F.array_distinct(F.concat("c", planted))).alias("i"))
    return lines.select("tid", F.lpad(F.col("i").cast("string"), 4, "0").alias("item"))


class BasketSource(DataSource):
    """``spark.read.format("evenmine_baskets")``: rows (tid, item) of the Parquet files in the folder ``path``, a task a file."""

    @classmethod
    def name(cls) -> str:
        return "evenmine_baskets"

    def schema(self) -> str:
        return "tid bigint, item int"

    def reader(self, schema) -> DataSourceReader:
        return _BasketReader(self.options["path"])


class _BasketReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pyarrow.fs import FileSelector, FileSystem

        store, folder = FileSystem.from_uri(self.path)
        return [InputPartition(f.path) for f in store.get_file_info(FileSelector(folder)) if f.base_name.endswith(".parquet")]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        from pyarrow.fs import FileSystem
        from pyarrow.parquet import ParquetFile

        with FileSystem.from_uri(self.path)[0].open_input_file(partition.value) as f:
            for batch in ParquetFile(f).iter_batches(columns=["tid", "item"]):
                yield pa.RecordBatch.from_arrays(batch.columns, names=["tid", "item"])
