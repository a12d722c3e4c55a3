"""The controller over a stream of basket chunks: one micro-batch is one interval."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmine.functions.durable import scratch
from evenmine.operators import baskets as bk
from evenmine.operators import items as it
from evenmine.operators import mine
from evenmine.operators import weights as wt
from evenmine.plans import adaptive, model


#: Files in which a chunk arrives.
FILES = 4


def counted(spark: SparkSession, baskets: DataFrame, bound: int, slot_weight: DataFrame, chunks: int = 4, stop_after: int | None = None) -> tuple[DataFrame, adaptive.Log]:
    """Large pairs of baskets that arrive in chunks, and the log of every micro-batch.

    A micro-batch is one step of the adaptive run: its counts go to a folder of its number,
    overwritten if the batch is repeated, so a restart from the checkpoint counts nothing
    twice, and between batches its measured samples decide whether the map changes.
    """
    root = scratch(spark, "controller")
    placed = model.chunked(bk.by_layout(baskets, "set1"), chunks)
    placed.write.partitionBy("tick").parquet(f"{root}/chunks")
    chunked = spark.read.parquet(f"{root}/chunks")
    for tick in range(1, chunks + 1):
        chunked.where(F.col("tick") == tick).drop("tick").repartition(FILES).write.mode("append").parquet(f"{root}/in")
    schema = spark.read.parquet(f"{root}/in").schema
    size = {r["lane"]: r["n"] for r in chunked.groupBy("lane").agg(F.count("*").alias("n")).collect()}
    log = adaptive.Log()
    weights = [(r["slot"], float(r["weight"])) for r in slot_weight.collect()]
    now = adaptive.Counting(spark, 2, weights, [float(size.get(i, 0)) for i in range(1, 5)], model.LANES_T1, adaptive.Options("cm"), log)

    def one(batch: DataFrame, number: int) -> None:
        # Planning follows a batch that is done; one that is repeated finds the map of its first try.
        now.step(batch, number)

    def start(batches: int | None) -> None:
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", FILES).parquet(f"{root}/in")
        writer = stream.writeStream.foreachBatch(one).option("checkpointLocation", f"{root}/log")
        if batches is None:
            writer.trigger(availableNow=True).start().awaitTermination()
            return
        query = writer.trigger(processingTime="0 seconds").start()
        while query.isActive and (query.lastProgress is None or query.lastProgress["batchId"] < batches - 1):
            query.awaitTermination(1)
        query.stop()

    if stop_after:
        start(stop_after)
    start(None)
    return now.result(bound), log


def large_pairs(spark: SparkSession, sf_dir: str, name: str = "cust_brand", support: str = "0.5", stop_after: int | None = None) -> DataFrame:
    found = mine.levelwise(bk.lines_of(spark, sf_dir, name), support, 1)
    weights = wt.pair_slots(found.large[1], found.passes[0][2])
    pairs, _ = counted(spark, found.baskets, found.bound, weights, stop_after=stop_after)
    return it.with_labels(pairs, found.names).select(F.lit(2).alias("k"), "label", "support")
