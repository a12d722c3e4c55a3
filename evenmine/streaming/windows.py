"""Windows, deduplication and joins over the stream of events.

Every function starts a query, drains what is there and returns the sink as a table. All
sinks are files in the shared folder; only totals of open windows are ever rewritten.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmine.functions.durable import scratch
from evenmine.sources.tables import table


def stored_events(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    """The events table with ``ts`` as an instant, read as UTC whatever the session's zone."""
    micros = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', CAST(ts AS TIMESTAMP_NTZ))")
    return table(spark, sf_dir, "events", *columns).withColumn("ts", F.timestamp_micros(micros))


#: Rows of a file of the stream, at most on average: a file is one task's work.
ROWS_A_FILE = 1_000_000


def in_order(stored: DataFrame, path: str, files: int = 4) -> None:
    """One file after the other by time: a file stream reads them as they came. More rows make more files, not larger ones."""
    files = max(files, -(-stored.count() // ROWS_A_FILE))
    cuts = stored.agg(F.percentile_approx(F.unix_micros("ts"), [i / files for i in range(1, files)], 1000).alias("q")).first()["q"] or []
    part = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c < F.unix_micros("ts"))) if cuts else F.lit(0)
    for i in range(len(cuts) + 1):
        stored.where(part == i).coalesce(1).write.mode("append").parquet(path)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream, in files by time."""
    path = scratch(spark, "events")
    stored = stored_events(spark, sf_dir)
    in_order(stored, path)
    return spark.readStream.schema(stored.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(stream: DataFrame, spark: SparkSession, mode: str, then: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Run ``stream`` over all that is available. Complete output replaces the sink per batch; append and update output adds a folder per batch."""
    root = scratch(spark, "sink")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/out" if mode == "complete" else f"{root}/out/batch={number}")

    query = stream.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{root}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.schema(stream.schema).parquet(f"{root}/out") if mode == "complete" else spark.read.option("basePath", f"{root}/out").parquet(f"{root}/out")
    return then(out) if then else out


def tumbling(stream: DataFrame, spark: SparkSession) -> DataFrame:
    counted = stream.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drained(counted.select(F.unix_timestamp("window.start").alias("hour_s"), "event_type", "n"), spark, "complete")


def sliding(stream: DataFrame, spark: SparkSession) -> DataFrame:
    counted = stream.withWatermark("ts", "1 day").groupBy(F.window("ts", "6 hours", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drained(counted.select(F.unix_timestamp("window.start").alias("start_s"), "event_type", "n"), spark, "complete")


def sessions(stream: DataFrame, spark: SparkSession) -> DataFrame:
    counted = stream.withWatermark("ts", "1 day").groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count("*").alias("n"))
    return drained(counted.select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n"), spark, "complete")


def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(what, n): rows counted in closed windows, and late rows that came after their window had closed."""
    path = scratch(spark, "late")
    stored = stored_events(spark, sf_dir, "event_id", "ts", "event_type")
    edge = stored.agg((F.max("ts") - F.expr("INTERVAL 5 DAYS")).alias("t")).first()["t"]
    stored.where(F.col("ts") >= F.lit(edge)).coalesce(1).write.parquet(f"{path}/a")
    old = stored.where(F.col("ts") < F.lit(edge) - F.expr("INTERVAL 5 DAYS"))
    n_old = old.count()
    old.coalesce(1).write.parquet(f"{path}/b")
    root, sink = scratch(spark, "late-sink"), scratch(spark, "late-out")
    for part in ("a", "b"):
        # Two runs over a growing folder, so that the first one's watermark stands before the old rows come.
        if part == "a":
            spark.read.parquet(f"{path}/a").write.parquet(f"{path}/in")
        else:
            spark.read.parquet(f"{path}/b").coalesce(1).write.mode("append").parquet(f"{path}/in")
        stream = spark.readStream.schema(stored.schema).parquet(f"{path}/in").withWatermark("ts", "1 day")
        counted = stream.groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n")).select(F.unix_timestamp("window.start").alias("hour_s"), "n")
        q = counted.writeStream.format("parquet").option("path", sink).option("checkpointLocation", root).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
    kept = spark.read.parquet(sink)
    low = kept.where(F.col("hour_s") < F.lit(int(edge.timestamp()) - 5 * 86400)).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    rows = low.select(F.lit("late rows counted").alias("what"), F.col("n").cast("long").alias("n"))
    return rows.union(spark.createDataFrame([("late rows sent", n_old)], "what string, n bigint"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "twice")
    stored = stored_events(spark, sf_dir, "event_id", "ts", "event_type")
    in_order(stored.union(stored), path)
    stream = spark.readStream.schema(stored.schema).option("maxFilesPerTrigger", 1).parquet(path)
    once = stream.withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(once.groupBy("event_type").agg(F.count("*").alias("n")), spark, "complete")


def enriched(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = table(spark, sf_dir, "events", "event_type").groupBy("event_type").agg(F.count("*").alias("k"))
    top = counted.orderBy(F.desc("k"), "event_type").limit(3).select("event_type")
    joined = events(spark, sf_dir).join(F.broadcast(top), "event_type")
    return drained(joined.groupBy("user_id").agg(F.count("*").alias("n")), spark, "complete")


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream with stream; watermarks and the interval bound the state."""
    clicks = events(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("c"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", "20 days")
    buys = events(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("p"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "20 days")
    met = clicks.join(buys, F.expr("cu = pu AND pt >= ct AND pt <= ct + INTERVAL 1 HOUR")).select("c", "p")
    return drained(met, spark, "append", lambda out: out.agg(F.count("*").alias("n"), F.sum("c").alias("clicks"), F.sum("p").alias("purchases")))


def stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(lane, n, version): a running count per lane; its map version rises with every thousand events."""
    from collections.abc import Iterator

    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = state.get[0] if state.exists else 0
        n += sum(map(len, frames))
        state.update((n,))
        yield pd.DataFrame({"lane": [key[0]], "n": [n], "version": [n // 1000]})

    stream = events(spark, sf_dir).withColumn("lane", (F.col("user_id") % 4 + 1).cast("int"))
    counted = stream.groupBy("lane").applyInPandasWithState(step, "lane int, n long, version long", "n long", "update", GroupStateTimeout.NoTimeout)
    last = lambda out: out.groupBy("lane").agg(F.max("n").alias("n"), F.max("version").alias("version"))
    return drained(counted, spark, "update", last)
