"""Sinks and their readers: formats, partitioned and bucketed layouts, sketches, plan inspection."""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import scratch


def round_trip(df: DataFrame, formats: list[str]) -> DataFrame:
    """``df`` written and read back in every format, with the format's name; the schema is given, never inferred."""
    out = []
    for name in formats:
        path = scratch(df.sparkSession, name)
        df.write.format(name).save(path)
        out.append(df.sparkSession.read.schema(df.schema).format(name).load(path).select(F.lit(name).alias("format"), "*"))
    return reduce(DataFrame.unionByName, out)


def partitioned(df: DataFrame, column: str) -> DataFrame:
    """Stored by ``column``: a filter on it reads only its folders."""
    path = scratch(df.sparkSession, "by")
    df.repartition(column).write.partitionBy(column).parquet(path)
    return df.sparkSession.read.parquet(path)


def bucketed(df: DataFrame, column: str, buckets: int) -> DataFrame:
    """A table bucketed by ``column``; grouping by it needs no exchange."""
    name = f"evenmine_{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, column).sortBy(column).option("path", scratch(df.sparkSession, "buckets")).saveAsTable(name)
    return df.sparkSession.table(name)


def sketched(lines: DataFrame, column: str, keys: list[str]) -> DataFrame:
    """(key, approx, exact): counts of ``keys`` by a count-min sketch of fixed size, summed in the executors, beside the true ones."""
    depth, width = 5, 4096
    row = F.explode(F.sequence(F.lit(0), F.lit(depth - 1))).alias("d")
    cells = lines.select(F.col(column).alias("key"), row).groupBy("d", F.pmod(F.xxhash64("d", "key"), F.lit(width)).alias("c")).agg(F.count("*").alias("n"))
    wanted = lines.sparkSession.createDataFrame([(k,) for k in keys], "key string").select("key", row)
    approx = wanted.withColumn("c", F.pmod(F.xxhash64("d", "key"), F.lit(width))).join(cells, ["d", "c"], "left").groupBy("key").agg(F.min(F.coalesce("n", F.lit(0))).alias("approx"))
    exact = lines.groupBy(F.col(column).alias("key")).agg(F.count("*").alias("exact"))
    return approx.join(exact, "key", "left").na.fill(0, ["exact"])


def _nodes(plan) -> Iterator:
    """The operators of an executed plan; what is reused is not entered again."""
    kind = plan.getClass().getSimpleName()
    yield kind, plan
    if kind == "AdaptiveSparkPlanExec":
        yield from _nodes(plan.executedPlan())
    elif kind.endswith("QueryStageExec"):
        yield from _nodes(plan.plan())
    else:
        kids = plan.children()
        for i in range(kids.size()):
            yield from _nodes(kids.apply(i))


def inspected(df: DataFrame) -> DataFrame:
    """(what, value): exchanges, scans and columns read, from the physical plan; then it is run, and rows read by its scans and rows that come out are counted."""
    run = df._jdf.queryExecution()
    plan = run.executedPlan().toString()
    rows = [("exchanges", str(len(re.findall(r"\bExchange\b", plan)))), ("scans", str(plan.count("FileScan")))]
    rows += [("read", x) for x in re.findall(r"ReadSchema: (struct<[^>]*>)", plan)]
    out = run.toRdd().count()
    read = sum(node.metrics().apply("numOutputRows").value() for kind, node in _nodes(run.executedPlan()) if kind == "FileSourceScanExec")
    rows += [("rows read", str(read)), ("rows", str(out))]
    return df.sparkSession.createDataFrame(rows, "what string, value string")
