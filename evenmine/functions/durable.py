"""Tables kept in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Names this process's folder below the shared one.
RUN = uuid.uuid4().hex
#: Rows up to which a table of itemsets, items, slots or lanes may be sent to every executor.
BROADCAST_ROWS, BROADCAST_BYTES = 1_000_000, 128 << 20


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder. Where it names none, a local session sets a temporary one; a cluster is refused, since its machines share no such folder."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = f"file://{tempfile.mkdtemp(prefix='evenmine-')}"
        sc.setCheckpointDir(named)
    return named.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark)}/evenmine-{RUN}/{name}-{uuid.uuid4().hex}"


def clear(spark: SparkSession) -> None:
    """Delete every intermediate of this process. Results that have not been written yet still read them: call it last."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_dir(spark)}/evenmine-{RUN}")
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def keep(df: DataFrame, name: str = "table") -> DataFrame:
    """Write once, read back: lineage ends here, and a lost executor costs no more than a read."""
    path, schema = scratch(df.sparkSession, name), df.schema
    df.write.parquet(path)
    return df.sparkSession.read.schema(schema).parquet(path)


def small(df: DataFrame, rows: int | None = None, limit: int = BROADCAST_ROWS, size: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` marked for broadcast if it is known, or found, to have at most ``limit`` rows and ``size`` bytes; else left to a shuffle join."""
    if rows is not None and rows > limit:
        return df
    width = F.lit(0)
    for f in df.schema.fields:
        kind = f.dataType.typeName()
        if kind in ("string", "binary"):
            width = width + F.coalesce(F.octet_length(f"`{f.name}`"), F.lit(0))
        elif kind == "array":
            width = width + 8 * F.greatest(F.size(f"`{f.name}`"), F.lit(0))
    fixed = 16 * len(df.columns)
    plain = all(f.dataType.typeName() not in ("string", "binary", "array") for f in df.schema.fields)
    if rows is None or not plain:
        found = df.limit(limit + 1).agg(F.count("*").alias("n"), F.sum(width).alias("b")).first()
        rows, width = found["n"], found["b"] or 0
        fits = rows <= limit and rows * fixed + width <= size
    else:
        fits = rows * fixed <= size
    return F.broadcast(df) if fits else df
