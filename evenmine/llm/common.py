"""Shared helpers: durable intermediate tables and null-safe text access."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import keep as staged
from evenmine.functions.durable import scratch

__all__ = ["ROW", "SPACE", "ascii_lower", "fresh", "scratch", "slices", "staged", "text_of", "tucked"]

#: Name of the one column that holds an input row while an operator adds columns of its own.
ROW = "row"
#: What counts as white space inside words and lines: space and U+0009 to U+000D.
SPACE = " \t\n\x0b\x0c\r"


def slices(batches: Iterable[pa.RecordBatch], rows: int = 1000) -> Iterator[pa.RecordBatch]:
    """Arrow batches cut smaller, so that what a task builds from one stays small. Empty ones are left out."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def text_of(df: DataFrame, column: str = "text") -> Column:
    """The text, with null read as empty."""
    return F.coalesce(df[column].cast("string"), F.lit(""))


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z alone. ``lower`` would also fold other scripts, so it serves only pure ASCII strings."""
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(F.translate(c, upper, lower))


def tucked(df: DataFrame, **own: Column) -> DataFrame:
    """``df`` as one struct column ``ROW`` beside the columns ``own``, so that no input column can clash with them. ``select("row.*")`` undoes it."""
    return df.select(F.struct("*").alias(ROW), *[c.alias(name) for name, c in own.items()])


def fresh(taken: Iterable[str], *wanted: str) -> list[str]:
    """The ``wanted`` names, lengthened until none equals one of ``taken`` (case does not tell names apart)."""
    used = {t.lower() for t in taken}
    out = []
    for name in wanted:
        while name.lower() in used:
            name += "_"
        used.add(name.lower())
        out.append(name)
    return out
