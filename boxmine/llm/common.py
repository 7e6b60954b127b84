"""Helpers that the corpus operators share."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.storage import fresh_path, shared_dir, written

__all__ = ["WORD", "ascii_lower", "extended", "free_prefix", "fresh_path", "map_rows", "quoted", "read", "shared_dir", "small_frame", "trimmed", "written"]

#: What counts as a word, as a Java and RE2 pattern: a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def small_frame(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    """A frame of few driver-side rows as a JVM literal, so that no Python runs on the executors."""
    literal = F.from_json(F.lit(json.dumps(rows)), f"array<struct<{schema}>>")
    return spark.range(1).select(F.inline(literal))


def quoted(names: list[str]) -> list[str]:
    """Names for select, whatever characters they have."""
    return ["`" + n.replace("`", "``") + "`" for n in names]


def free_prefix(df: DataFrame, prefix: str) -> str:
    """prefix, lengthened until no column of df begins with it."""
    while any(c.lower().startswith(prefix.lower()) for c in df.columns):
        prefix = f"_{prefix}"
    return prefix


def ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def map_rows(df: DataFrame, run, added: str = "") -> DataFrame:
    """df.mapInArrow(run) for any column names: run sees c0, c1, ... and yields all columns it gets and those `added` (a schema)."""
    src = df.toDF(*[f"c{i}" for i in range(len(df.columns))])
    own = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in src.schema.fields)
    more = [x.split()[0] for x in added.split(",") if x.strip()]
    return src.mapInArrow(trimmed(run), ", ".join(x for x in (own, added) if x)).toDF(*df.columns, *more)


def extended(batch, **more):
    """An Arrow batch with further columns."""
    import pyarrow as pa

    return pa.RecordBatch.from_arrays([*batch.columns, *more.values()], names=[*batch.schema.names, *more])


def trimmed(run):
    """run, a function for mapInArrow, such that a Python worker gives unused memory back when a task ends: workers serve many tasks."""

    def go(batches):
        yield from run(batches)
        import ctypes

        import pyarrow

        pyarrow.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):  # another C library
            pass

    return go
