"""Reading and writing in the file formats that Spark knows, in the folder that driver and executors share or a given one."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from boxmine.storage import shared_dir


def write(df: DataFrame, fmt: str, path: str | None = None, partition_by: list[str] | None = None) -> str:
    path = path or f"{shared_dir(df.sparkSession)}/{fmt}-{uuid.uuid4().hex}"
    w = df.write.format(fmt)
    if fmt == "csv":
        w = w.option("header", True)
    if partition_by:
        w = w.partitionBy(*partition_by)
    w.save(path)
    return path


def load(spark: SparkSession, path: str, fmt: str, schema) -> DataFrame:
    r = spark.read.format(fmt).schema(schema)
    if fmt == "csv":
        r = r.option("header", True)
    return r.load(path)


def write_boxes(boxes: DataFrame, path: str | None = None, fmt: str = "parquet") -> str:
    """Boxes, in folders by their number of heights."""
    return write(boxes, fmt, path, ["n_h"])
