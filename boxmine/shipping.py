"""Makes this package importable for Python workers wherever the driver found it."""

from __future__ import annotations

import io
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Hands the package's sources to Spark's file server, once a context; Spark itself brings them to the executors."""
    sc = spark.sparkContext
    if getattr(sc, "_boxmine_shipped", False):
        return
    top = Path(__file__).resolve().parent
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, p.relative_to(top.parent))
    at = Path(tempfile.mkdtemp(prefix="boxmine-")) / "boxmine.zip"
    at.write_bytes(data.getvalue())
    sc.addPyFile(str(at))
    sc._boxmine_shipped = True
