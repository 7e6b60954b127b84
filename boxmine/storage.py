"""Tables that end a lineage, in the folder which driver and executors share."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir. Where none is set a local folder of our own will do on one machine; on a cluster that is an error."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        told = spark.conf.get("spark.checkpoint.dir", None)
        if told is None and not re.match(r"local(\[|$)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(told or tempfile.mkdtemp(prefix="boxmine-"))
    return sc.getCheckpointDir()


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; release() deletes what is there then."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _OWN[path] = spark
    return path


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a table: its lineage ends here, and lost executors cost nothing that is done. It stays until release() or the end of the program, for results read it."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Deletes the tables that were written for this session's results; frames that read them are of no use any more."""
    for path in [p for p, s in _OWN.items() if s.sparkContext is spark.sparkContext]:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        del _OWN[path]


@atexit.register
def _at_exit() -> None:
    for spark in set(_OWN.values()):
        try:
            release(spark)
        except (Py4JError, OSError, AttributeError, TypeError):  # the session is gone
            return
