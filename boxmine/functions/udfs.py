"""Python functions for Spark, vectorised, and the SQL surface."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from boxmine.functions.bits import members

BOX = T.StructType([T.StructField("h_ids", T.ArrayType(T.IntegerType())), T.StructField("r_ids", T.ArrayType(T.IntegerType())), T.StructField("n_c", T.LongType())])


def mask_label(names: list[str]):
    """A pandas UDF from masks to their labels, joined by commas."""

    @F.pandas_udf("string")
    def label(masks: pd.Series) -> pd.Series:
        return masks.map(lambda m: ",".join(names[i] for i in members(int(m))))

    return label


@F.pandas_udf(T.LongType())
def and_of(masks: pd.Series) -> int:
    """Aggregate: the AND of all masks of a group."""
    out = -1
    for m in masks:
        out &= int(m)
    return out


@F.udtf(returnType=BOX)
class SplitContext:
    """Boxes of a context given as text: rows of 0 and 1 split by blanks, slices by commas."""

    def eval(self, text: str, min_h: int, min_r: int, min_c: int):
        from boxmine.context import LocalContext
        from boxmine.operators.splitting import Splitter, box_of

        grid = [part.split() for part in text.split(",")]
        ones = [[int(row[::-1], 2) for row in part] for part in grid]
        s = Splitter(LocalContext(len(ones), len(ones[0]), len(grid[0][0]), ones), (min_h, min_r, min_c))
        for node, _ in s.search([(n, 0) for n in s.root()]):
            yield box_of(node)


def register(spark: SparkSession) -> None:
    spark.udtf.register("boxmine_boxes", SplitContext)
    spark.udf.register("boxmine_and", and_of)


def names_of(mask: Column, names: list[str]) -> Column:
    """The same as mask_label in Spark's own expressions, which is the faster way."""
    table = F.array(*[F.lit(x) for x in names])
    return F.array_join(F.transform(F.filter(F.sequence(F.lit(0), F.lit(len(names) - 1)), lambda i: F.getbit(mask, i) == 1), lambda i: F.get(table, i)), ",")
