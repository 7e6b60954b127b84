"""Synthetic contexts by integer arithmetic, alike in any engine: mixed bits below a limit, and a few planted boxes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.context import BoxContext

PRIME = 2147483647
# Planted boxes as half-open ranges of heights, rows and columns; fixed values.
PLANTED = [((0, 5), (0, 6), (100, 180)), ((2, 8), (4, 10), (300, 360)), ((1, 12), (8, 14), (500, 540)), ((4, 20), (12, 20), (700, 735)), ((0, 4), (15, 20), (150, 200))]


def cells(spark: SparkSession, l: int, n: int, m: int, limit: int, boxes=PLANTED) -> DataFrame:
    """(h, r, c): the ones, as numbers from 0. Cells come from one range, so any size is made in parallel."""
    grid = spark.range(l * n * m).select((F.col("id") % l).alias("h"), (F.floor(F.col("id") / l) % n).alias("r"), F.floor(F.col("id") / (l * n)).alias("c"))
    x1 = (73856093 * F.col("h") + 19349663 * F.col("r") + 83492791 * F.col("c")) % PRIME
    x2 = grid.withColumn("x", (48271 * x1) % PRIME)
    one = ((F.floor(F.col("x") / 7) + (F.col("x") % 65536) * 16807) % PRIME) % 1000 < limit
    for hs, rs, cs in boxes:
        inside = F.lit(True)
        for a, (lo, hi) in zip("hrc", (hs, rs, cs), strict=True):
            inside = inside & (F.col(a) >= lo) & (F.col(a) < hi)
        one = one | inside
    return x2.where(one).select("h", "r", "c")


def generated(spark: SparkSession, l: int, n: int, m: int, limit: int = 280, boxes=PLANTED) -> BoxContext:
    width = len(str(max(l, n, m)))
    pad = lambda c: F.lpad(F.col(c).cast("string"), width, "0")
    axis = lambda size, x: spark.range(size).select(F.lpad(F.col("id").cast("string"), width, "0").alias(x))
    return BoxContext.from_cells(cells(spark, l, n, m, limit, boxes).select(*[pad(x).alias(x) for x in "hrc"]), axis(l, "h"), axis(n, "r"), axis(m, "c"))


def scaled_boxes(h: float, r: float, c: float) -> list:
    s = lambda span, k: tuple(int(x * k) for x in span)
    return [(s(a, h), s(b, r), s(x, c)) for a, b, x in PLANTED]
