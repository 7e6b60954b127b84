"""What the two methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxmine.context import BoxContext
from boxmine.functions import bits
from boxmine.functions.bits import members
from boxmine.operators.rectangles import mine_rectangles
from boxmine.operators.slices import open_heights, open_rows, shared_bits
from boxmine.operators.splitting import Splitter
from boxmine.results import decode, raw_frame, with_need

#: Pairs of height and row sets up to which brute force starts.
MAX_PAIRS = 1 << 22


def all_pairs(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """(h_ids, r_ids) of all sets of heights and rows that are large enough."""
    if 2 ** (ctx.l + ctx.n) > MAX_PAIRS:
        raise ValueError(f"2^{ctx.l + ctx.n} pairs are too many for brute force")
    hs = ctx.spark.range(1, 2**ctx.l).where(F.bit_count("id") >= t[0]).select(bits.ids_of(F.col("id"), ctx.l).alias("h_ids"))
    return hs.withColumn("rmask", F.explode(F.sequence(F.lit(1), F.lit(2**ctx.n - 1)))).where(F.bit_count("rmask") >= t[1]).select("h_ids", bits.ids_of(F.col("rmask").cast("bigint"), ctx.n).alias("r_ids"))


def frequent_boxes(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """(h_ids, r_ids, n_c): all-ones boxes with all their columns, closed in the other axes or not."""
    k = len(ctx.words)
    met = with_need(ctx, all_pairs(ctx, t)).join(ctx.compacted(), bits.contains(ctx.words, [f"k{w}" for w in range(k)]))
    return met.groupBy("h_ids", "r_ids").agg(F.sum("weight").alias("n_c")).where(F.col("n_c") >= t[2])


def mine_brute_force(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """By the definition: every pair of sets, its columns, and whether another height or row has ones all over it."""
    return shared_bits(ctx, frequent_boxes(ctx, t)).where(~open_heights(ctx) & ~open_rows(ctx)).select("h_ids", "r_ids", "n_c")


def count_frequent_boxes(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """(n_boxes): how many all-ones boxes are large enough, with any of their columns' subsets; what closedness saves."""
    return frequent_boxes(ctx, t).agg(F.count("*").alias("n_pairs"))


def mine_naive_split(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """Splitting without any check but size; then repeats go, and so do boxes that lie in others (small contexts only)."""
    s = Splitter(ctx.local(), t, "given", frozenset())
    found = {(x.heights, x.rows, x.columns) for x, _ in s.search([(n, 0) for n in s.root()])}
    inside = lambda a, b: a != b and all(x & y == x for x, y in zip(a, b, strict=True))
    return raw_frame(ctx.spark, [(members(a[0]), members(a[1]), a[2].bit_count()) for a in found if not any(inside(a, b) for b in found)])


def mine_rectangles_2d(ctx: BoxContext, min_r: int, min_c: int, rect: str = "intersect") -> DataFrame:
    """(h_set, r_set, n_c): closed rectangles of each slice alone, what a two-axis miner sees."""
    local, rows = ctx.local(), []
    for h, name in enumerate(ctx.h_labels):
        masks = [0] * local.m
        for r in range(ctx.n):
            for c in members(local.ones[h][r]):
                masks[c] |= 1 << r
        weight: dict[int, int] = {}
        for x in masks:
            weight[x] = weight.get(x, 0) + 1
        rows += [(name, ",".join(sorted(ctx.r_labels[i] for i in rs)), n) for rs, n in mine_rectangles(list(weight), list(weight.values()), ctx.n, min_r, min_c, rect)]
    return ctx.spark.createDataFrame(rows, "h_set string, r_set string, n_c bigint")


def brute_boxes(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    return decode(ctx, mine_brute_force(ctx, t))
