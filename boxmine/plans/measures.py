"""Cost and exactness of runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.context import BoxContext
from boxmine.operators.slices import base_subsets, candidates, drop_height_open, examined
from boxmine.operators.splitting import Splitter
from boxmine.storage import written


def wall_seconds(df: DataFrame) -> float:
    """How long the whole result takes, written nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def slice_counts(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """(metric, value): merged slices, candidates, kept and dropped ones, cells looked at with early stops and without."""
    cands = written(candidates(ctx, t), "candidates")
    n, kept = cands.count(), drop_height_open(ctx, cands).count()
    seen = examined(ctx, cands).agg(F.coalesce(F.sum("cells"), F.lit(0)).alias("a"), F.coalesce(F.sum("all_cells"), F.lit(0)).alias("b")).first()
    rows = {"merged_slices": base_subsets(ctx.spark, ctx.l, t[0]).count(), "candidates": n, "boxes": kept, "dropped": n - kept, "cells_with_stops": seen["a"], "cells_without_stops": seen["b"]}
    return ctx.spark.createDataFrame(list(rows.items()), "metric string, value bigint")


def tree_depth(splitter: Splitter) -> int:
    """Splits on the longest path of the search tree."""
    stack, deepest = [(x, 0, 0) for x in splitter.root()], 0
    while stack:
        node, i, depth = stack.pop()
        while i < len(splitter.blockers) and not splitter.hits(node, i):
            i += 1
        deepest = max(deepest, depth)
        if i < len(splitter.blockers):
            stack += [(son, i + 1, depth + 1) for _, son, fate in splitter.sons(node, i) if fate == "kept"]
    return deepest


def split_counts(ctx: BoxContext, t: tuple[int, int, int], order: str = "zero_desc") -> DataFrame:
    """(metric, value): blockers, depth of the tree, nodes, boxes and the sons that each rule dropped."""
    s = Splitter(ctx.local(), t, order)
    for _ in s.search([(n, 0) for n in s.root()]):
        pass
    names = ("nodes", "boxes", "support", "h_track", "r_track", "h_open", "r_open")
    return ctx.spark.createDataFrame([("blockers", len(s.blockers)), ("depth", tree_depth(s)), *[(k, s.counters[k]) for k in names]], "metric string, value bigint")


def shuffled_bytes(spark: SparkSession, run: Callable[[], object]) -> int:
    """Bytes that the stages of what run does write for shuffles."""
    sc = spark.sparkContext

    def stages() -> dict[int, int]:
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        held = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
        return {(x := held.apply(i)).stageId(): x.shuffleWriteBytes() for i in range(held.size())}

    last = max(stages(), default=-1)
    run()
    return sum(n for i, n in stages().items() if i > last)


def traffic(ctx: BoxContext, t: tuple[int, int, int]) -> DataFrame:
    """(form, broadcast, shuffled, passes): bytes that each form sends to every worker and shuffles, and how often it reads the signatures. Runs all of them."""
    import pickle

    from boxmine.operators import frontier
    from boxmine.operators.slices import mine_by_slices
    from boxmine.operators.splitting import mine_by_splitting

    local = len(pickle.dumps(ctx.local()))
    passes, probe = [0], frontier.probe

    def counted(*a):
        passes[0] += 1
        return probe(*a)

    forms = {
        "splitting, context at workers": (local, 1, lambda: mine_by_splitting(ctx, t, parallel=4)), "splitting, distributed": (0, None, lambda: mine_by_splitting(ctx, t, exec="distributed")),
        "slices, context at workers": (8 * ctx.l * ctx.m + local, 1, lambda: mine_by_slices(ctx, t, base="h", exec="local")), "slices, distributed": (0, 2, lambda: mine_by_slices(ctx, t, base="h", exec="distributed")),
    }
    rows = []
    frontier.probe = counted
    try:
        for name, (sent, reads, run) in forms.items():
            n: list[int] = []
            moved = shuffled_bytes(ctx.spark, lambda: n.append(run().count()))  # noqa: B023
            rows.append((name, sent, moved, passes[0] if reads is None else reads, n[0]))
    finally:
        frontier.probe = probe
    return ctx.spark.createDataFrame(rows, "form string, broadcast bigint, shuffled bigint, passes bigint, boxes bigint")


def exactness(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(missing, spurious, duplicates): boxes (h_set, r_set, c_set) against the true ones."""
    keys = ["h_set", "r_set", "c_set"]
    a, b = found.groupBy(*keys).agg(F.count("*").alias("times")), truth.select(*keys).distinct().withColumn("true", F.lit(True))
    both = a.join(b, keys, "full_outer")
    count = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return both.agg(count(F.col("times").isNull()).alias("missing"), count(F.col("true").isNull()).alias("spurious"), count(F.col("times") > 1).alias("duplicates"))


def speedup_table(spark, times: dict[int, float]) -> DataFrame:
    """(p, seconds, speedup, efficiency) from the seconds with p workers; 1 must be among them."""
    return spark.createDataFrame([(p, s, times[1] / s, times[1] / s / p) for p, s in sorted(times.items())], "p int, seconds double, speedup double, efficiency double")
