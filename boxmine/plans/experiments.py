"""The experiments: how methods and their settings compare, on the given tables. Each yields rows with the same columns; counters stand beside seconds, for
seconds depend on the machine. As queries they run whenever they are called: a plan can't time itself.

    python -m boxmine.plans.experiments [folder of tables] [names]
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

from boxmine.context import BoxContext, ContextSpec
from boxmine.operators.slices import MAX_SUBSETS, mine_by_slices
from boxmine.operators.splitting import Splitter, mine_by_splitting
from boxmine.shipping import ship
from boxmine.sources import tables


def timed(f: Callable[[], DataFrame]) -> tuple[float, int]:
    began = time.perf_counter()
    n = f().count()
    return round(time.perf_counter() - began, 3), n


def loaded(ctx: BoxContext) -> BoxContext:
    """With what is kept of a context in place, so that the first run isn't charged for it."""
    ctx.local()
    return ctx


def nodes(ctx: BoxContext, t: tuple[int, int, int], order: str) -> tuple[float, int, int]:
    """Seconds, nodes and boxes of a splitting run on the driver, short axes first."""
    axes = ctx.auto_axes()
    s = Splitter(ctx.local().transposed(axes), tuple({"h": t[0], "r": t[1], "c": t[2]}[a] for a in axes), order)
    began = time.perf_counter()
    found = sum(1 for _ in s.search([(x, 0) for x in s.root()]))
    return round(time.perf_counter() - began, 3), s.counters["nodes"], found


def slice_order(spark: SparkSession, d: str) -> Iterator[tuple]:
    """Orders of the slices while each threshold rises."""
    ctx = loaded(tables.context(spark, d, "w4"))
    for t in ((2, 2, ctx.m // 5), (3, 2, ctx.m // 5), (4, 2, ctx.m // 5), (2, 3, ctx.m // 5), (2, 4, ctx.m // 5), (2, 2, ctx.m * 9 // 40), (2, 2, ctx.m // 4)):
        for order in ("zero_desc", "given", "zero_asc"):
            yield *t, order, *nodes(ctx, t, order)


def both(ctx: BoxContext, t: tuple[int, int, int], with_h: bool, parallel: int = 8) -> tuple:
    """Seconds of slices over rows, over heights (none if left out) and of splitting; boxes, and whether all agree."""
    a, n = timed(lambda: mine_by_slices(ctx, t, base="r", parallel=parallel))
    h, k = timed(lambda: mine_by_slices(ctx, t, base="h", parallel=parallel)) if with_h else (None, n)
    b, m = timed(lambda: mine_by_splitting(ctx, t, parallel=parallel))
    return a, h, b, n, n == k == m


def vary_min_c(spark: SparkSession, d: str) -> Iterator[tuple]:
    """Slice combination on either short axis against splitting while the columns' threshold rises, on both sets (heights of the second are too many to combine in reasonable time)."""
    for w in ("w4", "w5"):
        ctx = loaded(tables.context(spark, d, w))
        for share in (0.14, 0.16, 0.18, 0.20, 0.25):
            t = (2, 2, max(1, int(ctx.m * share)))
            yield w, *t, *both(ctx, t, w == "w4")
        del ctx  # before the next is made


def vary_min_h_r(spark: SparkSession, d: str) -> Iterator[tuple]:
    """The same while the threshold of heights or of rows rises, that of columns fixed."""
    for w in ("w4", "w5"):
        ctx = loaded(tables.context(spark, d, w))
        for i in (0, 1):
            for x in (2, 3, 4):
                t = [2, 2, max(1, int(ctx.m * 0.16))]
                t[i] = x
                yield w, *t, *both(ctx, tuple(t), False)
        del ctx  # before the next is made


def processors(spark: SparkSession, d: str) -> Iterator[tuple]:
    """Both methods in p tasks, on the second set. Beyond the machine's cores more tasks are no more processors."""
    ctx = loaded(tables.context(spark, d, "w5"))
    t = (2, 2, max(1, int(ctx.m * 0.14)))
    mine_by_splitting(ctx, t, parallel=8).count()  # workers are up
    for method, f in {"slices": lambda p: mine_by_slices(ctx, t, base="r", parallel=p), "splitting": lambda p: mine_by_splitting(ctx, t, parallel=p)}.items():
        first = None
        for p in (1, 2, 4, 8, 16, 32):
            s, n = timed(lambda: f(p))  # noqa: B023
            first = first or s
            yield method, p, s, round(first / s, 3), round(first / s / p, 3), n


def vary_heights(spark: SparkSession, d: str, run: int = 8) -> Iterator[tuple]:
    """More and more days as heights, five kinds of events, users as columns, some 35% ones: seven sets, each by both methods, in tasks as many as `run` says."""
    for l in (8, 10, 12, 14, 16, 18, 20):
        ctx = loaded(BoxContext.from_facts(tables.days_events_users(spark, d, l), ContextSpec("h", "r", "c", "v", binarizer="presence")))
        t = (2, 2, max(2, ctx.m // 50))
        b, n = timed(lambda: mine_by_splitting(ctx, t, parallel=run))  # noqa: B023
        a, k = timed(lambda: mine_by_slices(ctx, t, base="h", parallel=run))  # noqa: B023
        yield l, b, a, sum(_choose(l, i) for i in range(2, l + 1)), n, n == k


def _choose(n: int, k: int) -> int:
    from math import comb

    return comb(n, k)


def large(spark: SparkSession, d: str) -> Iterator[tuple]:
    """Sizes of parts x months x suppliers, 50 x 83 with some 14% ones: splitting in 1 and in 8 tasks while the columns' threshold rises. Either short axis has over MAX_SUBSETS sets: slice combination refuses."""
    ctx = loaded(tables.context(spark, d, "w11"))
    for share in (0.035, 0.04):
        t = (2, 1, max(2, int(ctx.m * share)))
        one, n = timed(lambda: mine_by_splitting(ctx, t, parallel=1))  # noqa: B023
        eight, k = timed(lambda: mine_by_splitting(ctx, t, parallel=8))  # noqa: B023
        yield *t, one, eight, n, n == k, 2 ** min(ctx.l, ctx.n) <= MAX_SUBSETS


_T = "min_h int, min_r int, min_c int"
EXPERIMENTS: dict[str, tuple[Callable[[SparkSession, str], Iterator[tuple]], str]] = {
    "slice_order": (slice_order, f"{_T}, height_order string, seconds double, nodes bigint, boxes bigint"),
    "vary_min_c": (vary_min_c, f"data string, {_T}, slices_r double, slices_h double, splitting double, boxes bigint, same boolean"),
    "vary_min_h_r": (vary_min_h_r, f"data string, {_T}, slices_r double, slices_h double, splitting double, boxes bigint, same boolean"),
    "processors": (processors, "method string, p int, seconds double, speedup double, efficiency double, boxes bigint"),
    "vary_heights": (vary_heights, "heights int, splitting double, slices_h double, sets_of_slices bigint, boxes bigint, same boolean"),
    "large": (large, f"{_T}, tasks_1 double, tasks_8 double, boxes bigint, same boolean, slices_start boolean"),
}


def result(spark: SparkSession, d: str, name: str) -> DataFrame:
    run, schema = EXPERIMENTS[name]
    return spark.createDataFrame(list(run(spark, d)), schema)  # a row a setting


def main(args: list[str]) -> None:
    d = args[0] if args else "/root/testdata/sf0.1"
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    ship(spark)
    for name in args[1:] or EXPERIMENTS:
        run, schema = EXPERIMENTS[name]
        print(f"# {name}: {schema}")
        for row in run(spark, d):
            print(*row, sep="\t", flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
