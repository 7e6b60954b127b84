"""The splitting search over many machines: tasks with the whole context, or nodes without columns over a distributed context."""

from __future__ import annotations

import pickle
from collections import Counter
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.context import BoxContext
from boxmine.functions import bits
from boxmine.functions.bits import members
from boxmine.operators.compact import Part, Search
from boxmine.operators.splitting import Node, Splitter, turn_back
from boxmine.results import RAW, raw_frame
from boxmine.shipping import ship
from boxmine.storage import written

#: Bytes of what one pass over the signatures asks for; they are sent to all workers.
PROBE_BYTES = 32 << 20
#: Steps of a task below one node before it hands on what is left.
STEPS = 2_000
#: Boxes that a task hands on at a time.
ROWS = 10_000
_TASK = "node binary, at int"


def assign(tasks: list[tuple[Node, int]], p: int, policy: str = "round_robin") -> list[int]:
    """Which of p workers gets each task. `cost`: largest volume first, each to the worker with least so far."""
    if policy == "round_robin":
        return [i % p for i in range(len(tasks))]
    volume = [x.heights.bit_count() * x.rows.bit_count() * x.columns.bit_count() for x, _ in tasks]
    load, out = [0] * p, [0] * len(tasks)
    for i in sorted(range(len(tasks)), key=lambda i: -volume[i]):
        k = load.index(min(load))
        out[i], load[k] = k, load[k] + volume[i]
    return out


def mine_parallel(spark: SparkSession, splitter: Splitter, axes: str, p: int, budget: int | None = None, policy: str = "cost") -> DataFrame:
    """Three phases: the tree grows on the driver until there are tasks enough, tasks are dealt to p partitions, and each searches on its own.

    The context goes to every worker (its size is checked before it becomes local). With a budget, tasks end after so many nodes and what they leave is dealt anew.
    """
    ship(spark)
    front, done = splitter.grow(4 * p)
    boxes = [turn_back((members(x.heights), members(x.rows), members(x.columns)), axes) for x in done]
    out = raw_frame(spark, [(h, r, len(c)) for h, r, c in boxes])
    shared = spark.sparkContext.broadcast((splitter.ctx, splitter.t, splitter.order, splitter.checks))

    schema = pa.schema([("h_ids", pa.list_(pa.int32())), ("r_ids", pa.list_(pa.int32())), ("n_c", pa.int64()), ("node", pa.binary()), ("at", pa.int32())])

    def run(frames):
        ctx, t, order, checks = shared.value
        mine = Splitter(ctx, t, "given", checks)
        mine.blockers = [(h, r, ctx.every & ~ctx.ones[h][r]) for h in order for r in range(ctx.n) if ctx.ones[h][r] != ctx.every]
        for batch in frames:
            found, rest = [], []
            tasks = [(pickle.loads(b), at) for b, at in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)]
            mine.counters = Counter()
            for node, at in mine.search(tasks, budget):
                if at == len(mine.blockers):
                    h, r, c = turn_back((members(node.heights), members(node.rows), members(node.columns)), axes)
                    found.append((h, r, len(c)))
                else:
                    rest.append((pickle.dumps(node), at))
            found = [(*x, None, -1) for x in found] + [(None, None, 0, *x) for x in rest]
            yield pa.RecordBatch.from_pylist([dict(zip(schema.names, x, strict=True)) for x in found], schema)

    while front:
        place = assign(front, p, policy)
        rows = [(pickle.dumps(x), at, k) for (x, at), k in zip(front, place, strict=True)]
        dealt = spark.createDataFrame(rows, _TASK + ", worker int").repartitionByRange(p, "worker").select("node", "at")
        result = dealt.mapInArrow(run, RAW + ", " + _TASK)
        if budget is None:
            return out.union(result.select("h_ids", "r_ids", "n_c"))
        result = written(result, "round")
        out = out.union(result.where("node is null").select("h_ids", "r_ids", "n_c"))
        front = [(pickle.loads(r["node"]), r["at"]) for r in result.where("node is not null").select("node", "at").collect()]  # p * depth at most
    return out


#: Tasks of a worker, at least, before they are dealt: parts of the tree differ much in size.
SPREAD = 8


def mine_compact(ctx: BoxContext, axes: str, t: tuple[int, int, int], order: str, p: int, budget: int | None = None) -> DataFrame:
    """As mine_parallel, over the different columns of the context with their numbers; axes says which are heights, rows and columns."""
    spark = ctx.spark
    ship(spark)
    t = tuple({"h": t[0], "r": t[1], "c": t[2]}[a] for a in axes)
    by_weight = axes[2] == "c"
    data = ctx.compact(axes, by_weight)
    heights = list(range(len(data.rows)))
    if order != "given":
        ones = [int(np.bitwise_count(x).astype(np.int64) @ data.weights) for x in data.rows]
        heights.sort(key=lambda h: (ones[h] if order == "zero_desc" else -ones[h], h))
    search = Search(data, t, heights)
    front, done = search.grow(SPREAD * p)

    def box(search: Search, part: Part, n: int):
        h, r, c = turn_back((members(part.heights), members(part.rows), None if by_weight else search.columns(part)), axes)
        return h, r, n if by_weight else len(c)

    out = raw_frame(spark, [box(search, *x) for x in done])
    if not front:
        return out
    shared = ctx.shared(axes, by_weight)
    schema = pa.schema([("h_ids", pa.list_(pa.int32())), ("r_ids", pa.list_(pa.int32())), ("n_c", pa.int64()), ("node", pa.binary())])

    def run(batches, dealt: list[list[tuple]]):
        for b in batches:
            mine, rows = Search(shared.value, t, heights), []
            for part, n in mine.search([Part(*x) for k in b.column(0).to_pylist() for x in dealt[k]], budget):
                rows.append((None, None, 0, pickle.dumps(tuple(part))) if n < 0 else (*box(mine, part, n), None))
                if len(rows) == ROWS:
                    yield pa.RecordBatch.from_pylist([dict(zip(schema.names, x, strict=True)) for x in rows], schema)
                    rows = []
            yield pa.RecordBatch.from_pylist([dict(zip(schema.names, x, strict=True)) for x in rows], schema)

    while front:
        dealt: list[list[tuple]] = [[] for _ in range(p)]
        for x, k in zip(front, assign([(Node(x.heights, x.rows, 1), 0) for x in front], p, "cost"), strict=True):
            dealt[k].append(tuple(x))
        # a number a task; its nodes are in the function
        result = spark.range(0, p, 1, p).mapInArrow(partial(run, dealt=dealt), RAW + ", node binary")
        if budget is None:
            return out.union(result.select("h_ids", "r_ids", "n_c"))
        result = written(result, "round")
        out = out.union(result.where("node is null").select("h_ids", "r_ids", "n_c"))
        front = [Part(*pickle.loads(r["node"])) for r in result.where("node is not null").select("node").collect()]  # p * depth at most
    return out


def probe(ctx: BoxContext, base: DataFrame, needs: DataFrame, most: int) -> DataFrame:
    """needs (k0, k1, ...: bits that columns must have; `most` rows at most) with n, how many columns have them, and a0, a1, ..., the bits that all of those share; without those that
    no column has. A pass over the signatures serves as many needs as fit PROBE_BYTES, which go to all workers."""
    ks = [f"k{w}" for w in range(len(ctx.words))]
    parts = max(1, -(-most * (8 * len(ks) + 16) // PROBE_BYTES))
    out = None
    for i in range(parts):
        part = needs.where(F.pmod(F.xxhash64(*ks), F.lit(parts)) == i)
        met = base.join(F.broadcast(part), bits.contains(ctx.words, ks))
        told = met.groupBy(*ks).agg(F.sum("weight").alias("n"), *[F.bit_and(w).alias(f"a{i}") for i, w in enumerate(ctx.words)])
        out = told if out is None else out.union(told)
    return out


def mine_distributed(ctx: BoxContext, t: tuple[int, int, int], order: str = "zero_desc", checks: frozenset[str] | None = None) -> DataFrame:
    """Level by level, with nodes, answers and columns at the workers; the driver sees counts only.

    A node is heights, rows and the bits its columns must have. Sons that keep their columns are searched in a task, STEPS at a time; those that drop columns
    wait until a pass over the signatures has told what is left, for all of a level at once. Each level is written.
    """
    from boxmine.operators.splitting import CHECKS

    checks, spark = CHECKS if checks is None else checks, ctx.spark
    l, n = ctx.l, ctx.n
    if l < t[0] or n < t[1] or ctx.m < t[2]:
        return raw_frame(spark, [])
    ship(spark)
    base = written(ctx.compacted(), "signatures")
    heights = list(range(l))
    if order != "given":
        zeros = {r["h"]: r["zeros"] for r in ctx.stats().collect()}  # a row a height
        heights.sort(key=lambda h: (-zeros[ctx.h_labels[h]] if order == "zero_desc" else zeros[ctx.h_labels[h]], h))
    k = len(ctx.words)
    ks, width = [f"k{w}" for w in range(k)], l * n
    masks = ["hs", "rs", "ht", "rt"]
    schema = ", ".join([RAW, *[f"{x} binary" for x in masks], "settled boolean", *[f"{x} bigint" for x in ks]])
    arrow = pa.schema([("h_ids", pa.list_(pa.int32())), ("r_ids", pa.list_(pa.int32())), ("n_c", pa.int64()), *[(x, pa.binary()) for x in masks], ("settled", pa.bool_()), *[(x, pa.int64()) for x in ks]])

    def run(batches):
        search = _Dataless(l, n, t, heights, checks)
        for b in batches:
            rows = []
            cols = [b.column(x).to_pylist() for x in [*masks, "settled", *ks, "n", *[f"a{w}" for w in range(k)]]]
            for row in zip(*cols, strict=True):
                node = tuple(int.from_bytes(x, "little") for x in row[:4])
                need, size, both = bits.from_words(row[5 : 5 + k]), row[5 + k], bits.from_words(row[6 + k :])
                for done, (hs, rs, ht, rt), settled, wants in search.go(node, row[4], need, both):
                    head = (members(hs), members(rs), size, None, None, None, None) if done else (None, None, None, *[x.to_bytes(-(-max(l, n) // 8), "little") for x in (hs, rs, ht, rt)])
                    rows.append((*head, settled, *bits.to_words(wants, width)))
            yield pa.RecordBatch.from_pylist([dict(zip(arrow.names, r, strict=True)) for r in rows], arrow)

    whole = [x.to_bytes(-(-max(l, n) // 8), "little") for x in ((1 << l) - 1, (1 << n) - 1, 0, 0)]
    waiting = spark.createDataFrame([(*whole, True, *[0] * k)], ", ".join([*[f"{x} binary" for x in masks], "settled boolean", *[f"{x} bigint" for x in ks]]))
    boxes, n_waiting = raw_frame(spark, []), 1
    while n_waiting:
        told = waiting.join(probe(ctx, base, waiting.select(*ks).distinct(), n_waiting), ks).where(F.col("n") >= t[2])
        level = written(told.repartition(spark.sparkContext.defaultParallelism).mapInArrow(run, schema), "level")
        boxes = boxes.union(level.where("h_ids is not null").select("h_ids", "r_ids", "n_c"))
        waiting = level.where("h_ids is null").select(*masks, "settled", *ks)
        n_waiting = waiting.count()
    return boxes


class _Dataless:
    """What can be searched below a node without looking at columns: all that needs is known of them is the bits that they share."""

    def __init__(self, l: int, n: int, t: tuple[int, int, int], heights: list[int], checks: frozenset[str]):
        self.l, self.n, self.t, self.heights, self.checks = l, n, t, heights, checks

    def open_height(self, hs: int, rs: int, both: int) -> bool:
        return any(not hs >> h & 1 and rs & ~(both >> h * self.n) == 0 for h in range(self.l))

    def open_row(self, hs: int, rs: int, both: int) -> bool:
        out = [r for r in range(self.n) if not rs >> r & 1]
        hh = members(hs)
        return any(all(both >> (h * self.n + r) & 1 for h in hh) for r in out)

    def go(self, node: tuple[int, int, int, int], settled: bool, need: int, both: int) -> Iterator[tuple[bool, tuple[int, int, int, int], bool, int]]:
        """(is it a box, (heights, rows, and those settled), need columns not be looked into, bits needed). A node that is not settled has just lost columns: its closedness is still to be checked."""
        hs, rs, *_ = node
        if not settled and (("h_open" in self.checks and self.open_height(hs, rs, both)) or ("r_open" in self.checks and self.open_row(hs, rs, both))):
            return
        stack, steps = [node], 0
        while stack:
            if steps == STEPS:  # the rest goes on as nodes of their own
                yield from ((False, x, True, need) for x in stack)
                return
            steps += 1
            hs, rs, ht, rt = stack.pop()
            cut = next(((h, x & -x) for h in self.heights if hs >> h & 1 and (x := rs & ~(both >> h * self.n))), None)
            if cut is None:
                yield True, (hs, rs, ht, rt), True, need
                continue
            h, low = cut
            left, middle = hs & ~(1 << h), rs & ~low
            if left.bit_count() >= self.t[0] and not ("h_track" in self.checks and ht >> h & 1) and not ("r_open" in self.checks and self.open_row(left, rs, both)):
                stack.append((left, rs, ht, rt))
            if middle.bit_count() >= self.t[1] and not ("r_track" in self.checks and rt & low) and not ("h_open" in self.checks and self.open_height(hs, middle, both)):
                stack.append((hs, middle, ht | 1 << h, rt))
            yield False, (hs, rs, ht | 1 << h, rt | low), False, need | low << h * self.n
