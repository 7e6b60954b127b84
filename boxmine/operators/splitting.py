"""Mining by splitting on zeros.

A node is a box of heights, rows and columns that may hold zeros. The first slice-row with zeros in it splits it in three: without the
height, without the row, without the zero columns. Nodes go when a side gets too small, when they would drop a height or row that their
path has settled to keep, or when a height or row outside could be added; what has no zeros left is a closed box, found once.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

from pyspark.sql import DataFrame

from boxmine.context import BoxContext, LocalContext
from boxmine.functions.bits import WORD, members
from boxmine.results import decode, raw_frame

#: size: thresholds; h_track, r_track: settled heights and rows; h_open, r_open: closedness.
CHECKS = frozenset({"h_track", "r_track", "h_open", "r_open"})


class Node(NamedTuple):
    heights: int
    rows: int
    columns: int
    h_track: int = 0
    r_track: int = 0


class Splitter:
    """The search on one machine, over sets of columns."""

    def __init__(self, ctx: LocalContext, t: tuple[int, int, int], order: str = "zero_desc", checks: frozenset[str] = CHECKS):
        self.ctx, self.t, self.checks = ctx, t, checks
        heights = list(range(ctx.l))
        if order != "given":
            heights.sort(key=lambda h: (-ctx.zeros(h) if order == "zero_desc" else ctx.zeros(h), h))
        self.order = heights
        every = ctx.every
        self.blockers = [(h, r, every & ~ctx.ones[h][r]) for h in heights for r in range(ctx.n) if ctx.ones[h][r] != every]
        self.counters: Counter[str] = Counter()

    def root(self) -> list[Node]:
        c = self.ctx
        fits = c.l >= self.t[0] and c.n >= self.t[1] and c.m >= self.t[2] and min(self.t) >= 1
        return [Node((1 << c.l) - 1, (1 << c.n) - 1, c.every)] if fits else []

    def hits(self, node: Node, i: int) -> bool:
        h, r, zeros = self.blockers[i]
        return bool(node.heights >> h & 1 and node.rows >> r & 1 and node.columns & zeros)

    def open_height(self, node: Node) -> bool:
        rows = members(node.rows)
        return any(not node.heights >> h & 1 and all(self.ctx.ones[h][r] & node.columns == node.columns for r in rows) for h in range(self.ctx.l))

    def open_row(self, node: Node) -> bool:
        heights = members(node.heights)
        return any(not node.rows >> r & 1 and all(self.ctx.ones[h][r] & node.columns == node.columns for h in heights) for r in range(self.ctx.n))

    def sons(self, node: Node, i: int) -> list[tuple[str, Node, str]]:
        """(branch, son, fate) for the three sons of a node at a blocker that hits it."""
        h, r, zeros = self.blockers[i]
        keep_h, keep_r = node.h_track | 1 << h, node.r_track | 1 << r
        made = (
            ("left", node._replace(heights=node.heights & ~(1 << h))),
            ("middle", node._replace(rows=node.rows & ~(1 << r), h_track=keep_h)),
            ("right", node._replace(columns=node.columns & ~zeros, h_track=keep_h, r_track=keep_r)),
        )
        return [(branch, son, self.fate(branch, son, node, h, r)) for branch, son in made]

    def fate(self, branch: str, son: Node, node: Node, h: int, r: int) -> str:
        size = {"left": son.heights, "middle": son.rows, "right": son.columns}[branch].bit_count()
        on = self.checks
        if size < self.t[("left", "middle", "right").index(branch)]:
            return "support"
        if branch == "left" and "h_track" in on and node.h_track >> h & 1:
            return "h_track"
        if branch == "middle" and "r_track" in on and node.r_track >> r & 1:
            return "r_track"
        if branch != "left" and "h_open" in on and self.open_height(son):
            return "h_open"
        if branch != "middle" and "r_open" in on and self.open_row(son):
            return "r_open"
        return "kept"

    def search(self, nodes: list[tuple[Node, int]], budget: int | None = None) -> Iterator[tuple[Node, int]]:
        """Depth first from (node, blocker) pairs. Yields finished nodes with the place len(blockers); out of budget, what is left with its place."""
        stack, last = list(nodes), len(self.blockers)
        while stack:
            if budget is not None and self.counters["nodes"] >= budget:
                yield from stack
                return
            node, i = stack.pop()
            while i < last and not self.hits(node, i):
                i += 1
            self.counters["nodes"] += 1
            if i == last:
                self.counters["boxes"] += 1
                yield node, last
                continue
            for _, son, fate in self.sons(node, i):
                if fate == "kept":
                    stack.append((son, i + 1))
                else:
                    self.counters[fate] += 1

    def grow(self, least: int) -> tuple[list[tuple[Node, int]], list[Node]]:
        """Breadth first until there are so many nodes: (open nodes, finished ones)."""
        front, done = [(n, 0) for n in self.root()], []
        while front and len(front) < least:
            nxt = []
            for node, i in front:
                while i < len(self.blockers) and not self.hits(node, i):
                    i += 1
                self.counters["nodes"] += 1
                if i == len(self.blockers):
                    done.append(node)
                    continue
                for _, son, fate in self.sons(node, i):
                    if fate == "kept":
                        nxt.append((son, i + 1))
                    else:
                        self.counters[fate] += 1
            front = nxt
        return front, done

    def trace(self) -> Iterator[tuple[int, Node | None, str, Node, str]]:
        """(level, parent, branch, node, fate): level by level, one blocker each; nodes that it doesn't hit stay as they are."""
        alive = self.root()
        for i in range(len(self.blockers)):
            nxt = []
            for node in alive:
                if not self.hits(node, i):
                    yield i + 1, node, "same", node, "kept"
                    nxt.append(node)
                    continue
                for branch, son, fate in self.sons(node, i):
                    yield i + 1, node, branch, son, fate
                    if fate == "kept":
                        nxt.append(son)
            alive = nxt


def box_of(node: Node) -> tuple[list[int], list[int], int]:
    return members(node.heights), members(node.rows), node.columns.bit_count()


def turn_back(box: tuple[list[int], list[int], list[int]], axes: str) -> tuple[list[int], list[int], list[int]]:
    at = dict(zip(axes, box, strict=True))
    return at["h"], at["r"], at["c"]


def mine_by_splitting(
    ctx: BoxContext, t: tuple[int, int, int], order: str = "zero_desc", transpose: bool = True, checks: frozenset[str] = CHECKS, exec: str = "auto", parallel: int | None = None, budget: int | None = None
) -> DataFrame:
    """All frequent closed boxes as (h_ids, r_ids, n_c), at thresholds (heights, rows, columns).

    order: of the heights, `given`, `zero_desc` or `zero_asc`. transpose: short axes first. exec: `auto` takes many tasks with the whole context at each worker if it
    fits, else `distributed` (neither columns nor nodes leave the workers); `local` is one search on the driver, unless there is `parallel`. parallel: number of
    tasks. budget: nodes of a task before it hands back the rest for another round. In tasks, with all checks, the search is that of `compact`.
    """
    if min(t) < 1:
        raise ValueError("thresholds are 1 at least")
    from boxmine.context import LOCAL_BYTES
    from boxmine.operators.frontier import mine_compact, mine_distributed, mine_parallel

    if exec == "distributed" or (exec == "auto" and ctx.local_bytes > LOCAL_BYTES):
        return mine_distributed(ctx, t, order, checks)
    axes = ctx.auto_axes() if transpose else "hrc"
    size = {"h": ctx.l, "r": ctx.n, "c": ctx.m}
    if checks == CHECKS and (parallel or budget or exec == "auto"):
        if size[axes[1]] > WORD >= size[axes[0]]:
            axes = axes[1] + axes[0] + axes[2]  # rows are bits of a word
        if size[axes[1]] <= WORD:
            return mine_compact(ctx, axes, t, order, parallel or ctx.spark.sparkContext.defaultParallelism, budget)
    local = ctx.local()
    if axes != "hrc":
        local = local.transposed(axes)
    turned = tuple({"h": t[0], "r": t[1], "c": t[2]}[a] for a in axes)
    splitter = Splitter(local, turned, order, checks)
    if parallel or budget or exec == "auto":
        return mine_parallel(ctx.spark, splitter, axes, parallel or ctx.spark.sparkContext.defaultParallelism, budget)
    rows = []
    for node, _ in splitter.search([(n, 0) for n in splitter.root()]):
        h, r, c = turn_back((members(node.heights), members(node.rows), members(node.columns)), axes)
        rows.append((h, r, len(c)))
    return raw_frame(ctx.spark, rows)


def split_boxes(ctx: BoxContext, t: tuple[int, int, int], **how) -> DataFrame:
    return decode(ctx, mine_by_splitting(ctx, t, **how))


def split_trace(ctx: BoxContext, t: tuple[int, int, int], order: str = "given") -> DataFrame:
    """(level, branch, h_set, r_set, c_set, fate): what becomes of every node, for small contexts."""
    s = Splitter(ctx.local(), t, order)
    cs = [r["c"] for r in ctx.signatures.select("c").orderBy("c").collect()]
    name = lambda mask, xs: ",".join(xs[i] for i in members(mask))
    rows = [(level, branch, name(x.heights, ctx.h_labels), name(x.rows, ctx.r_labels), name(x.columns, cs), fate) for level, _, branch, x, fate in s.trace()]
    return ctx.spark.createDataFrame(rows, "level int, branch string, h_set string, r_set string, c_set string, fate string")
