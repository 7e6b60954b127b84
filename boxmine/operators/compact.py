"""The splitting search over the different columns of a local context, with what is settled looked ahead.

A column counts as often as it occurs. A node's settled heights and rows are in every box below it, so that columns with a zero there, heights and rows that
leave too few columns, and columns with too few heights go at once; heights and rows without a zero are settled. The three sons of a zero are those of
`splitting`, no box is in two of them, and what is reported is checked for closedness, so answers are the same.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np

from boxmine.context import LocalContext
from boxmine.functions.bits import WORD, members


#: Columns that a node looks at together: what is made of them on the way is wider than they are.
BLOCK = 1 << 16
#: Bytes of columns that waiting nodes hold while the tree grows; beyond, they take them anew.
HELD = 1 << 24


class Compact(NamedTuple):
    """rows[h][i]: the rows of the i-th different column in slice h, as bits; weights: how many columns are like it; place: the number of each column's like."""

    n: int
    rows: np.ndarray
    weights: np.ndarray
    place: np.ndarray | None


def compacted(ctx: LocalContext, distinct: bool = True) -> Compact:
    """distinct: columns alike become one; otherwise each stays, in its place."""
    if ctx.n > WORD:
        raise ValueError(f"rows are {WORD} at most here")
    word = next((x for x in (np.uint8, np.uint16, np.uint32) if ctx.n <= np.iinfo(x).bits), np.int64)  # the search reads all of it at every node
    rows = np.zeros((ctx.l, ctx.m), word)
    for h in range(ctx.l):
        for r in range(ctx.n):
            on = np.unpackbits(np.frombuffer(ctx.ones[h][r].to_bytes(-(-ctx.m // 8), "little"), np.uint8), bitorder="little", count=ctx.m)
            rows[h] |= on.astype(word) << r
    if not distinct or not ctx.m or not ctx.l:
        return Compact(ctx.n, rows, np.ones(ctx.m, np.int64), None)
    per = max(1, WORD // max(1, ctx.n))  # heights whose rows fit a word
    keys = []
    for i in range(0, ctx.l, per):
        key = np.zeros(ctx.m, np.int64)
        for j, h in enumerate(range(i, min(ctx.l, i + per))):
            key |= rows[h].astype(np.int64) << (j * ctx.n)
        keys.append(key)
    by = np.lexsort(keys)
    new = np.ones(ctx.m, bool)
    new[1:] = False
    for key in keys:
        new[1:] |= key[by[1:]] != key[by[:-1]]
    at, place = np.flatnonzero(new), np.zeros(ctx.m, np.int32)
    place[by] = np.cumsum(new) - 1
    return Compact(ctx.n, np.ascontiguousarray(rows[:, by[at]]), np.diff(np.append(at, ctx.m)), place)


def holding(data: Compact, heights: list[int], rows: int) -> np.ndarray:
    """Which of the different columns are one all over heights x rows."""
    return (np.bitwise_and.reduce(data.rows[heights], axis=0) & rows) == rows


class Part(NamedTuple):
    """Heights, rows, and those of them that are settled, as bits."""

    heights: int
    rows: int
    h_track: int = 0
    r_track: int = 0


class Search:
    def __init__(self, data: Compact, t: tuple[int, int, int], order: list[int]):
        self.data, self.t, self.order = data, t, order
        self.l = len(data.rows)
        self.weights = data.weights.astype(np.float64)  # exact up to 2^53 columns, and products with them are those of BLAS
        self.tally = np.min_scalar_type(self.l)
        self.counters: Counter[str] = Counter()

    def root(self) -> list[Part]:
        return [Part((1 << self.l) - 1, (1 << self.data.n) - 1)] if self.l >= self.t[0] and self.data.n >= self.t[1] and int(self.data.weights.sum()) >= self.t[2] else []

    def reduced(self, part: Part, rows: np.ndarray, w: np.ndarray) -> tuple[Part, np.ndarray, np.ndarray, list[int]] | None:
        """The node without what can't be in its boxes, its columns, and the rows that these share in each slice; None if it has no box."""
        least_h, least_r, least_c = self.t
        hs, rs, ht, rt = part
        while True:
            if hs.bit_count() < least_h or rs.bit_count() < least_r:
                return None
            if hs.bit_count() == least_h:
                ht = hs
            if rs.bit_count() == least_r:
                rt = rs
            at = members(hs)
            fixed = [i for i, h in enumerate(at) if ht >> h & 1]
            fits, keep = np.empty((len(at), len(w)), bool), np.empty(len(w), bool)
            for i in range(0, len(w), BLOCK):
                some = slice(i, i + BLOCK)
                held = rows[:, some] if len(at) == self.l else rows[at, some]
                fit = (held & rt) == rt
                if rt.bit_count() < least_r:
                    fit &= np.bitwise_count(held & rs) >= least_r
                fits[:, some], keep[some] = fit, np.add.reduce(fit.view(np.uint8), axis=0, dtype=self.tally) >= least_h
                if fixed:
                    keep[some] &= np.logical_and.reduce(fit[fixed], axis=0)
            kept = np.flatnonzero(keep)
            if len(kept) < len(w):
                rows, w, fits = rows.take(kept, axis=1), w.take(kept), fits.take(kept, axis=1)
            if w.sum() < least_c:
                return None
            new_h, new_r = hs, rs
            counts = sum((fits[:, i : i + BLOCK] @ w[i : i + BLOCK] for i in range(0, len(w), BLOCK)), np.zeros(len(at)))
            for h, n in zip(at, counts.tolist(), strict=True):
                if n < least_c:
                    new_h &= ~(1 << h)
            if ht and (unsettled := members(rs & ~rt)):
                both = np.bitwise_and.reduce(rows[members(ht)], axis=0)
                masks = np.array([1 << r for r in unsettled], rows.dtype)[:, None]
                counts = sum((((both[i : i + BLOCK] & masks) != 0) @ w[i : i + BLOCK] for i in range(0, len(w), BLOCK)), np.zeros(len(unsettled)))
                for r, n in zip(unsettled, counts.tolist(), strict=True):
                    if n < least_c:
                        new_r &= ~(1 << r)
            if ht & ~new_h or rt & ~new_r:
                return None
            if (new_h, new_r) == (hs, rs):
                break
            hs, rs = new_h, new_r
        shared = np.bitwise_and.reduce(rows, axis=1).tolist()
        every = (1 << self.data.n) - 1
        for h, x in enumerate(shared):
            if hs >> h & 1:
                every &= x
                if not rs & ~x:
                    ht |= 1 << h
            elif not rs & ~x:
                return None  # a height outside extends every box below
        if every & ~rs:
            return None
        return Part(hs, rs, ht, rt | every), rows, w, shared

    def split(self, node: tuple[Part, np.ndarray, np.ndarray, list[int]]) -> list[Part] | None:
        """The sons of a node, not reduced yet. None if the node has no zero."""
        (hs, rs, ht, rt), _, _, shared = node
        cut = next(((h, x) for h in self.order if hs >> h & 1 and (x := rs & ~shared[h])), None)
        if cut is None:
            return None
        h, x = 1 << cut[0], cut[1] & rt or cut[1]
        r = x & -x
        made = [] if ht & h else [Part(hs & ~h, rs, ht, rt)]
        if not rt & r:
            made.append(Part(hs, rs & ~r, ht | h, rt))
        made.append(Part(hs, rs, ht | h, rt | r))
        return made

    def sons(self, node: tuple[Part, np.ndarray, np.ndarray, list[int]]) -> list | None:
        """None if the node has no zero."""
        made = self.split(node)
        return None if made is None else [son for p in made if (son := self.reduced(p, *node[1:3]))]

    def grow(self, least: int) -> tuple[list[Part], list[tuple[Part, int]]]:
        """Breadth first until there are so many nodes: (open nodes, boxes with their number of columns). Nodes that wait have columns up to HELD of a level, others take them anew."""
        every = self.data.rows, self.weights
        front = [x for p in self.root() if (x := self.reduced(p, *every))]
        done: list[tuple[Part, int]] = []
        while front and len(front) < least:
            nxt, held = [], 0
            for node in front:
                node = node if len(node) > 1 else self.reduced(node[0], *every)
                made = self.split(node)
                if made is None:
                    done.append((node[0], int(node[2].sum())))
                    continue
                for p in made:
                    if son := self.reduced(p, *node[1:3]):
                        held += son[1].nbytes + son[2].nbytes
                        nxt.append(son if held <= HELD else son[:1])
            front = nxt
        return [x[0] for x in front], done

    def search(self, parts: list[Part], budget: int | None = None) -> Iterator[tuple[Part, int]]:
        """Depth first. Yields boxes with their number of columns; out of budget, what is left with -1."""
        todo, stack = list(parts), []
        while todo or stack:
            if budget is not None and self.counters["nodes"] >= budget:
                yield from ((x[0], -1) for x in stack)
                yield from ((x, -1) for x in todo)
                return
            if not stack:
                node = self.reduced(todo.pop(), self.data.rows, self.weights)
                if node is None:
                    continue
                stack.append(node)
            node = stack.pop()
            self.counters["nodes"] += 1
            sons = self.sons(node)
            if sons is None:
                self.counters["boxes"] += 1
                yield node[0], int(node[2].sum())
            else:
                stack += sons

    def columns(self, part: Part) -> list[int]:
        """Places of a box's columns among the different ones."""
        return np.flatnonzero(holding(self.data, members(part.heights), part.rows)).tolist()
