"""Choices before a run: base axis, orientation, method."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame

from boxmine.context import LOCAL_BYTES, BoxContext
from boxmine.functions.bits import WORD
from boxmine.operators.slices import MAX_SUBSETS, mine_by_slices
from boxmine.operators.splitting import Splitter, mine_by_splitting


def pick_base(ctx: BoxContext) -> str:
    """The shortest axis; of equals heights first."""
    return min("hrc", key=lambda a: {"h": ctx.l, "r": ctx.n, "c": ctx.m}[a])


def estimate_nodes(splitter: Splitter, dives: int = 64, seed: int = 1) -> float:
    """Size of the search tree from random dives: each son counts for all that its siblings would."""
    rng, total = random.Random(seed), 0.0
    for _ in range(dives):
        nodes, weight, i = splitter.root(), 1.0, 0
        node = nodes[0] if nodes else None
        while node is not None:
            total += weight
            while i < len(splitter.blockers) and not splitter.hits(node, i):
                i += 1
            if i == len(splitter.blockers):
                break
            kept = [son for _, son, fate in splitter.sons(node, i) if fate == "kept"]
            weight *= len(kept)
            node, i = (rng.choice(kept), i + 1) if kept else (None, i)
    return total / dives


def choose(ctx: BoxContext, t: tuple[int, int, int]) -> str:
    """`slices` while the base axis is short, for the work of sets of slices doubles with each slice; else `splitting`."""
    base = min(ctx.l, ctx.n, ctx.m)
    other = sorted((ctx.l, ctx.n, ctx.m))[1]
    if base > 30 or 2**base > MAX_SUBSETS or other > WORD:
        return "splitting"
    if ctx.local_bytes > LOCAL_BYTES:
        return "slices" if 2**base <= 4096 else "splitting"
    groups = min(ctx.m, 2**other)
    return "slices" if 2**base * groups <= 8 * estimate_nodes(Splitter(ctx.local(), t)) * max(1, ctx.m // 64) else "splitting"


def mine(ctx: BoxContext, t: tuple[int, int, int], method: str = "auto") -> DataFrame:
    method = choose(ctx, t) if method == "auto" else method
    return mine_by_slices(ctx, t) if method == "slices" else mine_by_splitting(ctx, t)
