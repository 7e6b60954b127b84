"""Supports of two axes in the third, and what follows from them: completeness, closedness, closure."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxmine.context import BoxContext
from boxmine.functions import bits


def need_words(ctx: BoxContext, hs: list[str], rs: list[str]) -> list[int]:
    mask = 0
    for h in hs:
        for r in rs:
            mask |= 1 << (ctx.h_labels.index(h) * ctx.n + ctx.r_labels.index(r))
    return bits.to_words(mask, ctx.bits)


def holds(ctx: BoxContext, hs: list[str], rs: list[str]):
    out = F.lit(True)
    for w, k in zip(ctx.words, need_words(ctx, hs, rs), strict=True):
        out = out & (F.col(w).bitwiseAND(F.lit(k).cast("bigint")) == k)
    return out


def support_columns(ctx: BoxContext, hs: list[str], rs: list[str]) -> DataFrame:
    """Columns that are one all over hs x rs."""
    return ctx.signatures.where(holds(ctx, hs, rs)).select("c")


def common(ctx: BoxContext, cs: DataFrame | list[str]) -> list[int] | None:
    """The bits that all columns share, as one mask: [mask]; None if there is no such column."""
    df = ctx.signatures.join(cs, "c", "left_semi") if isinstance(cs, DataFrame) else ctx.signatures.where(F.col("c").isin(cs))
    row = df.agg(F.count("*").alias("n"), *[F.bit_and(w).alias(w) for w in ctx.words]).first()
    return [bits.from_words([row[w] for w in ctx.words])] if row["n"] else None


def support_rows(ctx: BoxContext, hs: list[str], cs: DataFrame | list[str]) -> list[str]:
    """Rows that are one all over hs x cs."""
    both = common(ctx, cs)
    at = [ctx.h_labels.index(h) for h in hs]
    return [x for i, x in enumerate(ctx.r_labels) if both is None or all(both[0] >> (h * ctx.n + i) & 1 for h in at)]


def support_heights(ctx: BoxContext, rs: list[str], cs: DataFrame | list[str]) -> list[str]:
    both = common(ctx, cs)
    at = [ctx.r_labels.index(r) for r in rs]
    return [x for i, x in enumerate(ctx.h_labels) if both is None or all(both[0] >> (i * ctx.n + r) & 1 for r in at)]


def support_counts(ctx: BoxContext, hs: list[str], rs: list[str], cs: list[str]) -> dict[str, int]:
    return {"h": len(support_heights(ctx, rs, cs)), "r": len(support_rows(ctx, hs, cs)), "c": support_columns(ctx, hs, rs).count()}


def is_all_ones(ctx: BoxContext, hs: list[str], rs: list[str], cs: list[str]) -> bool:
    return ctx.signatures.where(F.col("c").isin(cs) & ~holds(ctx, hs, rs)).isEmpty()


def is_closed(ctx: BoxContext, hs: list[str], rs: list[str], cs: list[str]) -> tuple[bool, bool, bool]:
    """For each axis: does nothing outside the box extend an all-ones box? All false if it isn't one."""
    if not is_all_ones(ctx, hs, rs, cs):
        return False, False, False
    return set(support_heights(ctx, rs, cs)) == set(hs), set(support_rows(ctx, hs, cs)) == set(rs), support_columns(ctx, hs, rs).count() == len(set(cs))


def is_frequent(n_h: int, n_r: int, n_c: int, t: tuple[int, int, int]) -> bool:
    return n_h >= t[0] and n_r >= t[1] and n_c >= t[2]


def frequent(n_h: Column, n_r: Column, n_c: Column, t: tuple[int, int, int]) -> Column:
    """is_frequent of rows."""
    return (n_h >= t[0]) & (n_r >= t[1]) & (n_c >= t[2])


def close(ctx: BoxContext, hs: list[str], rs: list[str], cs: list[str], order: str = "chr") -> tuple[list[str], list[str], list[str]]:
    """Extends an all-ones box axis by axis, in this order, until nothing changes. Other orders may end in other boxes."""
    box = {"h": sorted(hs), "r": sorted(rs), "c": sorted(cs)}
    while True:
        before = dict(box)
        for axis in order:
            if axis == "c":
                box["c"] = sorted(r["c"] for r in support_columns(ctx, box["h"], box["r"]).collect())
            elif axis == "h":
                box["h"] = support_heights(ctx, box["r"], box["c"])
            else:
                box["r"] = support_rows(ctx, box["h"], box["c"])
        if box == before:
            return box["h"], box["r"], box["c"]


def keep_maximal(boxes: DataFrame) -> DataFrame:
    """Boxes (h_set, r_set, c_set) that lie in no other of them. Compares all with all: for small results."""
    parts = {x: F.split(x, ",") for x in ("h_set", "r_set", "c_set")}
    a, b = boxes.distinct().withColumns({f"a_{k}": v for k, v in parts.items()}), boxes.distinct().select(*[v.alias(f"b_{k}") for k, v in parts.items()])
    inside = F.lit(True)
    for k in parts:
        inside = inside & (F.size(F.array_except(f"a_{k}", f"b_{k}")) == 0)
    larger = F.size("b_h_set") * F.size("b_r_set") * F.size("b_c_set") > F.size("a_h_set") * F.size("a_r_set") * F.size("a_c_set")
    return a.join(b, inside & larger, "left_anti").select(*boxes.columns)
