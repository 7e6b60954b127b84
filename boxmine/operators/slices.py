"""Mining by combining slices: every set of slices of one base axis is merged to one by AND, its closed rectangles are mined, and those go
whose box some further slice would extend.

Merged slices are kept as weighted row masks: columns with the same mask in a merged slice are one group. The post-filter asks what all columns of
a candidate share, one aggregate for all candidates.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxmine.context import LOCAL_BYTES, BoxContext
from boxmine.functions import bits
from boxmine.operators.rectangles import RECT_MINERS, rect_split
from boxmine.results import RAW, decode, with_need
from boxmine.shipping import ship
from boxmine.storage import written

#: Sets of slices beyond which the method refuses: it grows with 2 to the power of the base axis.
MAX_SUBSETS = 1 << 20


def base_subsets(spark, size: int, least: int) -> DataFrame:
    """(hmask): all subsets with `least` members or more, as bits."""
    if size > 62 or 2**size > MAX_SUBSETS:
        raise ValueError(f"2^{size} sets of slices are too many; take a shorter base axis or the splitting method")
    return spark.range(1, 2**size).select(F.col("id").alias("hmask")).where(F.bit_count("hmask") >= least)


def row_mask(ctx: BoxContext, h: int) -> Column:
    """A column's rows in one slice, as bits of a BIGINT."""
    lo, n = h * ctx.n, ctx.n
    w, off = divmod(lo, bits.WORD)
    part = F.call_function("shiftrightunsigned", F.col(f"s{w}"), F.lit(off))
    if off + n > bits.WORD:
        part = part.bitwiseOR(F.call_function("shiftleft", F.col(f"s{w + 1}"), F.lit(bits.WORD - off)))
    return part.bitwiseAND(F.lit((1 << n) - 1).cast("bigint"))


def merged_slices(ctx: BoxContext, subsets: DataFrame) -> DataFrame:
    """(hmask, rowmask, weight): merged slices, columns grouped by their rows."""
    if ctx.n > bits.WORD:
        raise ValueError(f"rows are {bits.WORD} at most here; transpose the context")
    every = F.lit((1 << ctx.n) - 1).cast("bigint")
    mask = every
    for h in range(ctx.l):
        mask = mask.bitwiseAND(F.when(F.getbit("hmask", F.lit(h)) == 1, F.col(f"m{h}")).otherwise(every))
    rows = ctx.signatures.select(*[row_mask(ctx, h).alias(f"m{h}") for h in range(ctx.l)])
    grouped = rows.groupBy(*rows.columns).agg(F.count("*").alias("weight"))  # columns alike first
    return grouped.join(F.broadcast(subsets)).select("hmask", mask.alias("rowmask"), "weight").groupBy("hmask", "rowmask").agg(F.sum("weight").alias("weight"))  # MAX_SUBSETS rows at most


def rectangles(ctx: BoxContext, merged: DataFrame, t: tuple[int, int, int], rect: str = "split", parallel: int | None = None) -> DataFrame:
    """(hmask, rmask, n_c): closed rectangles of every merged slice. rect: a name of RECT_MINERS, or `sql` for the relational form."""
    if rect == "sql":
        sets = ctx.spark.range(1, 2**ctx.n).select(F.col("id").alias("rmask")).where(F.bit_count("rmask") >= t[1])
        held = merged.join(F.broadcast(sets), F.col("rowmask").bitwiseAND(F.col("rmask")) == F.col("rmask"))
        return held.groupBy("hmask", "rmask").agg(F.sum("weight").alias("n_c"), F.bit_and("rowmask").alias("both")).where((F.col("both") == F.col("rmask")) & (F.col("n_c") >= t[2])).select("hmask", "rmask", "n_c")
    ship(ctx.spark)
    n, mine = ctx.n, RECT_MINERS.get(rect, rect_split)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found = list(mine(pdf["rowmask"].tolist(), pdf["weight"].tolist(), n, t[1], t[2]))
        return pd.DataFrame({"hmask": int(pdf["hmask"].iloc[0]), "rmask": [r for r, _ in found], "n_c": [c for _, c in found]}, columns=["hmask", "rmask", "n_c"]).astype("int64")

    dealt = merged.repartition(parallel, "hmask") if parallel else merged
    return dealt.groupBy("hmask").applyInPandas(run, "hmask bigint, rmask bigint, n_c bigint")


def grouped(masks: np.ndarray, weights: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The different masks, of n bits, and the sums of their weights."""
    if 1 << n <= 4 * len(masks):
        times = np.bincount(masks, weights, 1 << n)
        some = times.nonzero()[0]
        return some, times[some].astype(np.int64)
    some, at = np.unique(masks, return_inverse=True)
    return some, np.bincount(at, weights, len(some)).astype(np.int64)


def rectangles_local(ctx: BoxContext, t: tuple[int, int, int], rect: str = "split", parallel: int | None = None) -> DataFrame:
    """As rectangles of all sets of slices, with the whole context's different columns at every worker: sets are dealt out, and a task merges, groups and mines its own. No shuffle of data."""
    ship(ctx.spark)
    n, mine = ctx.n, RECT_MINERS[rect]
    shared = ctx.shared()  # l x m words, by LOCAL_BYTES bounded

    def run(batches):
        data = shared.value
        for b in batches:
            out = []
            for hmask in b.column(0).to_pylist():
                merged = np.bitwise_and.reduce(data.rows[bits.members(hmask)])
                enough = np.bitwise_count(merged) >= t[1]  # other columns are in no rectangle
                masks, weights = grouped(merged[enough], data.weights[enough], n)
                out += [(hmask, r, c) for r, c in mine(masks, weights, n, t[1], t[2])]
            cols = list(zip(*out, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["hmask", "rmask", "n_c"])

    return base_subsets(ctx.spark, ctx.l, t[0]).repartition(parallel or 32).mapInArrow(run, "hmask bigint, rmask bigint, n_c bigint")


def candidates(ctx: BoxContext, t: tuple[int, int, int], rect: str = "split", parallel: int | None = None, prune_subsets: bool = False, exec: str = "distributed") -> DataFrame:
    """(h_ids, r_ids, n_c): each rectangle with the slices that it came from. exec: `local` (the context at every worker) or `distributed`."""
    if min(t) < 1:
        raise ValueError("thresholds are 1 at least")
    found = masked(ctx, t, rect, parallel, prune_subsets, exec)
    return found.select(bits.ids_of(F.col("hmask"), ctx.l).alias("h_ids"), bits.ids_of(F.col("rmask"), ctx.n).alias("r_ids"), "n_c")


def masked(ctx: BoxContext, t: tuple[int, int, int], rect: str, parallel: int | None, prune_subsets: bool, exec: str) -> DataFrame:
    """Candidates as (hmask, rmask, n_c)."""
    if prune_subsets:
        return pruned(ctx, t, rect)
    if exec == "local" and rect in RECT_MINERS:
        return rectangles_local(ctx, t, rect, parallel)
    return rectangles(ctx, merged_slices(ctx, base_subsets(ctx.spark, ctx.l, t[0])), t, rect, parallel)


def pruned(ctx: BoxContext, t: tuple[int, int, int], rect: str) -> DataFrame:
    """Level by level over the size of sets: a set without a frequent rectangle has no superset with one."""
    spark = ctx.spark
    level = [1 << h for h in range(ctx.l)]
    out, size = None, 1
    while level and size <= ctx.l:
        found = written(rectangles(ctx, merged_slices(ctx, spark.createDataFrame([(x,) for x in level], "hmask bigint")), t, rect), "rectangles")
        if size >= t[0]:
            out = found if out is None else out.union(found)
        good = [r["hmask"] for r in found.select("hmask").distinct().collect()]  # sets of slices, MAX_SUBSETS at most
        level = sorted({x | 1 << h for x in good for h in range(x.bit_length(), ctx.l)})
        if len(level) > MAX_SUBSETS:
            raise ValueError("too many sets of slices; take the splitting method")
        size += 1
    return out if out is not None else spark.createDataFrame([], "hmask bigint, rmask bigint, n_c bigint")


def shared_bits(ctx: BoxContext, cands: DataFrame) -> DataFrame:
    """cands with a0, a1, ...: the bits that all of a candidate's columns have."""
    k = len(ctx.words)
    need = with_need(ctx, cands)
    met = need.join(ctx.compacted(), bits.contains(ctx.words, [f"k{w}" for w in range(k)]))
    return met.groupBy("h_ids", "r_ids", "n_c").agg(*[F.bit_and(f"s{w}").alias(f"a{w}") for w in range(k)])


def open_heights(ctx: BoxContext) -> Column:
    """Is there a height outside the box with ones all over its rows and columns? On rows of shared_bits."""
    words = [F.col(f"a{w}") for w in range(len(ctx.words))]
    outside = F.array_except(F.sequence(F.lit(0), F.lit(ctx.l - 1)), "h_ids")
    return F.exists(outside, lambda h: F.forall("r_ids", lambda r: bits.has_bit(words, h * ctx.n + r)))


def open_rows(ctx: BoxContext) -> Column:
    words = [F.col(f"a{w}") for w in range(len(ctx.words))]
    outside = F.array_except(F.sequence(F.lit(0), F.lit(ctx.n - 1)), "r_ids")
    return F.exists(outside, lambda r: F.forall("h_ids", lambda h: bits.has_bit(words, h * ctx.n + r)))


def drop_height_open(ctx: BoxContext, cands: DataFrame, strategy: str = "bit_and") -> DataFrame:
    """Candidates that no further height extends. strategy: `bit_and` (one aggregate), `anti_join` (a candidate is open at a height without a
    zero in its box) or `early_stop` (cell by cell, with the context at the workers)."""
    if strategy == "bit_and":
        return shared_bits(ctx, cands).where(~open_heights(ctx)).select("h_ids", "r_ids", "n_c")
    if strategy == "anti_join":
        outside = cands.select("h_ids", "r_ids", "n_c", F.explode(F.array_except(F.sequence(F.lit(0), F.lit(ctx.l - 1)), "h_ids")).alias("h"))
        k = len(ctx.words)
        at = F.transform("r_ids", lambda r: F.col("h") * ctx.n + r)
        wants = with_need(ctx, outside).withColumns({f"w{w}": bits.of_ids(at, w) for w in range(k)})
        names = [f"w{w}" for w in range(k)]
        opens = wants.join(ctx.compacted(), bits.contains(ctx.words, [f"k{w}" for w in range(k)]) & ~bits.contains(ctx.words, names), "left_anti")
        return cands.join(opens.select("h_ids", "r_ids").distinct(), ["h_ids", "r_ids"], "left_anti").select("h_ids", "r_ids", "n_c")
    if strategy == "early_stop":
        return examined(ctx, cands).where("closed").select("h_ids", "r_ids", "n_c")
    raise ValueError(strategy)


def unextended(found: DataFrame, l: int) -> DataFrame:
    """Rectangles (hmask, rmask, n_c) that no further height extends, of all rectangles of all sets of l heights: one that a height extends is there again with that height, for its rows
    and columns are as many. So each also stands for its sets with one height less, and what is stood for goes: linear in the rectangles, and no column is looked at."""
    both = F.concat(F.array(F.lit(0).cast("bigint")), F.filter(F.array(*[F.lit(1 << h).cast("bigint") for h in range(l)]), lambda b: b.bitwiseAND(F.col("hmask")) != 0))
    keyed = found.select("hmask", "rmask", "n_c", F.explode(both).alias("less")).select((F.col("hmask") - F.col("less")).alias("hmask"), "rmask", "n_c", (F.col("less") != 0).alias("open"))
    return keyed.groupBy("hmask", "rmask", "n_c").agg(F.max("open").alias("open")).where(~F.col("open")).select("hmask", "rmask", "n_c")


def examined(ctx: BoxContext, cands: DataFrame) -> DataFrame:
    """(h_ids, r_ids, n_c, closed, cells, all_cells): the post-filter by cells with two early stops, a zero ending a slice and a full slice ending the candidate."""
    ship(ctx.spark)
    shared = ctx.spark.sparkContext.broadcast(ctx.local())

    def run(frames):
        local = shared.value
        for pdf in frames:
            rows = []
            for hs, rs in zip(pdf["h_ids"], pdf["r_ids"], strict=True):
                hs, rs = [int(h) for h in hs], [int(r) for r in rs]
                cols = local.every
                for h in hs:
                    for r in rs:
                        cols &= local.ones[h][r]
                width, cells, closed = cols.bit_count(), 0, True
                for h in (h for h in range(local.l) if h not in hs):
                    full = True
                    for r in rs:
                        miss = cols & ~local.ones[h][r]
                        if miss:
                            cells += (cols & ((miss & -miss) - 1)).bit_count() + 1
                            full = False
                            break
                        cells += width
                    if full:
                        closed = False
                        break
                rows.append((closed, cells, (local.l - len(hs)) * len(rs) * width))
            yield pdf.assign(closed=[x[0] for x in rows], cells=[x[1] for x in rows], all_cells=[x[2] for x in rows])

    return cands.select("h_ids", "r_ids", "n_c").mapInPandas(run, RAW + ", closed boolean, cells bigint, all_cells bigint")


def mine_by_slices(
    ctx: BoxContext, t: tuple[int, int, int], base: str = "auto", rect: str = "split", prune: str = "auto", prune_subsets: bool = False, parallel: int | None = None, exec: str = "auto"
) -> DataFrame:
    """All frequent closed boxes as (h_ids, r_ids, n_c). base: the axis whose slices are combined, the shortest by default. exec: `local` or `distributed`, by the size of the context; prune: how the post-filter works, by exec: a strategy of drop_height_open, or `supersets` (unextended)."""
    if base == "auto":
        base = min("hrc", key=lambda a: {"h": ctx.l, "r": ctx.n, "c": ctx.m}[a])
    axes = {"h": "hrc", "r": "rhc", "c": "crh"}[base]
    if base == "r" and exec != "distributed" and ctx.local_bytes <= LOCAL_BYTES:
        ctx.local()  # the turned context takes it over
    turned = ctx if base == "h" else ctx.transpose(axes)
    t2 = tuple({"h": t[0], "r": t[1], "c": t[2]}[a] for a in axes)
    if turned.l < t2[0] or turned.n < t2[1] or turned.m < t2[2]:
        return ctx.spark.createDataFrame([], RAW)
    if exec == "auto":
        exec = "local" if turned.local_bytes <= LOCAL_BYTES and turned.n <= bits.WORD else "distributed"
    if prune == "auto":
        prune = "supersets" if exec == "local" else "bit_and"
    if prune == "supersets":
        if min(t) < 1:
            raise ValueError("thresholds are 1 at least")
        kept = unextended(masked(turned, t2, rect, parallel, prune_subsets, exec), turned.l)
        out = kept.select(bits.ids_of(F.col("hmask"), turned.l).alias("h_ids"), bits.ids_of(F.col("rmask"), turned.n).alias("r_ids"), "n_c")
    else:
        out = drop_height_open(turned, candidates(turned, t2, rect, parallel, prune_subsets, exec), prune)
    if base == "h":
        return out
    if base == "r":
        return out.select(F.col("r_ids").alias("h_ids"), F.col("h_ids").alias("r_ids"), "n_c")
    # heights are the columns of the turned context: name them, and count the columns of ours
    named = decode(turned, out)
    ids = lambda c, xs: F.array_sort(F.transform(F.split(c, ","), lambda x: F.array_position(F.array(*[F.lit(y) for y in xs]), x).cast("int") - 1))
    return named.select(ids("c_set", ctx.h_labels).alias("h_ids"), ids("r_set", ctx.r_labels).alias("r_ids"), F.col("n_h").alias("n_c"))


def slice_boxes(ctx: BoxContext, t: tuple[int, int, int], **how) -> DataFrame:
    return decode(ctx, mine_by_slices(ctx, t, **how))


def slices_trace(ctx: BoxContext, t: tuple[int, int, int], rect: str = "split") -> DataFrame:
    """(h_set, r_set, c_set, n_h, n_r, n_c, kept): every candidate and whether the post-filter keeps it."""
    found = written(candidates(ctx, t, rect), "candidates")
    kept = decode(ctx, drop_height_open(ctx, found)).select("h_set", "r_set", F.lit(True).alias("kept"))
    return decode(ctx, found).join(kept, ["h_set", "r_set"], "left").withColumn("kept", F.coalesce("kept", F.lit(False)))
