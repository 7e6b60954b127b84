"""Boxes in their raw form (h_ids, r_ids, n_c) and with labels."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxmine.context import BoxContext
from boxmine.functions import bits
from boxmine.shipping import ship

#: Columns of a box that become one value.
LARGEST = 5_000_000
#: Words of signatures up to which boxes meet the different ones first.
WIDE = 8
#: Bytes of labels that a task hands on at a time.
BATCH = 8 << 20
RAW = "h_ids array<int>, r_ids array<int>, n_c bigint"


def raw_frame(spark, rows) -> DataFrame:
    return spark.createDataFrame([(list(h), list(r), n) for h, r, n in rows], RAW)


def with_need(ctx: BoxContext, raw: DataFrame) -> DataFrame:
    """raw with k0, k1, ...: the bits that a column must have to be in the box."""
    at = F.flatten(F.transform("h_ids", lambda h: F.transform(F.col("r_ids"), lambda r: h * ctx.n + r)))
    return raw.withColumns({f"k{w}": bits.of_ids(at, w) for w in range(len(ctx.words))})


def labels(ids: str, names: list[str]):
    table = F.array(*[F.lit(x) for x in names])
    return F.array_join(F.array_sort(F.transform(ids, lambda i: F.get(table, i))), ",")


def with_columns(ctx: BoxContext, raw: DataFrame) -> DataFrame:
    """Long form, for boxes of any size: a row for each box and each of its columns (c). Boxes meet the different signatures, and these their columns by equality."""
    need, ks = with_need(ctx, raw), [f"k{w}" for w in range(len(ctx.words))]
    if len(ctx.words) > WIDE:  # few columns share so long a signature
        return need.join(ctx.signatures, bits.contains(ctx.words, ks)).select("h_ids", "r_ids", "n_c", "c")
    some = ctx.signatures.where(" or ".join(f"{w} != 0" for w in ctx.words))  # a box has a cell
    held = need.join(some.select(*ctx.words).distinct(), bits.contains(ctx.words, ks))
    return held.join(some, ctx.words).select("h_ids", "r_ids", "n_c", "c")


def decode(ctx: BoxContext, raw: DataFrame) -> DataFrame:
    """h_set, r_set, c_set (labels, sorted, joined by commas) and n_h, n_r, n_c. A box's columns become one value: for answers of up to LARGEST columns a box; with_columns has others."""
    fit = raw.where(F.when(F.col("n_c") <= LARGEST, F.lit(True)).otherwise(F.raise_error(F.lit("a box of too many columns for one value; take with_columns")).cast("boolean")))
    if ctx._local is not None and ctx._local.labels is not None and min(ctx.l, ctx.n) <= bits.WORD and ctx.m:
        whole = _joined(ctx, fit)
    else:
        whole = with_columns(ctx, fit).groupBy("h_ids", "r_ids").agg(F.array_join(F.array_sort(F.collect_list("c")), ",").alias("c_set"), F.count("*").alias("n_c"))
    return whole.select(
        labels("h_ids", ctx.h_labels).alias("h_set"), labels("r_ids", ctx.r_labels).alias("r_set"), "c_set",
        F.size("h_ids").cast("long").alias("n_h"), F.size("r_ids").cast("long").alias("n_r"), "n_c",
    )


def _joined(ctx: BoxContext, raw: DataFrame) -> DataFrame:
    """(h_ids, r_ids, c_set, n_c), for a context that is on the driver already: it goes to every worker with its columns' labels, and no box meets another's."""
    from boxmine.operators.compact import holding

    ship(ctx.spark)
    turned = ctx.n > bits.WORD  # rows are bits of a word
    shared = ctx.spark.sparkContext.broadcast((ctx.compact("rhc" if turned else "hrc"), ctx.local().labels))
    names = ["h_ids", "r_ids", "c_set", "n_c"]
    ids = pa.list_(pa.int32())

    def run(batches):
        data, labels = shared.value

        def batch(rows: list[tuple]) -> pa.RecordBatch:
            h, r, c, n = (list(x) for x in zip(*rows, strict=True)) if rows else ([], [], [], [])
            return pa.RecordBatch.from_arrays([pa.array(h, ids), pa.array(r, ids), pa.array(c, pa.large_string()).cast(pa.string()), pa.array(n, pa.int64())], names=names)

        for b in batches:
            rows, size = [], 0
            for hs, rs in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                at = holding(data, rs if turned else hs, sum(1 << i for i in (hs if turned else rs)))[data.place].nonzero()[0]
                mine = labels.take(pa.array(at))
                text = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(at)], pa.int32()), mine), ",")[0].as_py()
                rows.append((hs, rs, text, len(at)))
                size += len(text)
                if size > BATCH:
                    yield batch(rows)
                    rows, size = [], 0
            yield batch(rows)

    return raw.select("h_ids", "r_ids").mapInArrow(run, "h_ids array<int>, r_ids array<int>, c_set string, n_c bigint")
