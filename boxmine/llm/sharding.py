"""Shards by a consistent-hash ring with virtual nodes and bounded loads.

Each shard owns `vnodes` places on a ring of 2**RING_BITS cells. A row hashes to a cell and belongs to the first place
clockwise; when that place's shard is full, the row goes on to the next place whose shard has room. Rows are taken up in
ring order, so what happens depends only on how many rows each arc (the cells between two places) holds: the
driver fills shards from these counts, `shards * vnodes` numbers whatever the input, and the rows
follow by their rank in their arc. Ranks come from counts per cell and a row number inside the cell,
so that no window holds more than a cell; cells of more than MOST rows, such as that of a key that very many rows share, are cut by a hash of the rows' order.

Capacities default to the tightest that hold all rows: counts of the shards are then at most one apart. A `slack` above 0
loosens them, for less overflow and less movement when shards come or go.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxmine.llm.common import free_prefix, quoted, small_frame

RING_BITS = 16
#: Rows that a window should hold; cells with more are cut.
MOST = 1_000_000


def places(shards: int, vnodes: int) -> list[tuple[int, int]]:
    """(cell, shard) of every virtual node in ring order; of two in one cell the smaller shard keeps it."""
    at: dict[int, int] = {}
    for s in range(shards):
        for v in range(vnodes):
            cell = int.from_bytes(hashlib.md5(f"{s}:{v}".encode()).digest()[:8], "big") >> (64 - RING_BITS)
            at.setdefault(cell, s)
    return sorted(at.items())


def capacities(rows: int, shards: int, slack: float = 0.0) -> list[int]:
    base, more = divmod(rows, shards)
    return [int((base + (s < more)) * (1 + slack)) for s in range(shards)]


def fill(ring: list[tuple[int, int]], counts: dict[int, int], room: list[int]) -> list[dict]:
    """Pieces of arcs: rows of `arc` with ranks from `lo` up to `hi` go to `shard`, in slots from `slot` on."""
    room, used, out = list(room), [0] * len(room), []
    for arc in range(len(ring)):
        at, lo, left, n = arc, 0, counts.get(arc, 0), 0
        while left:
            shard = ring[at % len(ring)][1]
            if take := min(left, room[shard]):
                out.append({"arc": arc, "lo": lo, "hi": lo + take, "shard": shard, "slot0": used[shard]})
                room[shard] -= take
                used[shard] += take
                lo, left = lo + take, left - take
            at, n = at + 1, n + 1
            if n > len(ring):
                raise ValueError("the shards together have too little room")
    return out


def cell_of(key: Column) -> Column:
    """Ring cell of a key (any type; null is a key too)."""
    return F.shiftrightunsigned(F.xxhash64(F.lit("ring"), key), 64 - RING_BITS)


def arc_index(cell: Column, ring: list[tuple[int, int]]) -> Column:
    """Index of the first place at or after the cell: as many places as lie before it, counted in one literal array."""
    before = F.from_json(F.lit(str([c for c, _ in ring])), "array<int>")
    # never null: else each row would be asked for its arc before rows are counted by cell
    return F.coalesce(F.size(F.filter(before, lambda c: c < cell)), F.lit(0)) % len(ring)


def ranked_in_cells(df: DataFrame, cells: DataFrame, x: str, order: list[Column]) -> DataFrame:
    """df with the number of each row in its cell, from 0."""
    row = lambda *parts: F.row_number().over(Window.partitionBy(*parts).orderBy(*order)) - 1
    large = cells.where(F.col(f"{x}_n") > MOST).select(F.col(f"{x}_cell").alias("cell"), F.ceil(F.col(f"{x}_n") / MOST * 2).alias("parts")).collect()  # cells at most
    if not large:
        return df.withColumn(f"{x}_row", row(f"{x}_cell"))
    table = small_frame(df.sparkSession, [r.asDict() for r in large], "cell bigint, parts bigint").toDF(f"{x}_large", f"{x}_parts")
    cut = df.join(F.broadcast(table), F.col(f"{x}_cell") == F.col(f"{x}_large"), "left").withColumn(f"{x}_part", F.pmod(F.xxhash64(*order), F.coalesce(f"{x}_parts", F.lit(1))))
    counts = cut.where(F.col(f"{x}_parts").isNotNull()).groupBy(F.col(f"{x}_cell").alias(f"{x}_c"), F.col(f"{x}_part").alias(f"{x}_p")).agg(F.count("*").alias(f"{x}_k"))
    ahead = counts.select(f"{x}_c", f"{x}_p", F.coalesce(F.sum(f"{x}_k").over(Window.partitionBy(f"{x}_c").orderBy(f"{x}_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias(f"{x}_ahead"))
    # a row for each part of a large cell: two for MOST rows
    told = cut.join(F.broadcast(ahead), (F.col(f"{x}_cell") == F.col(f"{x}_c")) & (F.col(f"{x}_part") == F.col(f"{x}_p")), "left")
    return told.withColumn(f"{x}_row", F.coalesce(f"{x}_ahead", F.lit(0)) + row(f"{x}_cell", f"{x}_part"))


def shard_rows(df: DataFrame, key: str, order: list[Column], shards: int, vnodes: int = 64, slack: float = 0.0) -> DataFrame:
    """df with `shard` (0-based) and `slot` (gapless from 0 in each shard).

    Repeated rows and equal or null keys share a cell and are told apart by `order`, in large cells by a hash of it first; ties beyond that are rows alike.
    An empty df gives an empty result. Working columns are
    taken from names that df doesn't have. All columns pass, but `shard` and `slot` are replaced.
    """
    spark, x = df.sparkSession, free_prefix(df, "_ring")
    ring = places(shards, vnodes)
    per_cell = df.groupBy(cell_of(F.col(key)).alias(f"{x}_cell")).agg(F.count("*").alias(f"{x}_n"))
    # the cells after the last place come first in arc 0
    turned = F.when(F.col(f"{x}_cell") > ring[-1][0], F.col(f"{x}_cell") - 2**RING_BITS).otherwise(F.col(f"{x}_cell"))
    cells = per_cell.withColumn(f"{x}_arc", arc_index(F.col(f"{x}_cell"), ring)).withColumn(
        f"{x}_before", F.sum(f"{x}_n").over(Window.partitionBy(f"{x}_arc").orderBy(turned).rowsBetween(Window.unboundedPreceding, -1))
    ).select(f"{x}_cell", f"{x}_arc", F.coalesce(f"{x}_before", F.lit(0)).alias(f"{x}_before"), f"{x}_n")
    counts = {r[f"{x}_arc"]: r["n"] for r in cells.groupBy(f"{x}_arc").agg(F.sum(f"{x}_n").alias("n")).collect()}  # at most shards * vnodes rows
    plan = fill(ring, counts, capacities(sum(counts.values()), shards, slack))
    pieces = small_frame(spark, plan, "arc int, lo bigint, hi bigint, shard int, slot0 bigint").select(
        F.col("arc").alias(f"{x}_arc"), F.col("lo").alias(f"{x}_lo"), F.col("hi").alias(f"{x}_hi"), F.col("shard").alias(f"{x}_shard"), F.col("slot0").alias(f"{x}_slot0")
    )
    ranked = ranked_in_cells(df.withColumn(f"{x}_cell", cell_of(F.col(key))), cells, x, order)
    # both sides are of fixed size: 2**RING_BITS cells, and an arc is cut once for each shard that fills up
    placed = ranked.join(F.broadcast(cells.drop(f"{x}_n")), f"{x}_cell").withColumn(f"{x}_rank", F.col(f"{x}_before") + F.col(f"{x}_row"))
    placed = placed.join(F.broadcast(pieces), (placed[f"{x}_arc"] == pieces[f"{x}_arc"]) & (F.col(f"{x}_rank") >= F.col(f"{x}_lo")) & (F.col(f"{x}_rank") < F.col(f"{x}_hi")))
    out = placed.drop("shard", "slot").withColumns({"shard": F.col(f"{x}_shard"), "slot": F.col(f"{x}_slot0") + F.col(f"{x}_rank") - F.col(f"{x}_lo")})
    return out.select(*quoted([c for c in df.columns if c not in ("shard", "slot")]), "shard", "slot")
