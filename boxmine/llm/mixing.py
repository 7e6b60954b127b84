"""Mixing sources to target weights by balanced sampling with the cube method.

A source's rate is its target over its size: every document is taken floor(rate) times, and once more with
probability frac(rate). The last copies are drawn so that words and documents of the sample stay at their expected totals: a flight
moves the probabilities of three units along the null space of the two balancing constraints until one of them is decided, over and
over. Blocks of units fly side by side and leave two units at most; these fly again in fewer blocks, until a source has one block
left. What the last flight leaves, with LANDING units of graded sizes, lands on the outcome whose totals are nearest to the expected ones: these
few units of a source are decided by fit and not by chance, so their own probabilities aren't met, and sources of no more units are decided by fit alone.
"""

from __future__ import annotations

import random
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxmine.llm.common import WORD, free_prefix, quoted, small_frame, written

#: Units of a block: what one task holds at a time.
BLOCK = 4096
#: Units kept for the landing, besides the two or three that a flight leaves: 2 to that power outcomes are compared.
LANDING = 12
_EPS = 1e-9


def targets(sizes: dict[str | None, int], weights: dict[str | None, float], total: float, most: float = 2.0) -> dict[str | None, float]:
    """Share of `total` for each source by weight; none gets over `most` times its size, and the excess goes to the others by weight."""
    out: dict[str | None, float] = {}
    left, open_ = float(total), sorted(sizes, key=lambda s: (s is None, s or ""))
    while open_:
        sum_w = sum(weights[s] for s in open_)
        if sum_w <= 0:
            return out | dict.fromkeys(open_, 0.0)
        over = [s for s in open_ if left * weights[s] / sum_w > most * sizes[s]]
        if not over:
            return out | {s: left * weights[s] / sum_w for s in open_}
        for s in over:
            out[s] = most * sizes[s]
        left -= sum(out[s] for s in over)
        open_ = [s for s in open_ if s not in out]
    return out


def flight(p: list[float], n: list[int], size: list[int], rng: random.Random) -> list[float]:
    """Decides all but two units at most (three where a decision falls out even); sums of p*n and p*size stay."""
    p = list(p)
    active: list[int] = []
    for i in range(len(p)):
        if _EPS < p[i] < 1 - _EPS:
            active.append(i)
        else:
            p[i] = float(round(p[i]))
        while len(active) == 3:
            a, b, c = active
            u = (n[b] * size[c] - n[c] * size[b], n[c] * size[a] - n[a] * size[c], n[a] * size[b] - n[b] * size[a])
            if not any(u):
                u = (n[b], -n[a], 0)
            up = min((1 - p[k]) / x if x > 0 else p[k] / -x for k, x in zip(active, u, strict=True) if x)
            down = min(p[k] / x if x > 0 else (1 - p[k]) / -x for k, x in zip(active, u, strict=True) if x)
            step = up if rng.random() * (up + down) < down else -down
            for k, x in zip(active, u, strict=True):
                p[k] += step * x
                if p[k] < _EPS or p[k] > 1 - _EPS:
                    p[k] = float(round(p[k]))
            active = [k for k in active if 0 < p[k] < 1]
    return p


def landing(p: list[float], n: list[int], size: list[int]) -> list[float]:
    """Decides what flights left: of all outcomes the one whose words and documents together are nearest to what was expected."""
    open_ = [i for i, x in enumerate(p) if 0 < x < 1]
    own = np.array([p[i] for i in open_])
    took = (np.arange(2 ** len(open_))[:, None] >> np.arange(len(open_))) & 1
    off = [np.abs((took - own) @ np.array([x[i] for i in open_], float)) for x in (size, n)]
    out = list(p)
    for i, x in zip(open_, took[int(np.argmin(off[0] + off[1]))], strict=True):
        out[i] = float(x)
    return out


def kept_back(size: np.ndarray) -> set[int]:
    """Units that stay for the landing, with sizes near 1, 2, 4, ...: together they settle almost any rest."""
    out: set[int] = set()
    for j in range(LANDING):
        if len(out) < len(size):
            out.add(next(int(i) for i in np.argsort(np.abs(size - 2**j), kind="stable") if int(i) not in out))
    return out


def fly(units: DataFrame, blocks: int, round_: int, seed: int, land: bool) -> DataFrame:
    """units: src, key, n, size, p, h. One flight of every block, with a landing if the sources are down to one block."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["h", "size", "n", "p"], kind="stable", ignore_index=True)
        rng = random.Random(f"{seed}:{round_}:{pdf['src'][0]}:{pdf['block'][0]}")
        last = kept_back(pdf["size"].to_numpy()) if land else set()
        go = [i for i in range(len(pdf)) if i not in last]
        n, size, p = pdf["n"].tolist(), pdf["size"].tolist(), pdf["p"].tolist()
        for i, x in zip(go, flight([p[i] for i in go], [n[i] for i in go], [size[i] for i in go], rng), strict=True):
            p[i] = x
        pdf["p"] = landing(p, n, size) if land else p
        return pdf.drop(columns="block")

    dealt = units.withColumn("block", F.pmod(F.xxhash64(F.lit(round_), "h"), F.lit(blocks)).cast("int"))
    return dealt.groupBy("src", "block").applyInPandas(run, units.schema)


def draw(units: DataFrame, most_units: int, seed: int = 1, block: int = BLOCK) -> DataFrame:
    """units with p 0 or 1. Rounds of flights over ever fewer units: those decided wait, the others go on."""
    done: list[DataFrame] = [units.where("p <= 0 or p >= 1")]
    rest, n, round_ = units.where("p > 0 and p < 1"), most_units, 0
    while True:
        blocks = max(1, -(-n // block))
        out = written(fly(rest, blocks, round_, seed, blocks == 1), "flight")
        done.append(out.where("p in (0, 1)"))
        if blocks == 1:
            break
        rest = out.where("p > 0 and p < 1")
        n, round_ = 3 * blocks, round_ + 1
    whole = done[0]
    for d in done[1:]:
        whole = whole.union(d)
    return whole


def mix(df: DataFrame, key: str, source: str, size: str, weigh: Callable[[int, str | None], float], share: float, most: float = 2.0, seed: int = 1) -> DataFrame:
    """df with source_size, target and copies (how often the mix takes the row).

    weigh gives a source's weight from its rank (0-based, by code point, null last) and name; together sources get `share` times all sizes.
    Rows that share key and source (nulls count as values) are one unit and get equal copies. Null sizes count as 0.
    Sources are gathered on the driver: a row for each, with its totals. Columns named source_size, target and copies are replaced, others pass; an empty df
    gives an empty result. Reruns agree: draws depend on keys, sizes and the seed only.
    """
    spark, x = df.sparkSession, free_prefix(df, "_mix")
    keep = [c for c in df.columns if c not in ("source_size", "target", "copies")]
    units = written(
        df.groupBy(F.col(source).alias("src"), F.xxhash64(key, F.lit(0)).alias("h"), F.col(key).cast("string").alias("key")).agg(F.count("*").alias("n"), F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("size")), "units"
    )
    rows = units.groupBy("src").agg(F.sum("size").alias("size"), F.count("*").alias("units")).collect()
    sizes = {r["src"]: r["size"] for r in rows}
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    goal = targets(sizes, {s: weigh(i, s) for i, s in enumerate(order)}, share * sum(sizes.values()), most)
    # a rate a hair off a whole number is that number
    rate = {s: min(most, goal[s] / sizes[s]) if sizes[s] else 0.0 for s in order}
    rate = {s: float(round(r)) if abs(r - round(r)) < 1e-12 else r for s, r in rate.items()}
    table = small_frame(spark, [{"src": s, "source_size": sizes[s], "target": goal[s], "whole": int(rate[s]), "part": rate[s] - int(rate[s])} for s in order], "src string, source_size bigint, target double, whole int, part double")
    fractions = units.join(F.broadcast(table.select("src", "part")), units["src"].eqNullSafe(table["src"])).select(units["src"], "key", "n", units["size"], F.col("part").alias("p"), "h")
    drawn = draw(fractions, max((r["units"] for r in rows), default=0), seed).select(F.col("src").alias(f"{x}_src"), F.col("key").alias(f"{x}_key"), F.col("p").cast("int").alias(f"{x}_more"))
    told = df.select(*quoted(keep)).join(F.broadcast(table.select(F.col("src").alias(f"{x}_name"), F.col("source_size").alias(f"{x}_size"), F.col("target").alias(f"{x}_target"), F.col("whole").alias(f"{x}_whole"))), F.col(source).eqNullSafe(F.col(f"{x}_name")))
    out = told.join(drawn, F.col(source).eqNullSafe(F.col(f"{x}_src")) & F.col(key).cast("string").eqNullSafe(F.col(f"{x}_key")))
    return out.select(*quoted(keep), F.col(f"{x}_size").alias("source_size"), F.col(f"{x}_target").alias("target"), (F.col(f"{x}_whole") + F.col(f"{x}_more")).alias("copies"))


def word_count(text: str):
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def cycle(*weights: float) -> Callable[[int, str | None], float]:
    return lambda i, _: weights[i % len(weights)]
