"""SimHash near-duplicates by deletion-variant signatures.

A fingerprint of 64 bits is cut into two segments. If two fingerprints differ in at most three bits, one of the segments differs in at most one; so
each segment is indexed 32 times, each time without one of its bits, and fingerprints that meet under such a key are
verified. Equal fingerprints are one node. A key's fingerprints become a tree of links, never all their pairs; small
keys compare places side by side, large ones look up neighbours of each fingerprint by the bits that may still differ,
so that work on a key grows in proportion to its size.
"""

from __future__ import annotations

from collections.abc import Iterable
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxmine.llm.common import extended, free_prefix, map_rows, quoted, trimmed, written
from boxmine.llm.graph import components

SEED, SHINGLE, DISTANCE = 42, 3, 3
SMALL = 48


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Of one text; 0 if it has no word. Fewer words than a shingle count as one."""
    from xxhash import xxh64_intdigest

    words = (text or "").encode("utf-8").lower().split()
    if not words:
        return 0
    whole = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    n = max(1, len(words) - shingle + 1)
    s, e = starts[:n].tolist(), ends[min(shingle, len(words)) - 1 :].tolist()
    return majority((np.array([xxh64_intdigest(whole[a:b], SEED) for a, b in zip(s[i : i + 100_000], e[i : i + 100_000], strict=False)], "<u8") for i in range(0, n, 100_000)))


def majority(parts: Iterable[np.ndarray]) -> int:
    """The bits that are set in over half of all hashes of all parts; 0 for none."""
    total, n = np.zeros(64, np.int64), 0
    for h in parts:
        total += np.unpackbits(np.ascontiguousarray(h, "<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        n += len(h)
    return int(np.packbits(2 * total > n, bitorder="little").view("<u8")[0])


def with_fingerprint(df: DataFrame, text: str, keep: list[str], shingle: int = SHINGLE) -> DataFrame:
    """The columns `keep` and `fingerprint`, a signed long, of every whole text."""
    src = df.select(*quoted(keep), F.col(text).alias(body := free_prefix(df, "_text")))

    def run(batches):
        for b in batches:
            v = np.array([fingerprint(t.as_py(), shingle) for t in b.column(len(keep))], np.uint64).view(np.int64)
            short = b.set_column(len(keep), b.schema.field(len(keep)), pa.nulls(b.num_rows, pa.string()))  # texts stay behind
            yield extended(short, fingerprint=pa.array(v))

    return map_rows(src, run, "fingerprint bigint").drop(body)


def variants(df: DataFrame, fp: str) -> DataFrame:
    """(key, fp): both segments, each without each of its bits."""
    one = F.expr(f"transform(sequence(0, 63), i -> shiftleft(cast(i as bigint), 32) | ((shiftrightunsigned({fp}, 32 * (i div 32)) & 4294967295L) & ~shiftleft(1L, i % 32)))")
    return df.select(F.explode(one).alias("key"), fp)


def masks(bits: int, most: int) -> np.ndarray:
    return np.array([sum(1 << i for i in c) for n in range(most + 1) for c in combinations(range(bits), n)], np.uint64)


class Forest:
    """Sets of places 0..n-1 under merging, by labels."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def merge(self, i: np.ndarray, j: np.ndarray) -> None:
        while len(i):
            a, b = self.label[i], self.label[j]
            on = a != b
            if not on.any():
                return
            i, j, a, b = i[on], j[on], a[on], b[on]
            np.minimum.at(self.label, np.maximum(a, b), np.minimum(a, b))
            while (up := self.label[self.label])[...].tobytes() != self.label.tobytes():
                self.label = up


def large_key(key: int, fps: np.ndarray, m3: np.ndarray, m2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links that tie together what verifies within one key. fps: distinct, ascending, unsigned."""
    seg, bit = (key >> 32) // 32, (key >> 32) % 32
    out = Forest(len(fps))
    here, free = np.uint64(1) << np.uint64(32 * seg + bit), np.uint64(0 if seg else 32)
    # the segment agrees but for the deleted bit; the other segment may differ in what is left of the distance
    for differ, ms in ((False, m3 if bit == 0 else m3[:0]), (True, m2)):
        for m in ms:
            mask = (m << free) | (here if differ else np.uint64(0))
            if not mask:
                continue
            at = np.searchsorted(fps, fps ^ mask)
            at[at == len(fps)] = 0
            hit = np.flatnonzero(fps[at] == (fps ^ mask))
            out.merge(hit, at[hit])
    off = np.flatnonzero(out.label != np.arange(len(fps)))
    return fps[off], fps[out.label[off]]


def links(df: DataFrame, fp: str, distance: int = DISTANCE) -> DataFrame:
    """(a, b): links between distinct fingerprints that join all those within the distance, in steps of the distance at most."""
    if distance > 3:
        raise ValueError("two segments with one bit each find distances up to 3")
    n = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = variants(df, fp).repartition(n, "key").sortWithinPartitions("key", fp)

    def run(batches):
        m3, m2 = masks(32, distance), masks(32, distance - 1)

        def solve(key: np.ndarray, v: np.ndarray):
            starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            sizes = np.diff(np.append(starts, len(key)))
            size = np.repeat(sizes, sizes)
            xs, ys = [], []
            small = np.flatnonzero((size > 1) & (size <= SMALL))
            k, u = key[small], v[small]
            for d in range(1, int(min(SMALL, sizes.max(initial=1)))):
                i = np.flatnonzero(k[d:] == k[:-d])
                if not len(i):
                    break
                near = i[np.bitwise_count(u[i] ^ u[i + d]) <= distance]
                xs.append(u[near]), ys.append(u[near + d])
            for s, g in zip(starts[sizes > SMALL], sizes[sizes > SMALL], strict=True):
                x, y = large_key(int(key[s]), np.sort(v[s : s + g]), m3, m2)
                xs.append(x), ys.append(y)
            pairs = np.unique(np.stack([np.concatenate(xs), np.concatenate(ys)]), axis=1) if xs else np.zeros((2, 0), np.uint64)
            return pa.RecordBatch.from_arrays([pa.array(p.view(np.int64)) for p in np.ascontiguousarray(pairs)], names=["a", "b"])

        rest_k, rest_v = np.zeros(0, np.int64), np.zeros(0, np.uint64)
        for b in batches:
            key = np.concatenate([rest_k, b.column(0).to_numpy()])
            v = np.concatenate([rest_v, b.column(1).to_numpy().view(np.uint64)])
            cut = int(np.searchsorted(key, key[-1])) if len(key) else 0
            rest_k, rest_v = key[cut:], v[cut:]
            if cut:
                yield solve(key[:cut], v[:cut])
        if len(rest_k):
            yield solve(rest_k, rest_v)

    return dealt.mapInArrow(trimmed(run), "a bigint, b bigint")


def near_duplicates(df: DataFrame, key: str, text: str, shingle: int = SHINGLE, distance: int = DISTANCE) -> DataFrame:
    """(key, fingerprint, component_id) for every row: the smallest key reachable by links of `distance` bits or fewer.

    Null and empty texts have fingerprint 0 and are linked like others. Repeated rows come out as often as they go in;
    null keys count only where a component has no other key. Other columns of df don't matter.
    """
    rows = written(with_fingerprint(df.select(F.col(key).alias("_key"), F.col(text).alias("_body")), "_body", ["_key"], shingle), "fingerprints")
    nodes = written(rows.groupBy("fingerprint").agg(F.min("_key").alias("first")), "nodes")
    found = components(links(nodes.select("fingerprint"), "fingerprint", distance), "a", "b")
    rooted = nodes.join(found.withColumnRenamed("node", "fingerprint"), "fingerprint", "left").withColumn("root", F.coalesce("root", "fingerprint"))
    first = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    named = rooted.join(first, "root").select("fingerprint", "component_id")
    return rows.join(named, "fingerprint").select(F.col("_key").alias(key), "fingerprint", "component_id")


def hex_digits(fp: str):
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
