"""Removal of long repeated strings from a corpus, by run-length indexes over its repetitive parts.

Of every string of LENGTH bytes that occurs more than once, all occurrences but the first (by document, then place) are covered
bytes to remove. No index of the whole corpus is built. Instead:

1. Documents with equal texts are one; copies beyond the first are repeats as a whole.
2. Each string of LENGTH bytes is keyed by the smallest hash among its pieces of K bytes (its anchor; equal strings have equal
   anchors), and anchors that occur once are let go. Anchors repeated in one batch are known at once and only one of
   them is counted on, so a frequent anchor costs a row a batch, not a row a document.
3. The stretches of text whose strings share a repeated anchor are dealt by anchor, and stretches met before in a batch
   are repeats already. Of each anchor's stretches the first in the corpus's order goes into a run-length index, through which the others stream;
   what they do not match there is ranked by its suffixes to find strings that are not the first of their kind.
   Stretches of anchors of very many documents, known from a sample, are cut by a second anchor, of pieces of K2 bytes, and where that is
   frequent too into single strings. A task does the same to an anchor whose different stretches outgrow one index.
4. The stretches found go back to their documents, which are cut.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from boxmine.llm.common import trimmed, written
from boxmine.llm.run_index import Ranks, RunIndex, first_seen, lay

LENGTH, K, K2 = 100, 32, 64
#: Text that is indexed at a time.
CHUNK_BYTES = 2 << 20
#: An anchor is frequent if it is in so large a share of the sample (one document in SAMPLE), and in so many of its documents. Which anchors are frequent only
#: decides how their strings are dealt; of more than MOST_HOT (8 bytes each at every worker) those in most documents count as such.
SAMPLE, HOT_SHARE, HOT_LEAST, MOST_HOT = 64, 1e-5, 64, 2_000_000
_SPAN = 1 << 23


def piece_hashes(body: np.ndarray, k: int = K) -> np.ndarray:
    """Mixed 64-bit hashes of all pieces of k bytes (k a power of two)."""
    rng = np.random.default_rng(11)
    h = rng.integers(0, 2**64, 256, np.uint64)[body]
    size = 1
    while size < k:
        h = h[:-size] * np.uint64(0x9E3779B97F4A7C15 + 2 * size) + h[size:]
        h ^= h >> np.uint64(29)
        size *= 2
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(31))


def anchors(body: np.ndarray, length: int = LENGTH, k: int = K) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, place, first, last): each anchor and the strings of `length` bytes, by where they begin, that have it."""
    none = np.zeros(0, np.int64)
    if len(body) < length:
        return np.zeros(0, np.uint64), none, none, none
    w = length - k + 1
    parts = []
    for lo in range(0, len(body) - length + 1, _SPAN - w):  # places fit in the low bits of a key
        part = body[lo : lo + _SPAN - w + length - 1]
        h = piece_hashes(part, k)
        key = (h & ~np.uint64((1 << 24) - 1)) | np.arange(len(h), dtype=np.uint64)
        size = 1
        while 2 * size <= w:
            key = np.minimum(key[:-size], key[size:])
            size *= 2
        if size < w:
            key = np.minimum(key[: len(key) - (w - size)], key[w - size :])
        at = (key & np.uint64((1 << 24) - 1)).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        last = np.append(first[1:], len(at)) - 1
        parts.append((h[at[first]], lo + at[first], lo + first, lo + last))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def runs(mask: np.ndarray, length: int) -> list[tuple[int, int]]:
    """Stretches (start, end) of bytes covered by the strings of `length` bytes that begin where mask is true."""
    if mask.all() or not mask.any():
        return [(0, len(mask) + length - 1)] if len(mask) and mask[0] else []
    edge = np.flatnonzero(np.diff(np.concatenate([[0], mask.astype(np.int8), [0]])))
    return list(zip(edge[::2].tolist(), (edge[1::2] + length - 1).tolist(), strict=True))


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Sorted stretches without overlaps; those that touch are one."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def repeats(strings: list[bytes], length: int = LENGTH, chunk: int = CHUNK_BYTES) -> list[np.ndarray]:
    """For each place of each string: does its string of `length` bytes occur earlier (in a string before, or further left)? In chunks: within one by ranks
    of suffixes, in those before by their run-length indexes."""
    out: list[np.ndarray] = []
    held: list[RunIndex] = []
    lo = 0
    while lo < len(strings):
        hi, size = lo, 0
        while hi < len(strings) and (hi == lo or size + len(strings[hi]) <= chunk):
            size += len(strings[hi])
            hi += 1
        text, starts = lay(strings[lo:hi])
        seen, ranks = first_seen(text, length)
        masks = [seen[s : s + len(x) - length + 1] for s, x in zip(starts.tolist(), strings[lo:hi], strict=True)]
        for index in held:
            for mask, more in zip(masks, index.has(strings[lo:hi], length), strict=True):
                mask |= more
        out += masks
        if hi < len(strings):
            held.append(RunIndex(text, ranks))
        lo = hi
    return out


def grouped_repeats(groups: list[list[bytes]], length: int = LENGTH) -> list[list[np.ndarray]]:
    """As repeats, for groups that have no string of `length` bytes in common, nor any of their members within itself. The first of each group is indexed, the others stream."""
    out = [[np.zeros(len(x) - length + 1, bool) for x in g] for g in groups]
    rest = [(i, j) for i, g in enumerate(groups) for j in range(1, len(g))]
    if not rest:
        return out
    text, _ = lay([g[0] for g in groups])
    index = RunIndex(text, Ranks(text))
    for (i, j), mask in zip(rest, index.has([groups[i][j] for i, j in rest], length), strict=True):
        out[i][j] |= mask
    left = [(i, j, a, e) for i, j in rest if not out[i][j].all() for a, e in runs(~out[i][j], length)]
    many = Counter(i for i, j in {(i, j) for i, j, _, _ in left})
    left = [x for x in left if many[x[0]] > 1]
    for (i, j, a, e), mask in zip(left, repeats([groups[i][j][a:e] for i, j, a, e in left], length), strict=True):
        out[i][j][a : a + len(mask)] |= mask
    return out


def _second(anchor: int, body: bytes) -> list[tuple[int, int, int]]:
    """(key, start, end): the parts of an anchor's stretch by their second anchors. Equal strings have equal keys."""
    h, _, first, last = anchors(np.frombuffer(body, np.uint8), LENGTH, K2)
    keys = (h ^ np.uint64(anchor % 2**64)) * np.uint64(0x9E3779B97F4A7C15)
    return list(zip(keys.view(np.int64).tolist(), first.tolist(), (last + LENGTH).tolist(), strict=True))


def _anchor_rows(batches):
    for b in batches:
        hs, ds, ps = [], [], []
        for doc, body in zip(b.column("doc").to_pylist(), b.column("body"), strict=True):
            h, p, _, _ = anchors(np.frombuffer(body.as_buffer() or b"", np.uint8))
            hs.append(h), ps.append(p), ds.append(np.full(len(h), doc))
        if not hs:
            continue
        h, d, p = np.concatenate(hs), np.concatenate(ds), np.concatenate(ps)
        order = np.argsort(h)
        s = h[order]
        begins = np.concatenate([[True], s[1:] != s[:-1]]) if len(s) else np.zeros(0, bool)
        follows = np.concatenate([s[1:] == s[:-1], [False]]) if len(s) else begins
        counted, known = np.zeros(len(h), bool), np.zeros(len(h), bool)
        counted[order], known[order] = begins, ~begins | follows
        yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(d, pa.int64()), pa.array(p), pa.array(counted), pa.array(known)], names=["h", "doc", "pos", "counted", "known"])


def _second_rows(shared):
    """Second anchors of the stretches of frequent anchors."""

    def run(batches):
        for b in batches:
            out = []
            for body in b.column("body").to_pylist():
                h, _, first, last = anchors(np.frombuffer(body, np.uint8))
                for i in np.flatnonzero(np.isin(h, shared.value)):
                    out += [key for key, _, _ in _second(int(h[i]), body[first[i] : last[i] + LENGTH])]
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.int64())], names=["h"])

    return run


def _repeated_rows(batches):
    """Rows come sorted by (counted, h). Those known pass; others pass if the hash before or after is the same."""
    rest = None
    for b in batches:
        t = pa.Table.from_batches([b]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([b])])
        h, counted = t.column("h").to_numpy(), t.column("counted").to_numpy()
        cut = int(np.searchsorted(h[counted], h[-1])) + int((~counted).sum()) if counted[-1] else len(h)
        cut = min(cut, len(h) - 1) if counted[-1] else cut
        # the last row's hash may go on: two of its rows are enough to know
        rest = t.slice(cut) if cut < len(h) else None
        if rest is not None and rest.num_rows > 2:
            cut, rest = len(h) - 1, t.slice(len(h) - 1)
            rest = rest.set_column(rest.schema.get_field_index("known"), "known", pa.array([True]))
        yield from _passing(t.slice(0, cut))
    if rest is not None:
        yield from _passing(rest)


def _passing(t: pa.Table):
    if not t.num_rows:
        return
    h, counted, known = (t.column(c).to_numpy() for c in ("h", "counted", "known"))
    same = (h[1:] == h[:-1]) & counted[1:] & counted[:-1]
    on = known.copy()
    on[1:] |= same
    on[:-1] |= same
    yield from t.filter(pa.array(on)).select(["doc", "pos"]).combine_chunks().to_batches()


#: found: a repeat already; else a stretch (piece) to look into, and the key by which it is dealt.
_FOUND = "found boolean, h long, d long, tie int, doc long, start long, end long, piece binary"
_FOUND_TYPES = (pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
_SPANS = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())


def _batch(rows: list[tuple], types: tuple, names: str) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [[]] * len(types)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=names.split())


def _strings(body: bytes) -> list[tuple[int, int, int]]:
    """(key, start, end) of every single string."""
    key = lambda x: int.from_bytes(hashlib.blake2b(x, digest_size=8).digest(), "little", signed=True)
    return [(key(body[at : at + LENGTH]), at, at + LENGTH) for at in range(len(body) - LENGTH + 1)]


def _stretches(shared):
    def run(batches):
        hot, hot2 = shared.value
        for b in batches:
            rows: list[tuple] = []
            met: set[bytes] = set()
            ids = list(zip(b.column("d").to_pylist(), b.column("tie").to_pylist(), b.column("doc").to_pylist(), strict=True))
            for i in sorted(range(len(ids)), key=ids.__getitem__):
                body = b.column("body")[i].as_py()
                h, p, first, last = anchors(np.frombuffer(body, np.uint8))
                on = np.flatnonzero(np.isin(p, np.asarray(b.column("listed")[i].values)))
                frequent = np.isin(h[on], hot)
                done = []

                def new(lo: int, hi: int) -> bool:
                    """Is this stretch not in the batch before? It is from now on."""
                    if (piece := body[lo:hi]) in met:  # noqa: B023
                        done.append((lo, hi))  # noqa: B023
                        return False
                    met.add(piece)  # noqa: B023
                    return True

                def give(key: int, lo: int, hi: int) -> None:
                    rows.append((False, key, *ids[i], lo, hi, body[lo:hi]))  # noqa: B023

                for anchor, often, lo, hi in zip(h[on].view(np.int64).tolist(), frequent.tolist(), first[on].tolist(), (last[on] + LENGTH).tolist(), strict=True):
                    if not new(lo, hi):
                        continue
                    if not often:
                        give(anchor, lo, hi)
                        continue
                    parts = _second(anchor, body[lo:hi])
                    again = np.isin(np.array([k for k, _, _ in parts], np.int64).view(np.uint64), hot2).tolist()
                    for (key, x, y), often2 in zip(parts, again, strict=True):
                        # a stretch of a single part has just been met
                        if len(parts) > 1 and not new(lo + x, lo + y):
                            continue
                        if not often2:
                            give(key, lo + x, lo + y)
                            continue
                        for one, u, v in _strings(body[lo + x : lo + y]):
                            if y - x == LENGTH or new(lo + x + u, lo + x + v):
                                give(one, lo + x + u, lo + x + v)
                rows += [(True, 0, *ids[i], lo, hi, None) for lo, hi in merged(done)]
            yield _batch(rows, _FOUND_TYPES, "found h d tie doc start end piece")

    return run


def _solved(groups: dict[int, dict[bytes, tuple]], cut=_second) -> Iterator[tuple]:
    """Spans (d, tie, doc, start, end) of strings that came before: groups of rows by key, with a row for each different stretch, in order."""
    # equal strings have equal keys, and those of one stretch differ: only keys with several stretches have more to find
    packed: list[list[tuple]] = []
    for key, g in groups.items():
        if len(g) < 2:
            continue
        if sum(map(len, g)) <= CHUNK_BYTES:
            packed.append(list(g.values()))
            continue
        # too much for one index: by second anchors, and then by strings
        inner: dict[int, dict[bytes, tuple]] = {}
        for piece, (*head, start, _, _) in g.items():
            for k, x, y in _second(key, piece) if cut is _second else _strings(piece):
                row = (*head, start + x, start + y, piece[x:y])
                if inner.setdefault(k, {}).setdefault(row[-1], row) is not row:
                    yield (*row[2:5], row[5], row[6])
        g.clear()
        yield from _solved(inner, _strings)
    for g, masks in zip(packed, grouped_repeats([[r[-1] for r in g] for g in packed]), strict=True):
        for r, mask in zip(g, masks, strict=True):
            yield from ((*r[2:5], r[5] + a, r[5] + e) for a, e in runs(mask, LENGTH))


def _indexed(batches):
    """Rows come sorted by (found, h, d, tie, start). Of a key only its different stretches are held."""
    groups: dict[int, dict[bytes, tuple]] = {}
    size, last = 0, None
    for b in batches:
        out: list[tuple] = []
        for r in zip(*[c.to_pylist() for c in b.columns], strict=True):
            if r[0]:
                out.append(r[2:7])
                continue
            if size > CHUNK_BYTES and last != r[1]:
                out += _solved(groups)
                groups, size = {}, 0
            last = r[1]
            held = groups.setdefault(r[1], {})
            if r[-1] in held:
                out.append(r[2:7])
            else:
                held[r[-1]] = r
                size += len(r[-1])
        yield _batch(out, _SPANS, "d tie doc start end")
    if groups:
        yield _batch(list(_solved(groups)), _SPANS, "d tie doc start end")


def _cut(batches):
    for b in batches:
        rows = []
        for d, tie, body, spans in zip(*[b.column(c).to_pylist() for c in ("d", "tie", "body", "listed")], strict=True):
            spans = merged([(s["start"], s["end"]) for s in spans if (s["d"], s["tie"]) == (d, tie)])
            digest, at = hashlib.sha256(), 0
            for a, e in spans:
                digest.update(body[at:a])
                at = e
            digest.update(body[at:])
            rows.append((d, tie, sum(e - a for a, e in spans), len(spans), digest.hexdigest()))
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows, strict=True)) or [[]] * 5, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.string()), strict=True)], names=["d", "tie", "n_removed", "n_spans", "kept_sha256"])


_ANCHORS = "h long, doc long, pos long, counted boolean, known boolean"


def frequent_anchors(docs: DataFrame, firsts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Anchors that very many different texts have, and their second anchors of which that is true, by a sample of the documents."""
    some = docs.where((F.pmod(F.xxhash64("d", "body"), F.lit(SAMPLE)) == 0) & (F.length("body") >= LENGTH)).select("d", F.sha2("body", 256).alias("digest"), "body")
    once = written(some.join(firsts, ["d", "digest"]).select(F.col("d").alias("doc"), "body"), "sample")
    least = max(HOT_LEAST, int(HOT_SHARE * firsts.count() / SAMPLE))

    def hot(rows: DataFrame) -> np.ndarray:
        many = rows.groupBy("h").agg(F.count("*").alias("n")).where(F.col("n") >= least)
        return np.array([r["h"] for r in many.orderBy(F.desc("n"), "h").limit(MOST_HOT).select("h").collect()], np.int64).view(np.uint64)

    first = hot(once.mapInArrow(trimmed(_anchor_rows), _ANCHORS).select("h"))
    if not len(first):
        return first, first
    shared = docs.sparkSession.sparkContext.broadcast(first)
    return first, hot(once.mapInArrow(trimmed(_second_rows(shared)), "h long"))


def removal(df: DataFrame, key: str, text: str) -> DataFrame:
    """(key, n_bytes, n_removed, n_spans, kept_sha256) for every row of df.

    Null texts are empty. Null keys come first, as if they were the smallest long. Rows with equal key and text are one document, each with the same
    result; rows with equal keys and different texts count in the order of their digests. Other columns don't matter.
    """
    spark = df.sparkSession
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    body = F.coalesce(text, F.lit("")).cast("binary")
    docs = df.select(F.coalesce(F.col(key).cast("long"), F.lit(-(2**63))).alias("d"), F.col(key).alias("key"), body.alias("body"))
    slim = written(docs.select("d", "key", F.sha2("body", 256).alias("digest"), F.octet_length("body").cast("long").alias("n_bytes")), "digests")
    firsts = slim.groupBy("digest").agg(F.min("d").alias("d"), F.max("n_bytes").alias("n_bytes"))
    firsts = written(firsts.withColumn("tie", F.row_number().over(Window.partitionBy("d").orderBy("digest")) - 1), "firsts")
    hot = spark.sparkContext.broadcast(frequent_anchors(docs, firsts))

    # The texts are dealt once, by key and digest; the plan uses that exchange in all three places. The hint keeps texts from being sorted.
    doc = F.xxhash64("d", "digest").alias("doc")
    dealt = docs.where(F.length("body") >= LENGTH).select("d", F.sha2("body", 256).alias("digest"), "body").select("*", doc).repartition(n, "doc")
    if not slim.where(F.col("n_bytes") >= LENGTH).groupBy("d", "digest").agg(F.count("*").alias("rows")).where("rows > 1").isEmpty():
        dealt = dealt.dropDuplicates(["doc", "d", "digest"])  # rows of one key and text are one document
    long_firsts = firsts.where(F.col("n_bytes") >= LENGTH).select(doc.alias("fdoc"), F.col("digest").alias("fdigest"), "tie")
    texts = dealt.join(long_firsts.hint("shuffle_hash"), (F.col("doc") == F.col("fdoc")) & (F.instr(F.col("digest"), F.col("fdigest")) == 1)).select("d", "tie", "doc", "body")
    found = texts.mapInArrow(trimmed(_anchor_rows), _ANCHORS)
    place = F.when(F.col("counted"), F.col("h")).otherwise(F.xxhash64("doc", "pos"))
    again = found.repartition(n, place).sortWithinPartitions("counted", "h").mapInArrow(trimmed(_repeated_rows), "doc long, pos long")

    def by_doc(side: DataFrame, column: F.Column | str) -> DataFrame:
        """One row a document: bounded by the document."""
        listed = side.groupBy("doc").agg(F.collect_list(column).alias("listed"))
        return listed.select(F.col("doc").alias("ldoc"), "listed")

    def meet(listed: DataFrame) -> DataFrame:
        return texts.join(listed.hint("shuffle_hash"), F.col("doc") == F.col("ldoc")).select("d", "tie", "doc", "body", "listed")

    # documents whose keys fall on one hash only have more places looked at; spans say whose they are
    stretches = meet(by_doc(again, "pos")).mapInArrow(trimmed(_stretches(hot)), _FOUND)
    place = F.when(~F.col("found"), F.col("h")).otherwise(F.xxhash64("doc", "start"))
    spans = stretches.repartition(n, place).sortWithinPartitions("found", "h", "d", "tie", "start").mapInArrow(trimmed(_indexed), "d long, tie int, doc long, start long, end long")
    cut = meet(by_doc(spans, F.struct("d", "tie", "start", "end"))).mapInArrow(trimmed(_cut), "d long, tie int, n_removed long, n_spans long, kept_sha256 string")

    own = firsts.select("digest", F.col("d").alias("first"), "tie")
    rows = slim.join(own, "digest").join(cut.select(F.col("d").alias("cd"), F.col("tie").alias("ctie"), "n_removed", "n_spans", "kept_sha256"), (F.col("d") == F.col("cd")) & (F.col("tie") == F.col("ctie")) & (F.col("d") == F.col("first")), "left")
    copy = (F.col("d") != F.col("first")) & (F.col("n_bytes") >= LENGTH)
    return rows.select(
        F.col("key").alias(key), "n_bytes", F.when(copy, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).alias("n_removed"),
        F.when(copy, 1).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"), F.when(copy, F.sha2(F.lit(b""), 256)).otherwise(F.coalesce("kept_sha256", "digest")).alias("kept_sha256"),
    )
