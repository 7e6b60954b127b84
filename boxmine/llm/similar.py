"""Texts whose sets of word shingles are alike: SimHash candidates first, then exact Jaccard similarity without comparing all with all.

Fingerprints of 64 bits can't promise a similarity: texts at 0.8 differ in some ten bits, and in more by chance. So the links that
deletion variants find are verified, and further candidates
come from the shingles themselves. Each text sorts its shingles in an order that all texts share, rare ones first; texts that
are alike enough share one of the first fifth. Texts under such a shingle are first compared with one of them, which ties
copies to each other in as many steps as there are copies; then only what is not tied yet is compared in pairs. Sizes and
places in the order rule out most pairs; the whole sets decide about the rest.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxmine.llm.common import trimmed, written
from boxmine.llm.graph import components
from boxmine.llm.shingles import sequence_hash, shingle_hashes, shingle_set, texts_of_words
from boxmine.llm.simhash import links, majority

SHINGLE = 5
#: Texts are alike if they share ALIKE[0] of ALIKE[1] of their shingles together.
ALIKE = (4, 5)
#: For the order only: rows sampled, and how many of the most frequent shingles among them come last.
SAMPLE, FREQUENT = 4_000, 200_000
CHUNK = 256


def sketch(hashes: np.ndarray) -> np.ndarray:
    """A bitmap of a set, with a bit for each hash: 2 to 4 bits for each member, 64 or more. Bits that two bitmaps differ in are members that only one of the sets has."""
    size = 64
    while size < 2 * len(hashes):
        size *= 2
    on = np.zeros(size, bool)
    on[(hashes & np.uint64(size - 1)).astype(np.int64)] = True
    return np.packbits(on, bitorder="little").view("<i8")


def prepared(df: DataFrame) -> DataFrame:
    """df (id, hash, text) without texts, but with `node` (equal for the same words, without regard to ASCII case and white space; null has no words), `fingerprint`, `size`
    and `sketch` of the shingles; written."""

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, CHUNK):
                part = b.slice(i, CHUNK)
                nodes, prints, sizes, sketches = [], [], [], []
                for _, words in texts_of_words(part.column(2)):
                    every = shingle_hashes(words, SHINGLE)
                    once = np.unique(every)
                    nodes.append(sequence_hash(words)), prints.append(majority([every])), sizes.append(len(once)), sketches.append(sketch(once))
                ends = pa.array(np.cumsum([0, *map(len, sketches)], dtype=np.int32))
                more = [*[pa.array(np.array(x, np.uint64).view(np.int64)) for x in (nodes, prints)], pa.array(sizes, pa.int32()), pa.ListArray.from_arrays(ends, pa.array(np.concatenate(sketches)))]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *more], names=["id", "hash", "node", "fingerprint", "size", "sketch"])

    kind = df.schema["id"].dataType.simpleString()
    return written(df.select("id", "hash", "text").mapInArrow(trimmed(run), f"id {kind}, hash bigint, node bigint, fingerprint bigint, size int, sketch array<bigint>"), "prepared")


def with_sets(df: DataFrame) -> DataFrame:
    """The texts of df as (node, set)."""

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, CHUNK):
                words = [w for _, w in texts_of_words(b.column(0).slice(i, CHUNK))]
                sets = [shingle_set(w, SHINGLE).view(np.int64) for w in words]
                ends = np.cumsum([0, *map(len, sets)], dtype=np.int32)
                nodes = pa.array(np.array([sequence_hash(w) for w in words], np.uint64).view(np.int64))
                yield pa.RecordBatch.from_arrays([nodes, pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets)))], names=["node", "set"])

    return df.select("text").mapInArrow(trimmed(run), "node bigint, set array<bigint>")


def frequent(df: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that several sampled texts have, ascending, and in how many. A hint: any answer gives the same similar pairs."""
    every = max(1, df.select("hash").count() // SAMPLE)
    sample = df.where(F.pmod("hash", F.lit(every)) == 0).dropDuplicates(["hash"])
    found = with_sets(sample).select(F.explode("set").alias("key")).groupBy("key").agg(F.count("*").cast("int").alias("n")).where("n > 2")
    got = found.orderBy(F.desc("n"), "key").limit(FREQUENT).toArrow()
    key, n = got["key"].to_numpy().view(np.uint64), got["n"].to_numpy()
    at = np.argsort(key)
    return key[at], n[at]


def first_shingles(df: DataFrame) -> DataFrame:
    """(key, node, place, size): of each text the shingles of which texts alike must share one, with their places in the order and the size of the set."""
    known, count = frequent(df)
    of, among = ALIKE

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, CHUNK):
                keys, nodes, places, sizes = [np.zeros(0, np.uint64)], [], [], []
                for _, words in texts_of_words(b.column(0).slice(i, CHUNK)):
                    s = shingle_set(words, SHINGLE)
                    size, node = len(s), np.uint64(sequence_hash(words))
                    if len(known):
                        at = np.minimum(np.searchsorted(known, s), len(known) - 1)
                        s = s[np.argsort(np.where(known[at] == s, count[at], 0), kind="stable")]
                    n = size - -(-size * of // among) + 1 if size else 0
                    keys.append(s[:n]), nodes.append(np.full(n, node)), places.append(np.arange(n, dtype=np.int32)), sizes.append(np.full(n, size, np.int32))
                whole = [np.concatenate(keys).view(np.int64), np.concatenate(nodes).view(np.int64), np.concatenate(places), np.concatenate(sizes)]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in whole], names=["key", "node", "place", "size"])

    return df.select("text").mapInArrow(trimmed(run), "key bigint, node bigint, place int, size int")


def shared_keys(entries: DataFrame) -> DataFrame:
    """Entries whose key several nodes have, each node once, with the key's lead (lead, lead_place, lead_size): the node with the fewest rarer shingles, of equals the
    smallest. What many texts are copies of has none of their own changes, so it leads, and is alike to more of them than they are among themselves. Keys stream
    by: of one only its lead is held."""
    n = max(1, int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = entries.repartition(n, "key").sortWithinPartitions("key", "place", "node")
    names = ["key", "node", "place", "size"]

    def run(batches):
        lead, told, last = None, False, None  # of the last key: its first row, whether that has been passed on, its last node
        for b in batches:
            if not b.num_rows:
                continue
            cols = [c.to_numpy() for c in b.columns]
            on = np.concatenate([[last != (cols[0][0], cols[1][0])], (cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1])])
            last = (cols[0][-1], cols[1][-1])
            cols = [x[on] for x in cols]
            held = lead is not None
            if held:
                cols = [np.concatenate([x, y]) for x, y in zip(lead, cols, strict=True)]
            key = cols[0]
            starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            many = np.diff(np.append(starts, len(key)))
            at, on = np.repeat(starts, many), np.repeat(many, many) > 1
            before = told
            told = bool(many[-1] > 1) or (before and len(starts) == 1)
            lead = [x[starts[-1] : starts[-1] + 1] for x in cols]
            if held and before:
                on[0] = False
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in [c[on] for c in cols] + [c[at][on] for c in cols[1:]]], names=[*names, "lead", "lead_place", "lead_size"])

    return dealt.mapInArrow(trimmed(run), "key bigint, node bigint, place int, size int, lead bigint, lead_place int, lead_size int")


def may_be_alike(place: str, size: str, place2: str, size2: str) -> Column:
    """If this is the first shingle that both share, enough are left behind it. Covers what sizes alone rule out."""
    of, among = ALIKE
    return F.expr(f"{of + among} * least({size} - {place}, {size2} - {place2}) >= {of} * ({size} + {size2})")


def differing_bits(a: str, b: str) -> Column:
    """Of two sketches; the longer one is folded to the length of the other first."""
    half = lambda x: F.transform(F.sequence(F.lit(0), F.floor(F.size(x) / 2).cast("int") - 1), lambda i: F.get(x, i).bitwiseOR(F.get(x, i + F.floor(F.size(x) / 2).cast("int"))))
    count = lambda x, y: F.aggregate(F.zip_with(x, y, lambda u, v: F.bit_count(u.bitwiseXOR(v))), F.lit(0), lambda n, k: n + k)
    a, b = F.col(a), F.col(b)
    return F.when(F.size(a) > F.size(b), count(half(a), b)).when(F.size(a) < F.size(b), count(a, half(b))).otherwise(count(a, b))


def alike(pairs: DataFrame, nodes: DataFrame, texts: DataFrame) -> DataFrame:
    """Those pairs (a, b) whose whole sets are alike. nodes: what prepared gives, a row a node. Sizes and sketches rule out almost all others before any set is made."""
    of, among = ALIKE
    known = nodes.select("node", "size", "sketch")
    near = pairs.join(known.toDF("a", "n_a", "s_a"), "a").join(known.toDF("b", "n_b", "s_b"), "b")
    # sets alike have so few members that only one of them has; lengths of sketches differ by a factor of two at most then
    few = (of + among) * F.least("n_a", "n_b") >= of * (F.col("n_a") + F.col("n_b"))
    near = written(near.where(few).where((of + among) * differing_bits("s_a", "s_b") <= (among - of) * (F.col("n_a") + F.col("n_b"))).select("a", "b"), "near")
    ids = near.select(F.col("a").alias("node")).union(near.select("b")).distinct()
    some = nodes.join(ids, "node", "left_semi").select("hash").distinct()
    one = texts.join(some, "hash", "left_semi").groupBy("hash").agg(F.min("text").alias("text"))
    sets = written(with_sets(one).dropDuplicates(["node"]), "sets")
    both = near.join(sets.toDF("a", "set_a"), "a").join(sets.toDF("b", "set_b"), "b")
    shared = F.size(F.array_intersect("set_a", "set_b"))
    return both.where((of + among) * shared >= of * (F.size("set_a") + F.size("set_b"))).select("a", "b")


def simhash_pairs(nodes: DataFrame) -> DataFrame:
    """(a, b): nodes that a fingerprint, or a link of its deletion variants, has in common. Each fingerprint stands in by its smallest node."""
    firsts = nodes.groupBy("fingerprint").agg(F.min("node").alias("first"))
    same = nodes.select("fingerprint", "node").join(firsts, "fingerprint").where("node != first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    near = links(firsts.select("fingerprint"), "fingerprint").distinct().toDF("x", "y")
    near = near.join(firsts.toDF("x", "a"), "x").join(firsts.toDF("y", "b"), "y").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return same.union(near)


def similar_groups(rows: DataFrame, texts: DataFrame) -> DataFrame:
    """(node, root) for nodes that are alike to another, directly or in steps; root is the smallest node of the group.

    rows: what prepared makes of texts (id, hash, text), hash being equal for equal texts. Texts without words are like each other only.
    """
    nodes = written(rows.groupBy("node").agg(*[F.min(x).alias(x) for x in ("hash", "fingerprint", "size", "sketch")]), "nodes")  # a node's rows have the same sketch
    texts = texts.select("text", "hash")
    index = written(shared_keys(first_shingles(texts)), "index")
    star = index.where("node != lead").where(may_be_alike("lead_place", "lead_size", "place", "size")).select(F.col("lead").alias("a"), F.col("node").alias("b"))
    tied = written(alike(written(star.union(simhash_pairs(nodes)).distinct(), "pairs"), nodes, texts), "tied")
    group = components(tied, "a", "b")
    # pairs with the lead are settled; of the others those in different groups may still join them
    left = index.join(group, "node", "left").withColumn("group", F.coalesce("root", "node")).where("node != lead").select("key", "node", "place", "size", "group")
    mixed = left.groupBy("key").agg(F.min("group").alias("lo"), F.max("group").alias("hi")).where("lo < hi").select("key")
    left = written(left.join(mixed, "key", "left_semi"), "left")
    other = left.toDF("key", *[f"{c}2" for c in left.columns[1:]])
    met = left.join(other, "key").where("node < node2 and group != group2").where(may_be_alike("place", "size", "place2", "size2"))
    more = alike(written(met.select(F.col("node").alias("a"), F.col("node2").alias("b")).distinct(), "pairs"), nodes, texts)
    return components(tied.union(more), "a", "b")
