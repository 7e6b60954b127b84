"""Token ids in ORC files.

Texts are dealt by ranges of the key, so that files follow each other in key order; each task tokenises its sorted range and writes
(part, doc_id, start in the part, ids). ORC run-length encodes the integers, indexes every few thousand rows and
keeps Bloom filters on doc_id, so stripes can be read side by side and lookups skip what cannot match.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxmine.llm.common import trimmed, written

END_ID = 1
#: Words whose ids a worker remembers (some 30 bytes each); then it forgets all and begins anew.
MEMORY = 1_000_000
_LONGEST = 64


class WordEncoder:
    """Ids of whole texts, word by word.

    No rule of a `word` tokenizer looks past ASCII white space, past the step from an ASCII letter to a point or comma (or back), or at the
    case of ASCII letters, so a text's ids are those of its words in turn. Words are found and hashed in numpy, 64 random bits for
    each byte and place, and only words not met before go to the library; plain words go many at a time, as the last token of each
    is marked in the vocabulary. Texts with the start of a special token's name go to the library whole. Words remembered are told apart by their 64 bits
    alone: among MEMORY of them two are alike with a chance of 3 in 100 million.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocab = self.tokenizer.get_vocab(with_added_tokens=True)
        self.last = np.zeros(max(vocab.values()) + 1, bool)
        self.last[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        self.bits = np.random.default_rng(7).integers(0, 2**64, (_LONGEST, 256), np.uint64).ravel()
        codes = np.arange(256)
        self.lower = np.where((codes >= 65) & (codes <= 90), codes + 32, codes).astype(np.uint8)
        self.kind = np.zeros(256, np.uint8)  # 1: space, 2: letter, 4: a mark that ends or begins a word beside a letter
        self.kind[[32, *range(9, 14)]] = 1
        self.kind[97:123] = 2
        self.kind[list(b".,!?;:|")] = 4
        self.forget()

    def forget(self) -> None:
        self.known = np.zeros(0, np.uint64)
        self.at = np.zeros(0, np.int64)
        self.size = np.zeros(0, np.int32)
        self.pool: np.ndarray = np.zeros(1 << 16, np.uint32)
        self.used = 0

    def put(self, ids: np.ndarray) -> int:
        if self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(max(len(self.pool), len(ids)), np.uint32)])
        self.pool[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        return self.used - len(ids)

    def look_up(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Places in the pool and sizes of words not met before."""
        plain = [i for i, w in enumerate(words) if w.isalpha()]
        at, size = np.zeros(len(words), np.int64), np.zeros(len(words), np.int32)
        rest = [i for i, w in enumerate(words) if not w.isalpha()]
        groups = [plain[i : i + 200] for i in range(0, len(plain), 200)]
        for group, e in zip(groups, self.tokenizer.encode_batch_fast([" ".join(words[i] for i in g) for g in groups], add_special_tokens=False), strict=True):
            ids = np.array(e.ids, np.uint32)
            ends = np.flatnonzero(self.last[ids]) + 1
            if len(ends) != len(group):
                rest += group
                continue
            starts = np.concatenate([[0], ends[:-1]])
            at[group] = self.put(ids) + starts
            size[group] = ends - starts
        for i, e in zip(rest, self.tokenizer.encode_batch_fast([words[i] for i in rest], add_special_tokens=False), strict=True):
            at[i], size[i] = self.put(np.array(e.ids, np.uint32)), len(e.ids)
        return at, size

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in turn, each with END_ID behind; how many each text has)."""
        data = [(t or "").encode("utf-8") for t in texts]
        odd = {i: np.array([*self.tokenizer.encode(texts[i], add_special_tokens=False).ids, END_ID], np.uint32) for i, d in enumerate(data) if b"<|" in d}
        flat, sizes = self.words(data if not odd else [b"" if i in odd else d for i, d in enumerate(data)])
        if odd:
            each = np.split(flat, np.cumsum(sizes)[:-1])
            each = [odd.get(i, x) for i, x in enumerate(each)]
            flat, sizes = np.concatenate(each), np.array([len(x) for x in each], np.int64)
        return flat, sizes

    def words(self, data: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        if len(self.known) > MEMORY:
            self.forget()
        whole = self.lower[np.frombuffer(b"\n".join(data), np.uint8)]
        offsets = np.cumsum([len(d) + 1 for d in data])
        kind = self.kind[whole]
        full = kind != 1
        begins = full.copy()
        if len(whole):
            begins[1:] &= (kind[:-1] == 1) | ((kind[1:] | kind[:-1]) == 6)
        owner = np.searchsorted(np.flatnonzero(begins), offsets)  # words before the end of each text
        b = whole[full]
        starts = np.flatnonzero(begins[full])
        if not len(starts):
            return np.full(len(data), END_ID, np.uint32), np.ones(len(data), np.int64)
        lens = np.diff(np.append(starts, len(b)))
        place = np.arange(len(b), dtype=np.int32) - np.repeat(starts.astype(np.int32), lens)
        h = np.add.reduceat(self.bits[(np.minimum(place, _LONGEST - 1) << 8) | b], starts)
        for i in np.flatnonzero(lens > _LONGEST):
            h[i] = int.from_bytes(hashlib.blake2b(b[starts[i] : starts[i] + lens[i]].tobytes(), digest_size=8).digest(), "little")
        uniq, back = np.unique(h, return_inverse=True)
        spot = np.searchsorted(self.known, uniq)
        new = spot == len(self.known)
        new[~new] = self.known[spot[~new]] != uniq[~new]
        if new.any():
            one = np.zeros(len(uniq), np.int64)
            one[back] = np.arange(len(back))
            text = b.tobytes()
            words = [text[starts[i] : starts[i] + lens[i]].decode("utf-8") for i in one[new].tolist()]
            at, size = self.look_up(words)
            self.known = np.insert(self.known, spot[new], uniq[new])
            self.at, self.size = np.insert(self.at, spot[new], at), np.insert(self.size, spot[new], size)
            spot = np.searchsorted(self.known, uniq)
        n = self.size[spot][back].astype(np.int64)
        at = self.at[spot][back]
        ends = np.cumsum(n)
        ids = self.pool[np.arange(int(ends[-1])) + np.repeat(at - (ends - n), n)]
        cuts = np.concatenate([[0], ends])[owner]  # ids before the end of each text
        return np.insert(ids, cuts, np.uint32(END_ID)), np.diff(np.concatenate([[0], cuts])) + 1


_ENCODERS: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    """One for each Python worker."""
    if path not in _ENCODERS:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def pieces(column, most: int = 500_000):
    """Slices of a text column of about `most` characters."""
    texts, total = [], 0
    for t in column:
        texts.append(t.as_py())
        total += len(texts[-1] or "")
        if total > most:
            yield texts
            texts, total = [], 0
    if texts:
        yield texts


def write_ids(df: DataFrame, key: str, text: str, tokenizer: str, path: str, stripe_bytes: int = 16 << 20, stride: int = 2000) -> None:
    """Writes ids of all whole texts, each closed by END_ID, in ascending key order (null first; ties by a hash of the text, then by the text), so that rows of one key, or of none, may be dealt to many tasks.

    Null and empty texts hold the end id only. Files have the columns part, doc_id, part_start and ids. An empty df gives
    a folder with an empty file. Other columns are ignored.
    """
    rows = df.select(F.col(key).cast("long").alias("doc_id"), F.coalesce(text, F.lit("")).alias("text"))
    n = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    hashed = rows.select("*", F.xxhash64("text").alias("tie"))
    dealt = hashed.repartitionByRange(n, F.col("doc_id").asc_nulls_first(), "tie").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "tie", "text").drop("tie")

    def run(batches):
        from pyspark import TaskContext

        part, start = TaskContext.get().partitionId(), 0
        enc = encoder(tokenizer)
        for b in batches:
            done = 0
            for texts in pieces(b.column(1)):
                flat, n_ids = enc.encode(texts)
                starts = start + np.cumsum(n_ids) - n_ids
                start += int(n_ids.sum())
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n_ids)]).astype(np.int32)), pa.array(flat.astype(np.int32)))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(texts), part, np.int32)), b.column(0).slice(done, len(texts)), pa.array(starts), lists], names=["part", "doc_id", "part_start", "ids"])
                done += len(texts)

    out = dealt.mapInArrow(trimmed(run), "part int, doc_id long, part_start long, ids array<int>")
    out.write.option("orc.bloom.filter.columns", "doc_id").option("orc.bloom.filter.fpp", 0.01).option("orc.row.index.stride", stride).option("orc.stripe.size", stripe_bytes).option("compression", "zstd").orc(path)


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("part int, doc_id long, part_start long, ids array<int>").orc(path)


def digest(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens and ids_crc32 of what the files hold."""

    def crc(batches):
        for b in batches:
            ids = b.column(3)
            flat, off = ids.values.to_numpy(zero_copy_only=False).astype("<u4"), ids.offsets.to_numpy()
            sums = [zlib.crc32(flat[off[i] : off[i + 1]].tobytes()) for i in range(len(ids))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(np.diff(off).astype(np.int64)), pa.array(sums, pa.int64())], names=["part", "doc_id", "part_start", "n_tokens", "ids_crc32"])

    rows = written(read_ids(spark, path).mapInArrow(trimmed(crc), "part int, doc_id long, part_start long, n_tokens long, ids_crc32 long"), "token-rows")
    # a row for each written file at most
    parts = rows.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    before = parts.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    return rows.join(F.broadcast(before), "part").select("doc_id", (F.col("before") + F.col("part_start")).alias("start"), "n_tokens", "ids_crc32")
