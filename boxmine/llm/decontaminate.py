"""Benchmark decontamination by pigeonhole edit matching.

Texts are lower-cased and their runs of other than letters and digits become one space. An item with an error budget
of e is cut into e + 1 pieces, one of which survives any e edits: exact hits of all pieces of all items come from one pass of an
Aho-Corasick automaton over each text. A hit whose surroundings share enough 4-grams with the item is
verified with Myers' bit-parallel distance.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxmine.llm.common import map_rows, trimmed

#: Edits allowed as a share of an item's length, and the shortest piece that is worth looking up.
ERROR_SHARE, PIECE = 0.08, 12
#: Items go to the workers in blocks of so many characters, each a pass over the texts.
BLOCK_CHARS = 4_000_000
_OTHER = re.compile(r"[\W_]+")


def normal(text: str | None) -> str:
    return _OTHER.sub(" ", (text or "").lower()).strip()


def budget(item: str, share: float = ERROR_SHARE) -> int:
    return max(0, min(int(len(item) * share), len(item) // PIECE - 1))


def cut(item: str, pieces: int) -> list[tuple[int, str]]:
    at = [len(item) * i // pieces for i in range(pieces + 1)]
    return [(at[i], item[at[i] : at[i + 1]]) for i in range(pieces)]


def myers(pattern: str, text: str) -> tuple[int, int]:
    """(distance, end): the best match of the whole pattern anywhere in text, the first of equals."""
    m = len(pattern)
    if not m:
        return 0, 0
    full, top = (1 << m) - 1, 1 << (m - 1)
    peq: dict[str, int] = {}
    for i, ch in enumerate(pattern):
        peq[ch] = peq.get(ch, 0) | 1 << i
    vp, vn, score, best, end = full, 0, m, m, 0
    for j, ch in enumerate(text):
        eq = peq.get(ch, 0)
        x = eq | vn
        d0 = ((((x & vp) + vp) ^ vp) | x) & full
        hp, hn = (vn | ~(vp | d0)) & full, vp & d0
        if hp & top:
            score += 1
        elif hn & top:
            score -= 1
        y = (hp << 1) & full
        vp, vn = ((hn << 1) | ~(d0 | y)) & full, d0 & y
        if score < best:
            best, end = score, j + 1
    return best, end


def grams(s: str, q: int = 4) -> set[str]:
    return {s[i : i + q] for i in range(len(s) - q + 1)}


class Matcher:
    """Looks for all items of a block in a text."""

    def __init__(self, items: list[tuple[int, str]], share: float):
        import ahocorasick

        self.items = [(k, t, budget(t, share), grams(t)) for k, t in items if t]
        at: dict[str, list[tuple[int, int]]] = {}
        for i, (_, t, e, _) in enumerate(self.items):
            for start, piece in cut(t, e + 1):
                at.setdefault(piece, []).append((i, start))
        self.auto = ahocorasick.Automaton()
        for piece, where in at.items():
            self.auto.add_word(piece, (len(piece), where))
        if at:
            self.auto.make_automaton()

    def find(self, text: str) -> dict[int, tuple[int, int, int]]:
        """Item to (distance, start, end) of its best match; places are of the normalised text."""
        out: dict[int, tuple[int, int, int]] = {}
        if not len(self.auto):
            return out
        tried: dict[int, int] = {}
        for last, (n, where) in self.auto.iter(text):
            for i, start in where:
                key, item, e, own = self.items[i]
                lo = max(0, last + 1 - n - start - e)
                if lo < tried.get(i, -1) or out.get(key, (1,))[0] == 0:
                    continue
                hi = min(len(text), last + 1 - n - start + len(item) + e)
                window = text[lo:hi]
                # an edit breaks four 4-grams at most; repeats within an item only make fewer of them distinct
                if len(own & grams(window)) < len(own) - 4 * e:
                    continue
                d, end = myers(item, window)
                if d <= e:
                    back = myers(item[::-1], window[:end][::-1])[1]
                    got = (d, lo + end - back, lo + end)
                    if key not in out or got < out[key]:
                        out[key] = got
                    if d == 0:
                        tried[i] = len(text)
        return out


def blocks(items: DataFrame, key: str, text: str) -> list[list[tuple[int, str]]]:
    """Normalised items in blocks of BLOCK_CHARS characters at most (a longer item is a block)."""
    out: list[list[tuple[int, str]]] = [[]]
    size = 0
    for r in items.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(key, text).distinct().orderBy(key, text).toLocalIterator():
        t = normal(r[1])
        if out[-1] and size + len(t) > BLOCK_CHARS:
            out.append([])
            size = 0
        out[-1].append((r[0], t))
        size += len(t)
    return out


def find_items(df: DataFrame, key: str, text: str, items: DataFrame, item_key: str, item_text: str, share: float = ERROR_SHARE) -> DataFrame:
    """(doc_id, item_id, distance, start, end): a row for each text and each item in it; start and end in the normalised text.

    Whole texts are searched for whole items. Null and empty texts match nothing, null and empty items are left out, and items
    too short for two pieces of PIECE characters must occur exactly. Repeated rows are searched each. An empty side gives no rows.
    """
    out = None
    for block in blocks(items, item_key, item_text):
        sent = df.sparkSession.sparkContext.broadcast(block)  # BLOCK_CHARS at most

        def run(batches, sent=sent):
            matcher = Matcher(sent.value, share)
            for b in batches:
                rows = [(b.column(0)[i].as_py(), k, *m) for i, t in enumerate(b.column(1)) for k, m in matcher.find(normal(t.as_py())).items()]
                cols = list(zip(*rows, strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "item_id", "distance", "start", "end"])

        part = df.select(F.col(key).cast("long"), F.col(text)).mapInArrow(trimmed(run), "doc_id long, item_id long, distance long, start long, end long")
        out = part if out is None else out.union(part)
    return out


def drop_contaminated(df: DataFrame, text: str, items: DataFrame, item_key: str, item_text: str, share: float = ERROR_SHARE) -> DataFrame:
    """df without the rows whose text holds an item; all columns pass. Decided row by row, with no join."""
    at = df.columns.index(text)
    for block in blocks(items, item_key, item_text):
        sent = df.sparkSession.sparkContext.broadcast(block)

        def run(batches, sent=sent):
            matcher = Matcher(sent.value, share)
            for b in batches:
                clean = np.array([not matcher.find(normal(t.as_py())) for t in b.column(at)], bool)
                yield b.filter(pa.array(clean))

        df = map_rows(df, run)
    return df
