"""Language identification by cross-parsing.

A suffix automaton of a bounded reference text stands for each language. A document is cut greedily into the longest
phrases that occur in the reference; the language that needs the fewest phrases, normalised by its reference's
length, wins; of equals the first by name. Letters are lower-cased and taken as UTF-8 bytes, so that any script has an alphabet of a few dozen
codes. Automata are dense transition tables, and texts are parsed in lanes of LANE bytes side by side,
so that one step of numpy advances thousands of places of many documents; a lane is first parsed as if a phrase began with it, and
then again from the state that the lane before it ends in, until both parses meet. So phrases are those of the whole text.
"""

from __future__ import annotations

import sys
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from boxmine.llm.common import extended, map_rows, quoted

LANE = 256
#: So few lanes are parsed anew one by one: texts that repeat themselves may keep two parses apart from lane to lane.
FEW = 64
#: The sample of rows that a language is learned from: at most so many documents, whole, of so many characters each and so many bytes in all. Only if no text of a
#: language is that short, a stretch of so many characters stands for the language.
REFERENCE_DOCS, REFERENCE_EACH, REFERENCE_BYTES = 96, 4_000, 30_000


def automaton(text: np.ndarray, alphabet: int) -> np.ndarray:
    """Transitions of the suffix automaton of a code sequence: a row for each state, 0 is dead, 1 the root."""
    link, length, moves = [0, 0], [0, 0], [{}, {}]
    last = 1
    for c in text.tolist():
        cur = len(length)
        length.append(length[last] + 1), link.append(1), moves.append({})
        p = last
        while p and c not in moves[p]:
            moves[p][c] = cur
            p = link[p]
        if p:
            q = moves[p][c]
            if length[p] + 1 == length[q]:
                link[cur] = q
            else:
                copy = len(length)
                length.append(length[p] + 1), link.append(link[q]), moves.append(dict(moves[q]))
                while p and moves[p].get(c) == q:
                    moves[p][c] = copy
                    p = link[p]
                link[q] = link[cur] = copy
        last = cur
    table = np.zeros((len(length), alphabet), np.uint16 if len(length) < 65536 else np.uint32)
    for s, m in enumerate(moves):
        for c, t in m.items():
            table[s, c] = t
    return table


@cache
def letters() -> np.ndarray:
    """For every code point its lower-case letter, 0 for what is no letter. The same for all models; built once in a worker."""
    out = np.zeros(sys.maxunicode + 1, np.uint32)
    for i in range(sys.maxunicode + 1):
        ch = chr(i)
        if ch.isalpha():
            out[i] = ord(ch.lower()[0])
    return out


def normal(text: str | None) -> np.ndarray:
    """UTF-8 bytes of a text's letters, lower-cased, with every run of other characters as one space; empty if there is no letter."""
    c = letters()[np.frombuffer((text or "").encode("utf-32-le", "surrogatepass"), np.uint32)]
    if not c.any():
        return np.zeros(0, np.uint8)
    keep = c != 0
    keep[1:] |= c[:-1] != 0
    c = np.where(c, c, 32)[keep]
    return np.frombuffer(c.astype("<u4").tobytes().decode("utf-32-le").encode("utf-8"), np.uint8)


@dataclass
class LanguageModel:
    """codes: of every byte; bytes of the references have codes from 0, all others share the next, and padding comes last."""

    codes: np.ndarray
    names: list[str]
    tables: list[np.ndarray]
    sizes: list[int]

    @property
    def pad(self) -> int:
        return int(self.codes.max()) + 1


def train(samples: list[tuple[str, str]]) -> LanguageModel:
    """samples: (language, text), whole texts, in the order in which they count. Texts that would take a language over REFERENCE_BYTES are passed over, the first excepted."""
    found: dict[str, list[np.ndarray]] = {}
    for lang, text in samples:
        held, new = found.setdefault(lang, []), normal(text)
        if len(new) and (not held or sum(map(len, held)) + len(new) <= REFERENCE_BYTES):
            held.append(new)
    found = {lang: np.concatenate(texts) for lang, texts in found.items() if texts}
    known = np.unique(np.concatenate([*found.values(), np.zeros(0, np.uint8)]))
    codes = np.full(256, len(known), np.uint16)
    codes[known] = np.arange(len(known))
    model = LanguageModel(codes, sorted(found), [], [])
    for name in model.names:
        table = automaton(codes[found[name]], model.pad + 1)
        table[:, model.pad] = np.arange(len(table))
        table[1, model.pad] = 0
        model.tables.append(table)
        model.sizes.append(max(2, len(found[name])))
    return model


def phrases(lanes: np.ndarray, begins: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Phrases of each lane. lanes: codes, a column for each lane; begins: lanes that begin a text, the others go on where the lane before them ends."""
    width = table.shape[1]
    flat, root = table.ravel(), table[1]

    def step(state: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        nxt = flat[state * width + row]
        dead = nxt == 0
        # a code that the reference lacks is a phrase of its own: it leads to the dead state, from which any code begins one
        return np.where(dead, root[row], nxt).astype(np.int64), dead & (row != width - 1)

    n = lanes.shape[1]
    state, count = np.zeros(n, np.int64), np.zeros(n, np.int64)
    for row in lanes:
        state, new = step(state, row)
        count += new
    leaves, entered = state, np.zeros(n, np.int64)  # the states that lanes end in, and those that they were parsed from

    def walk(i: int) -> None:
        """Parses lane i anew, and those behind it as long as the lane before them ends otherwise than before."""
        cells, pad = memoryview(flat), width - 1
        while i < n and not begins[i] and (state := int(leaves[i - 1])) != (old := int(entered[i])):
            entered[i] = state
            more = 0
            for c in lanes[:, i].tolist():
                if state == old:
                    break
                if not (nxt := cells[state * width + c]):
                    nxt, more = cells[width + c], more + (c != pad)
                state = nxt
                if not (nxt := cells[old * width + c]):
                    nxt, more = cells[width + c], more - (c != pad)
                old = nxt
            count[i] += more
            if state == old:
                return
            leaves[i] = state
            i += 1

    while True:
        entry = np.where(begins, 0, np.concatenate([[0], leaves[:-1]]))
        live = np.flatnonzero(entry != entered)
        if len(live) <= FEW:
            for i in live.tolist():
                walk(i)
            return count
        old, state, more = entered[live], entry[live], np.zeros(len(live), np.int64)
        entered[live] = state
        for i, row in enumerate(lanes):
            (old, passed), (state, new) = step(old, row[live]), step(state, row[live])
            more += new
            more -= passed
            if i % 4 == 3:  # from where both parses meet they are the same
                met = state == old
                count[live[met]] += more[met]
                live, old, state, more = live[~met], old[~met], state[~met], more[~met]
                if not len(live):
                    break
        count[live] += more
        leaves[live] = state


def parse(texts: list[np.ndarray], model: LanguageModel) -> tuple[np.ndarray, np.ndarray]:
    """Best language of each byte sequence and the score: the share by which it beats the second."""
    lens = np.array([len(t) for t in texts], np.int64)
    n_lanes = -(-lens // LANE)
    owner = np.repeat(np.arange(len(texts)), n_lanes)
    first = np.concatenate([[0], np.cumsum(n_lanes)])
    lanes = np.full((len(owner), LANE), model.pad, np.uint16)
    for i, t in enumerate(texts):
        lanes[first[i] : first[i + 1]].reshape(-1)[: len(t)] = model.codes[t]
    lanes, begins = np.ascontiguousarray(lanes.T), np.isin(np.arange(len(owner)), first[:-1])
    cost = np.empty((len(model.names), len(texts)))
    for j, table in enumerate(model.tables):
        cost[j] = np.bincount(owner, phrases(lanes, begins, table), minlength=len(texts)) * np.log2(model.sizes[j])
    best = cost.argmin(axis=0) if len(texts) else np.zeros(0, int)
    if len(model.names) < 2:
        return best, np.ones(len(texts))
    part = np.partition(cost, 1, axis=0)
    return best, np.clip(1 - part[0] / np.maximum(part[1], 1e-9), 0.0, 1.0)


def reference_samples(df: DataFrame, lang: str, text: str, key: str, docs: int = REFERENCE_DOCS) -> list[tuple[str, str]]:
    """At most `docs` labelled texts a language: those of up to REFERENCE_EACH characters with the smallest hash of the key; where these are fewer, stretches of longer ones behind them."""
    rows = df.where(F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).alias("lang"), (F.length(text) > REFERENCE_EACH).alias("long"), F.xxhash64(key).alias("h"), F.substring(text, 1, REFERENCE_EACH).alias("text"))
    ranked = rows.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("long", "h", "text"))).where(F.col("r") <= docs)
    return [(r["lang"], r["text"]) for r in sorted(ranked.collect(), key=lambda r: (r["lang"], r["r"])) if not r["long"] or r["r"] == 1]


def predict(df: DataFrame, text: str, model: LanguageModel, batch_chars: int = 1_000_000) -> DataFrame:
    """df with lang_pred and score for every whole text.

    Null texts and texts without a letter are `und` with score 0, as is everything if the model knows no language. Of languages that need equally many normalised
    phrases the first by name wins, with score 0. Repeated rows are judged each.
    Columns named lang_pred and score are replaced; all others pass.
    """
    keep = [c for c in df.columns if c not in ("lang_pred", "score")]
    at, shared = keep.index(text), df.sparkSession.sparkContext.broadcast(model)  # a few MB a language, whatever the input

    def run(batches):
        m = shared.value
        for b in batches:
            names, scores, held, total = ["und"] * b.num_rows, np.zeros(b.num_rows), [], 0

            def flush():
                if held:
                    best, score = parse([c for _, c in held], m)
                    for (i, _), k, s in zip(held, best, score, strict=True):
                        names[i], scores[i] = m.names[k], s
                    held.clear()

            for i, t in enumerate(b.column(at)):
                c = normal(t.as_py())
                if len(c) and m.names:
                    held.append((i, c))
                    total += len(c)
                    if total > batch_chars:
                        flush()
                        total = 0
            flush()
            yield extended(b, lang_pred=pa.array(names, pa.string()), score=pa.array(scores))

    return map_rows(df.select(*quoted(keep)), run, "lang_pred string, score double")
