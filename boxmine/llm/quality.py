"""Quality rules: text statistics, and decision lists learned over them by sequential covering.

A rule is a conjunction of thresholds on shares (symbols a word, repeated words a word, ...). It is grown on two thirds of
the labelled rows by information gain, pruned on the rest, and kept while it is right more often than wrong there;
the rows it covers leave, and the next rule is learned from what remains. The list goes out as one ordered CASE expression.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxmine.llm.common import extended, free_prefix, map_rows, quoted

SYMBOLS = b"#*$%&|<>"
STATS = ["n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_upper", "n_letters", "n_marks"]
#: Labelled rows that rules are learned from, those with the smallest hash of doc_id; the rest of the engine sees all rows.
MAX_LABELLED = 20_000


def repeat_words(words: list[bytes]) -> int:
    """Words that lie in a window of three words which occurs twice or more."""
    n = len(words)
    if n < 4:
        return 0
    ids: dict[bytes, int] = {}
    a = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    v = len(ids)
    pair = a[:-1] * v + a[1:]
    if v >= 2_000_000:
        pair = np.unique(pair, return_inverse=True)[1]
    tri = pair[:-1] * v + a[2:]
    order = np.argsort(tri, kind="stable")
    s = tri[order]
    same = s[1:] == s[:-1]
    if not same.any():
        return 0
    hit = np.zeros(n - 2, bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    covered = np.zeros(n, bool)
    for shift in range(3):
        covered[shift : n - 2 + shift] |= hit
    return int(covered.sum())


def text_stats(text: str | None) -> tuple[int, ...]:
    """The STATS of one text. Null and empty texts: all zero but n_lines, which is 1 for the empty text too."""
    data = (text or "").encode("utf-8", "replace")
    words = data.split()
    codes = np.frombuffer(data, np.uint8)
    hist = np.bincount(codes, minlength=256)
    space = int(hist[32] + hist[9:14].sum())
    points = len(codes) - int(hist[128:192].sum())
    seen: set[bytes] = set()
    dup = 0
    if b"\n" in data:
        for line in data.split(b"\n"):
            if line in seen:
                dup += 1
            elif line.strip():
                seen.add(line)
    upper, lower = int(hist[65:91].sum()), int(hist[97:123].sum())
    return (len(words), points - space, int(hist[list(SYMBOLS)].sum()), int(hist[10]) + 1, dup, repeat_words(words), upper, upper + lower + int(hist[192:].sum()), int(hist[[33, 63]].sum()))


def with_stats(df: DataFrame, text: str, keep: list[str]) -> DataFrame:
    """The columns `keep` and the STATS of every whole text. A kept column with the name of a statistic is replaced by it."""
    keep = [c for c in keep if c not in STATS]
    src = df.select(*quoted(keep), F.col(text).alias(body := free_prefix(df, "_text")))

    def run(batches):
        for b in batches:
            rows = [text_stats(t.as_py()) for t in b.column(len(keep))]
            cols = np.array(rows, np.int64).reshape(-1, len(STATS)).T
            short = b.set_column(len(keep), b.schema.field(len(keep)), pa.nulls(b.num_rows, pa.string()))  # texts stay behind
            yield extended(short, **dict(zip(STATS, map(pa.array, cols), strict=True)))

    return map_rows(src, run, ", ".join(f"{s} bigint" for s in STATS)).drop(body)


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def features() -> dict[str, Column]:
    share = lambda a, b: F.col(a) / F.greatest(F.col(b), F.lit(1))
    return {
        "symbol_share": share("n_symbols", "n_words"), "repeat_share": share("n_repeat_words", "n_words"), "dup_line_share": share("n_dup_lines", "n_lines"),
        "mean_word": share("word_chars", "n_words"), "upper_share": share("n_upper", "n_letters"), "letter_share": share("n_letters", "word_chars"), "mark_share": share("n_marks", "n_words"),
    }


@dataclass(frozen=True)
class Test:
    feature: str
    above: bool
    value: float

    def holds(self, x: dict[str, np.ndarray]) -> np.ndarray:
        return x[self.feature] > self.value if self.above else x[self.feature] <= self.value

    def column(self) -> Column:
        c = features()[self.feature]
        return c > self.value if self.above else c <= self.value


Rule = tuple[Test, ...]


def covers(rule: Rule, x: dict[str, np.ndarray], n: int) -> np.ndarray:
    out = np.ones(n, bool)
    for t in rule:
        out &= t.holds(x)
    return out


def grow(x: dict[str, np.ndarray], bad: np.ndarray, most: int = 4, cuts: int = 64) -> Rule:
    """Adds the threshold that gains most information about bad rows, until no good row is covered."""
    on, rule = np.ones(len(bad), bool), ()
    while len(rule) < most and bad[on].any() and not bad[on].all():
        p0, n0 = bad[on].sum(), (~bad[on]).sum()
        best = (0.0, None)
        for name, v in x.items():
            seen = np.unique(v[on])
            if len(seen) < 2:
                continue
            picks = seen[np.linspace(0, len(seen) - 2, min(cuts, len(seen) - 1)).astype(int)]
            nexts = seen[np.searchsorted(seen, picks) + 1]
            for value in (picks + nexts) / 2:
                hit = v[on] > value
                for above, h in ((True, hit), (False, ~hit)):
                    p, n = bad[on][h].sum(), (~bad[on][h]).sum()
                    if p and (gain := p * (np.log2(p / (p + n)) - np.log2(p0 / (p0 + n0)))) > best[0] + 1e-9:
                        best = (gain, Test(name, above, float(value)))
        if best[1] is None:
            break
        rule = (*rule, best[1])
        on &= best[1].holds(x)
    return rule


def worth(rule: Rule, x: dict[str, np.ndarray], bad: np.ndarray) -> float:
    on = covers(rule, x, len(bad))
    p, n = bad[on].sum(), (~bad[on]).sum()
    return (p - n) / (p + n) if p + n else -1.0


def learn(x: dict[str, np.ndarray], bad: np.ndarray, held: np.ndarray, most: int = 16, least: float = 0.8, support: int = 5) -> list[Rule]:
    """Ordered rules for bad rows. held: the rows for pruning. No labels, or one class only: no rules."""
    out: list[Rule] = []
    left = np.ones(len(bad), bool)
    take = lambda m: {k: v[m] for k, v in x.items()}
    while len(out) < most and (g := left & ~held).sum() and bad[g].sum() >= support:
        rule = grow(take(g), bad[g])
        h = left & held
        if not rule:
            break
        if h.any():
            rule = max((rule[: i + 1] for i in range(len(rule))), key=lambda r: (worth(r, take(h), bad[h]), -len(r)))
            if worth(rule, take(h), bad[h]) < least:
                break
        on = covers(rule, x, len(bad)) & left
        if bad[on].sum() < support:
            break
        out.append(rule)
        left &= ~on
    return out


def verdict(rules: list[Rule]) -> Column:
    """True: good. One CASE with a branch for each rule, in order."""
    out = F.lit(True)
    for rule in reversed(rules):
        test = rule[0].column()
        for t in rule[1:]:
            test = test & t.column()
        out = F.when(test, F.lit(False)).otherwise(out)
    return out


def learn_from(stats: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> list[Rule]:
    """Rules from stats (doc_id and STATS) and labels (doc_id, quality). Null labels don't count; a document with several gets the lowest."""
    one = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    rows = stats.where(~base_failed()).join(one, "doc_id").select("doc_id", F.pmod(F.xxhash64("doc_id"), F.lit(1 << 32)).alias("h"), (F.col("quality") == 0).alias("bad"), *[c.alias(k) for k, c in features().items()])
    # twice what is needed, by a bound on the hash, so that no task sends more to be ranked
    rows = rows.where(F.col("h") < int((1 << 32) * min(1.0, 2 * max_labelled / max(1, one.count()))))
    data = rows.orderBy("h", "doc_id", *features()).limit(max_labelled).toPandas()
    x = {k: data[k].to_numpy(float) for k in features()}
    return learn(x, data["bad"].to_numpy(bool), (data["h"].to_numpy(np.int64) % 3 == 0) if len(data) else np.zeros(0, bool))


def describe(rules: list[Rule]) -> list[str]:
    return [" and ".join(f"{t.feature} {'>' if t.above else '<='} {t.value:.4g}" for t in r) for r in rules]


