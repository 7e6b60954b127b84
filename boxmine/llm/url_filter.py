"""URL rules looked up in a cascade of Bloom filters.

A rule is a host and a path start (`example.com/en/7`); it fits the host, all its subdomains and every path that starts so.
The keys of a URL are its host's suffixes joined to its path's starts, of the label counts and lengths that rules have.
Level 0 of the cascade encodes the listed keys, level 1 those keys of the corpus that level 0 takes in wrongly, level 2
the listed keys that level 1 takes in wrongly, and so on until a level has no errors: over this universe of keys
membership is then exact. Lookups are bit tests on literals, with no join.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.llm.common import ascii_lower, quoted, shared_dir, small_frame

#: A level's bits travel as literals of so many words (1 MB); a longer list of keys takes more of them. Rules come from the driver, where a rule takes
#: more room than its 10 bits, so the plan doesn't outgrow what is there already.
PART_WORDS = 1 << 17
#: Levels after which each has twice the bits a key: keys that share their places in one level hardly do so in a larger one.
PATIENCE = 16


@dataclass
class Level:
    """One Bloom filter: 63 usable bits a word keep all words positive."""

    words: list[int]
    hashes: int
    seed: int

    def has(self, key: Column) -> Column:
        parts = F.array(*[F.from_json(F.lit(json.dumps(self.words[i : i + PART_WORDS])), "array<bigint>") for i in range(0, len(self.words), PART_WORDS)])
        at = F.array(*[F.struct(word.cast("int").alias("word"), bit.alias("bit")) for word, bit in slots(key, len(self.words), self.hashes, self.seed)])
        word = lambda w: F.get(F.get(parts, F.floor(w / PART_WORDS).cast("int")), (w % PART_WORDS).cast("int"))
        return F.forall(at, lambda x: F.getbit(word(x["word"]), x["bit"]) == 1)


def slots(key: Column, n_words: int, hashes: int, seed: int) -> list[tuple[Column, Column]]:
    at = [F.pmod(F.xxhash64(F.lit(seed * 31 + i), key), F.lit(n_words * 63)) for i in range(hashes)]
    return [(F.floor(a / 63), (a % 63).cast("int")) for a in at]


def build_level(keys: DataFrame, n: int, seed: int, bits_per_key: int = 10, hashes: int = 5) -> Level:
    """keys: one column `key`, n rows."""
    n_words = max(1, math.ceil(n * bits_per_key / 63))
    pairs = F.array(*[F.struct(w.alias("word"), b.alias("bit")) for w, b in slots(F.col("key"), n_words, hashes, seed)])
    rows = keys.select(F.inline(pairs)).groupBy("word").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("bit"))).alias("bits")).collect()  # at most n_words rows
    words = [0] * n_words
    for r in rows:
        words[r["word"]] = r["bits"]
    return Level(words, hashes, seed)


@dataclass
class Cascade:
    levels: list[Level] = field(default_factory=list)
    sizes: list[int] = field(default_factory=list)

    def has(self, key: Column) -> Column:
        """True exactly for listed keys, over the universe it was built for. Null: false."""
        out = F.lit(len(self.levels) % 2 == 1)
        for i in reversed(range(len(self.levels))):
            # a key that a level does not know is listed if the level encodes wrong ones
            out = F.when(self.levels[i].has(key), out).otherwise(F.lit(i % 2 == 1))
        return F.coalesce(key.isNotNull() & out, F.lit(False))


def build_cascade(listed: DataFrame, universe: DataFrame, bits_per_key: int = 10) -> Cascade:
    """Both with one column `key`; nulls and repeats don't count. The universe is read once, for level 0: later levels have only what the one before takes in wrongly."""
    ins = listed.where("key is not null").distinct()
    out, seed = Cascade(), 0
    current, other = ins, universe.where("key is not null").join(ins, "key", "left_anti")
    while n := current.count():
        level = build_level(current, n, seed, bits_per_key << seed // PATIENCE)
        out.levels.append(level)
        out.sizes.append(n)
        # only what this level takes in wrongly is of interest further down
        wrong = other.where(level.has(F.col("key"))).distinct().checkpoint()
        current, other, seed = wrong, current, seed + 1
    return out


def split_url(url: Column) -> tuple[Column, Column]:
    """Host and path; both empty for null or without ://."""
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    url = F.coalesce(url, F.lit(""))
    return ascii_lower(F.regexp_extract(url, pattern, 1)), F.regexp_extract(url, pattern, 2)


def rule_parts(rule: str) -> tuple[str, str]:
    host, slash, rest = rule.partition("/")
    return host.lower(), slash + rest


def url_keys(host: Column, path: Column, labels: list[int], lengths: list[int]) -> Column:
    """Candidate keys of a URL, longest first; ties go to the longer host."""
    pairs = [(n, size) for size in lengths for n in labels]
    keys = [F.when((F.length(path) >= size) & (F.size(F.split(host, "[.]")) >= n), F.concat(F.substring_index(host, ".", -n), F.substring(path, 1, size))) for n, size in pairs]
    ranked = F.filter(F.array(*[F.struct(-F.length(k), -F.instr(F.concat(k, F.lit("/")), "/"), k.alias("key")) for k in keys]), lambda x: x["key"].isNotNull())
    return F.transform(F.array_sort(F.array_distinct(ranked)), lambda x: x["key"])


def judge_urls(df: DataFrame, url: str, rules: list[tuple[str, str]], default: str = "allow") -> DataFrame:
    """df with host, path, rule and verdict, for rules of (allow or block, host and path start).

    The longest rule that fits wins (of equals the one with the longer host); a URL that none fits gets `default`, for the
    cascade knows it is not listed. Null, empty and malformed URLs have empty host and path and get `default`.
    Repeated rows are judged each; other columns pass, but those four are replaced.
    """
    spark: SparkSession = df.sparkSession
    host, path = split_url(F.col(url))
    keep = [c for c in df.columns if c not in ("host", "path", "rule", "verdict")]
    own = df.select(*quoted(keep), host.alias("host"), path.alias("path"))
    if not rules:
        return own.withColumns({"rule": F.lit(None).cast("string"), "verdict": F.lit(default)})
    shared_dir(spark)
    parts = {(r := "".join(rule_parts(text))): what for what, text in rules}
    labels, lengths = sorted({len(r.partition("/")[0].split(".")) for r in parts}), sorted({len(rule_parts(r)[1]) for r in parts})
    keys = url_keys(F.col("host"), F.col("path"), labels, lengths)
    listed = small_frame(spark, [{"key": k} for k in parts], "key string")
    blocked = small_frame(spark, [{"key": k} for k, what in parts.items() if what == "block"], "key string")
    known = build_cascade(listed, df.select(host.alias("host"), path.alias("path")).select(F.explode(keys).alias("key")))
    bad = build_cascade(blocked, listed)
    rule = F.get(F.filter(keys, known.has), 0)
    return own.withColumn("rule", rule).withColumn("verdict", F.when(F.col("rule").isNull(), F.lit(default)).when(bad.has(F.col("rule")), "block").otherwise("allow"))
