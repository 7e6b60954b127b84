"""Personal data by patterns, and by contexts that are learned from what patterns find.

E-mail addresses, IP addresses, card and phone numbers that regular expressions find, and secrets behind names like `token =`, are seeds. The words beside a seed (one or two
before, one after, or the edge of the line), with the shape of it, are lexical patterns; tokens of that shape with a digit or an @ are instances. Over the
graph of patterns and instances, scores go to and fro: a pattern is as good as its known instances are of one kind, an instance as good as the patterns
that bring it. Instances that nothing is known of don't speak against a pattern while the known ones are as many, but its rarest word must be where it is
for such tokens: words that are all over the corpus tell nothing. Where good patterns bring
an instance that no regular expression knew, it is personal data of the patterns' kind. Everything here is DataFrame expressions.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxmine.llm.common import written

KINDS = ["email", "ip", "card", "phone"]
#: Kinds whose seeds aren't base spans: they come with those that contexts find.
MORE = ["secret"]
# What each kind looks like. A match begins where a run of its characters begins or the last match ended, and takes all it can, so that searches never
# retry inside a run; possessive loops keep Java's matcher from recursing on long runs.
PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "secret": r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z0-9+/_-]{16})(?<=(?:[Tt]oken|TOKEN|[Ss]ecret|SECRET|[Pp]assword|PASSWORD|[Kk]ey|KEY)[\"']?\s{0,2}[=:]\s{0,2}[\"']?)[A-Za-z0-9+/_-]++",
}
TOKEN = r"(?<!\S)\S*[0-9@]\S*"
#: Scores: rounds; distinct known instances that a pattern needs; the share of them that must be of its kind, and the share of known ones among all its instances; the score of an instance.
ROUNDS, SUPPORT, PURE, KNOWN, GOOD_INSTANCE = 3, 5, 0.95, 0.5, 0.9
#: Of all occurrences of a pattern's rarest word, the share that must be in the pattern.
SPECIFIC = 0.05
#: Sums along an array are taken block by block.
BLOCK = 64
#: Tasks that the rows of one text may be dealt to.
SALTS = 16


def digits(c: Column) -> Column:
    return F.regexp_replace(c, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the Luhn test."""
    each = F.transform(F.split(F.reverse(number), ""), lambda d, i: F.when(i % 2 == 0, d.cast("int")).otherwise((d.cast("int") * 2) % 10 + F.floor(d.cast("int") / 5).cast("int")))
    return F.aggregate(each, F.lit(0), lambda a, b: a + b) % 10 == 0


def valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(m, "[.]"), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.lpad(F.ltrim(p, F.lit("0")), 3, "0") <= "255"))
    if kind == "card":
        d = digits(m)
        return F.length(d).between(16, 19) & luhn(d)
    if kind == "phone":
        return F.length(digits(m)).between(8, 15)
    if kind == "secret":
        return m.rlike("[0-9]") & m.rlike("[A-Za-z]")
    return F.lit(True)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def sums_before(sizes: Column, depth: int = 3) -> Column:
    """For each number of an int array the sum of those before it, in time that grows with the array: sums of blocks first, then within each."""

    def scan(xs: Column, first: Column) -> Column:
        none = F.expr("cast(array() as array<int>)")
        return F.aggregate(xs, F.struct(first.alias("s"), none.alias("out")), lambda a, x: F.struct((a["s"] + x).alias("s"), F.concat(a["out"], F.array(a["s"])).alias("out")))["out"]

    if not depth:
        return scan(sizes, F.lit(0))

    def in_blocks(xs: Column) -> Column:
        blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(xs) - 1) / BLOCK).cast("int")), lambda b: F.slice(xs, b * BLOCK + 1, F.lit(BLOCK)))
        total = lambda bs: F.transform(bs, lambda x: F.aggregate(x, F.lit(0), lambda a, y: a + y))
        return let(blocks, lambda bs: F.flatten(F.zip_with(bs, sums_before(total(bs), depth - 1), scan)))

    return let(sizes, lambda xs: F.when(F.size(xs) <= BLOCK, scan(xs, F.lit(0))).otherwise(in_blocks(xs)))


def found(text: Column, pattern: str, more: Callable[[Column, Column], dict[str, Column]] = lambda gaps, i: {}) -> Column:
    """All matches in turn as structs of start, end (in code points), value, and what `more` makes of the stretches between matches: match i lies between gaps i and i + 1."""
    held = F.struct(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m"), F.split(text, pattern, -1).alias("gaps"))

    def spans(x: Column) -> Column:
        sizes = F.zip_with(x["gaps"], F.concat(x["m"], F.array(F.lit(""))), lambda a, b: F.length(a) + F.length(b))

        def one(m: Column, i: Column, before: Column) -> Column:
            start = F.get(before, i) + F.length(F.get(x["gaps"], i))
            return F.struct(start.alias("start"), (start + F.length(m)).alias("end"), m.alias("value"), *[c.alias(k) for k, c in more(x["gaps"], i).items()])

        return let(sums_before(sizes), lambda before: F.transform(x["m"], lambda m, i: one(m, i, before)))

    return let(held, spans)


def beside(gaps: Column, i: Column) -> dict[str, Column]:
    """left: up to two words before, on the same line, lower-cased; right: the word after. ^ and $ stand for the edges of a line, # for a neighbouring token."""
    inline = r"[^\S\n]"
    before, after = F.get(gaps, i), F.get(gaps, i + 1)
    words = F.regexp_replace(F.trim(F.reverse(F.regexp_extract(F.reverse(before), rf"^{inline}*+\S++(?:{inline}++\S++)?+", 0))), rf"{inline}+", " ")
    edge = F.when((i == 0) | before.contains("\n"), F.lit("^")).otherwise("#")
    word = F.regexp_extract(after, rf"^{inline}*+(\S++)", 1)
    return {
        "left": let(F.lower(words), lambda w: F.when(w.contains(" "), w).otherwise(F.concat_ws(" ", edge, F.nullif(w, F.lit(""))))),
        "right": F.when(word != "", F.lower(word)).when((i + 2 == F.size(gaps)) | after.contains("\n"), F.lit("$")).otherwise("#"),
    }


def if_any(test: Column, spans: Column, more: str = "") -> Column:
    return F.when(test, spans).otherwise(F.expr(f"cast(array() as array<struct<start:int,end:int,value:string{more}>>)"))


def base_spans(text: Column) -> dict[str, Column]:
    may = {
        "email": text.contains("@"), "ip": text.rlike(r"[0-9]\.[0-9]"), "card": text.rlike(r"[0-9][\x20-]?[0-9]"), "phone": text.rlike(r"\+[0-9]"),
        "secret": text.rlike(r"[=:]\s{0,2}[\"']?[A-Za-z0-9+/_-]{16}"),
    }

    def spans(kind: str) -> Column:
        return if_any(may[kind], F.filter(found(text, PATTERNS[kind]), lambda s: valid(kind, s["value"])))

    return {k: spans(k) for k in KINDS + MORE}


def trimmed(spans: Column) -> Column:
    """Tokens without the punctuation around them."""

    def one(s: Column) -> Column:
        head = F.length(F.regexp_extract(s["value"], r"^[^\p{L}\p{N}+@]*", 0))
        body = F.regexp_replace(F.substr(s["value"], head + 1), r"(?<=[\p{L}\p{N}])[^\p{L}\p{N}]++$", "")
        return F.struct((s["start"] + head).alias("start"), (s["start"] + head + F.length(body)).alias("end"), body.alias("value"), s["left"].alias("left"), s["right"].alias("right"))

    return F.filter(F.transform(spans, one), lambda s: s["end"] > s["start"])


def shape(value: Column) -> Column:
    """Coarse shape: x@x around each @; m for letters and digits, by length; else what stands between numbers, and for one number its length."""
    by = lambda n, *at: F.concat_ws(":", *[F.when(n > x, F.lit(x)) for x in at])
    marks = F.substring(F.regexp_replace(value, "[0-9]++", "9"), 1, 24)
    return F.when(value.contains("@"), F.substring(F.regexp_replace(value, "[^@]++", "x"), 1, 24)).when(value.rlike(r"\p{L}"), F.concat(F.lit("m"), by(F.length(value), 8, 16, 31, 64))).when(
        marks.rlike("^[^9]*9$"), F.concat(marks, by(F.length(digits(value)), 3, 7, 12, 15, 19))
    ).otherwise(marks)


def scan(df: DataFrame, key: str, text: str) -> DataFrame:
    """doc_id, text_key (equal for equal texts), the spans of each kind's seeds, and all tokens with a digit or @ with their contexts and shape."""
    body = F.coalesce(text, F.lit(""))
    rows = df.select(F.col(key).alias("doc_id"), body.alias("text"))
    slim = lambda spans: F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end")))
    tokens = trimmed(if_any(F.col("text").rlike("[0-9@]"), found(F.col("text"), TOKEN, beside), ",left:string,right:string"))
    told = F.transform(tokens, lambda s: F.struct(*[s[x].alias(x) for x in ("start", "end", "value", "left", "right")], shape(s["value"]).alias("shape")))
    return rows.select("doc_id", F.md5("text").alias("text_key"), *[slim(c).alias(k) for k, c in base_spans(F.col("text")).items()], told.alias("tokens"))


def occurrences(found_: DataFrame) -> DataFrame:
    """(text_key, times, start, end, value, left, right, shape, kind): tokens of every different text, which occurs so many times. kind: of the seed that lies in the token; null for a token that
    meets no seed. Tokens that a seed only overlaps, or goes on behind, are neither."""
    texts = found_.where("size(tokens) > 0").groupBy("text_key").agg(*[F.first(x).alias(x) for x in ("tokens", *KINDS, *MORE)], F.count("*").alias("times"))
    plain = F.transform("tokens", lambda s: F.struct(F.lit(None).cast("int").alias("k"), *[s[x].alias(x) for x in ("start", "end", "value", "left", "right", "shape")]))
    nothing = [F.lit(None).cast("string").alias(x) for x in ("value", "left", "right", "shape")]

    def seeds_of(at: int) -> Column:
        return F.transform((KINDS + MORE)[at], lambda s: F.struct(F.lit(at).alias("k"), s["start"].alias("start"), s["end"].alias("end"), *nothing))

    seeds = [seeds_of(at) for at in range(len(KINDS + MORE))]
    rows = texts.select("text_key", "times", F.inline(F.concat(plain, *seeds)))
    of, seed = Window.partitionBy("text_key").rowsBetween(Window.unboundedPreceding, 0), F.col("k").isNotNull()
    near = F.last(F.when(seed, F.struct("start", "end", "k")), ignorenulls=True).over(of.orderBy(F.desc("start"), F.col("k").isNull(), F.desc("k")))
    cover = F.max(F.when(seed, F.col("end"))).over(of.orderBy("start", F.col("k").isNull()))
    told = rows.withColumns({"near": near, "cover": cover}).where("k is null")
    begins = F.col("near.start") < F.col("end")
    names = F.array(*[F.lit(k) for k in KINDS + MORE])
    kept = told.where(F.when(begins, F.col("near.end") <= F.col("end")).otherwise(F.coalesce(F.col("cover") <= F.col("start"), F.lit(True))))
    return kept.select("text_key", "times", "start", "end", "value", "left", "right", "shape", F.when(begins, F.get(names, F.col("near.k"))).alias("kind"))


def patterns_of() -> Column:
    """The lexical patterns of an occurrence, with their words: the word before, the two before, the word after, the words around; each with the shape, and with a word at least."""
    last = F.substring_index("left", " ", -1)

    def mark(tag: str, *c: Column) -> Column:
        words = F.filter(F.flatten(F.array(*[F.split(x, " ") for x in c])), lambda w: w.rlike(r"[\p{L}\p{N}]"))
        return F.when(F.size(words) > 0, F.struct(F.concat_ws("\u0001", F.lit(tag), *c, F.col("shape")).alias("pattern"), words.alias("words")))

    return F.array_compact(F.array(mark("<", last), mark("<<", F.col("left")), mark(">", F.col("right")), mark("=", last, F.col("right"))))


def specific(occ: DataFrame, texts: DataFrame) -> DataFrame:
    """(pattern) of SUPPORT instances or more whose rarest word stands there in SPECIFIC of its occurrences in all texts (text), at least."""
    held = occ.groupBy("pattern").agg(F.sum("times").alias("n"), F.first("words").alias("words"), F.approx_count_distinct("value", 0.02).alias("some")).where(F.col("some") >= SUPPORT - 1)
    held = written(held.select("pattern", "n", F.explode(F.array_distinct("words")).alias("word")), "pattern-words")
    words = texts.select(F.explode(F.split(F.lower("text"), r"\s+")).alias("word")).join(held.select("word").distinct(), "word", "left_semi")
    often = held.join(words.groupBy("word").agg(F.count("*").alias("all")), "word")
    return often.groupBy("pattern").agg(F.min("all").alias("all"), F.max("n").alias("n")).where(F.col("n") >= SPECIFIC * F.col("all")).select("pattern")


def bootstrap(found_: DataFrame, texts: DataFrame) -> DataFrame:
    """(text_key, kind, start, end) of discovered spans; found_: what scan gives, of the same texts (text)."""
    occ = occurrences(found_).withColumn("x", F.explode(patterns_of())).select("text_key", "times", "start", "end", "value", "kind", "x.*")
    occ = written(occ, "pattern-occurrences")
    good_words = written(specific(occ, texts), "pattern-specific")
    occ = occ.drop("words", "times").join(good_words, "pattern", "left_semi")
    edges = written(occ.groupBy("pattern", F.col("value").alias("instance")).agg(F.max("kind").alias("kind")), "pattern-edges")
    seeds = edges.where("kind is not null").groupBy("instance").agg(F.max("kind").alias("kind"), F.lit(1.0).alias("score"))
    known = seeds
    good = None
    for _ in range(ROUNDS):
        held = edges.select("pattern", "instance").join(known, "instance", "left")
        of = [F.coalesce(F.sum(F.when(F.col("kind") == k, F.col("score"))), F.lit(0.0)) for k in KINDS + MORE]
        scored = held.groupBy("pattern").agg(F.array(*of).alias("by_kind"), F.count("score").alias("n"), F.count("*").alias("all"))
        scored = scored.withColumn("most", F.array_max("by_kind")).withColumn("sum", F.aggregate("by_kind", F.lit(0.0), lambda a, x: a + x))
        fit = scored.where((F.col("n") >= SUPPORT) & (F.col("most") >= PURE * F.col("sum")) & (F.col("n") >= KNOWN * F.col("all")))
        kind = F.get(F.array(*[F.lit(k) for k in KINDS + MORE]), (F.array_position("by_kind", F.col("most")) - 1).cast("int"))
        good = written(fit.select("pattern", kind.alias("pattern_kind"), (F.col("most") / (F.col("sum") + 1)).alias("p")), "patterns")
        # an instance is personal data unless all of its good patterns are wrong; patterns of several kinds settle nothing
        new = edges.where("kind is null").select("pattern", "instance").join(good, "pattern").groupBy("instance").agg(F.max("pattern_kind").alias("kind"), F.min("pattern_kind").alias("other"), (1 - F.exp(F.sum(F.log1p(-F.least("p", F.lit(0.999)))))).alias("score"))
        fresh = new.where((F.col("score") >= GOOD_INSTANCE) & (F.col("kind") == F.col("other"))).select("instance", "kind", "score")
        known = written(seeds.union(fresh.join(seeds, "instance", "left_anti")), "instances")
    hits = occ.where("kind is null").drop("kind").join(good, "pattern").join(known, (F.col("value") == F.col("instance")) & (F.col("kind") == F.col("pattern_kind")))
    return hits.select("text_key", "kind", "start", "end").distinct()


def listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def find_pii(df: DataFrame, key: str, text: str) -> DataFrame:
    """key, a span array (start, end in code points, end exclusive) for each of KINDS, and `more`: secrets and discovered spans, with their kind.

    Null and empty texts have no spans. Contexts count in how many different instances they hold, not in how many texts. Rows with equal texts, whatever
    their keys, are found alike and come out as often as they go in; other columns don't matter. An empty df gives an empty result.
    """
    rows = written(scan(df, key, text), "pii-scan")
    more = bootstrap(rows, df.select(F.col(text).alias("text"))).groupBy("text_key").agg(F.array_sort(F.collect_list(F.struct("kind", "start", "end"))).alias("more"))  # of one text each
    # copies of a text are dealt to several tasks
    more = more.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    out = rows.drop("tokens").withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).join(more, ["text_key", "salt"], "left")
    empty = F.expr("cast(array() as array<struct<kind:string,start:int,end:int>>)")
    return out.select(F.col("doc_id").alias(key), *KINDS, F.array_sort(F.concat(*[tagged(k) for k in MORE], F.coalesce("more", empty))).alias("more"))


def tagged(kind: str) -> Column:
    return F.transform(F.col(kind), lambda s: F.struct(F.lit(kind).alias("kind"), s["start"].alias("start"), s["end"].alias("end")))


def in_order(spans: Column) -> Column:
    """Spans by kind as listed, then start."""
    keyed = F.transform(spans, lambda s: F.struct(F.array_position(F.array(*map(F.lit, KINDS + MORE)), s["kind"]).alias("k"), s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))
    return F.array_sort(keyed)
