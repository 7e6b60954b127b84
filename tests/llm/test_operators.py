"""Each corpus operator against brute force or a property, with nulls, repeats, empty tables and clashing columns."""

import hashlib
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from boxmine.llm import decontaminate, language, mixing, pii, quality, repeats, sharding, simhash, token_files, url_filter
from boxmine.llm.graph import components
from boxmine.llm.queries import URL_RULES, tokenizer_path
from boxmine.llm.run_index import RunIndex, first_seen, lay

DOCS = "doc_id long, text string, source string, lang string, shard int, score double, h string, `a b.c` string"


def docs(spark, rows):
    """rows of (doc_id, text, source, lang), with columns that are named like an operator's own."""
    return spark.createDataFrame([(*r, 7, 0.5, "x", "y") for r in rows], DOCS)


EDGE = [(1, None, None, None), (2, "", "a", "en"), (3, "one word", "a", "en"), (3, "one word", "a", "en"), (None, "no key here", "b", None), (5, "é ünïcode 𝒳", None, "fr"), (6, "x" * 30000, "b", "en"), (7, "w " * 20000, "a", "en")]


# --- mixing
def test_targets():
    assert mixing.targets({"a": 100, "b": 10, None: 50}, {"a": 3, "b": 1, None: 2}, 240) == {"a": 132.0, "b": 20.0, None: 88.0}
    assert mixing.targets({"a": 0}, {"a": 1}, 0) == {"a": 0.0}


def test_flight_keeps_totals():
    rng = random.Random(1)
    for _ in range(50):
        k = rng.randint(1, 200)
        p, size, n = [rng.random() for _ in range(k)], [rng.randint(0, 500) for _ in range(k)], [1] * k
        q = mixing.flight(p, n, size, rng)
        assert sum(0 < x < 1 for x in q) <= 2
        assert abs(sum(q) - sum(p)) < 1e-6 and abs(sum(a * s for a, s in zip(q, size, strict=True)) - sum(a * s for a, s in zip(p, size, strict=True))) < 1e-4


def test_mix(spark):
    rng = random.Random(2)
    rows = [(i, " ".join("w" * rng.randint(1, 120)), rng.choice(["a", "b", "c", None]), None) for i in range(3000)] + EDGE[:-1]
    df = docs(spark, rows).withColumn("size", mixing.word_count("text"))
    out = mixing.mix(df, "doc_id", "source", "size", mixing.cycle(3, 1, 2), 1.5)
    got = out.collect()
    assert len(got) == len(rows) and out.columns[: len(df.columns)] == df.columns
    for s in ("a", "b", "c", None):
        mine = [r for r in got if r.source == s]
        assert mine[0].source_size == sum(r.size for r in mine)
        assert abs(sum(r.size * r.copies for r in mine) - mine[0].target) <= 5
        assert all(0 <= r.copies <= 2 for r in mine)
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(df.repartition(7), "doc_id", "source", "size", mixing.cycle(3, 1, 2), 1.5).collect()))
    assert mixing.mix(df.limit(0), "doc_id", "source", "size", mixing.cycle(1), 1.5).count() == 0


# --- personal data
BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_spans(text):
    def good(kind, m):
        d = re.sub("[^0-9]", "", m)
        if kind == "ip":
            return all(int(p) <= 255 for p in m.split("."))
        if kind == "card":
            return 16 <= len(d) <= 19 and sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(d[::-1])) % 10 == 0
        return kind != "phone" or 8 <= len(d) <= 15

    return [(k, m.start(), m.end()) for k, p in BASE.items() for m in re.finditer(p, text or "") if good(k, m[0])]


def spans_of(row):
    return [(k, s["start"], s["end"]) for k in pii.KINDS for s in row[k]]


def test_base_patterns(spark):
    rng = random.Random(3)
    texts = ["a@b.c_d@e.f", "1" * 20000, "1 2" * 9000, "a@b" + ".c" * 9000, "5.5.5.5.6.6.6.6 300.1.1.1 001.002.003.0004", "+1 (988) 555-2485 +12 +1--2 ++49 30 1234567", "4111 1111 1111 1111 4111-1111-1111-1111, 4111111111111111.4", "𝒳 a@b.cd 𝒳 1.2.3.4", "-@-.-", None, ""]
    texts += ["".join(rng.choice("a1.@- +()é") for _ in range(rng.randint(0, 60))) for _ in range(400)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in pii.find_pii(df, "doc_id", "text").collect():
        assert spans_of(r) == base_spans(texts[r.doc_id]), texts[r.doc_id]


def more_of(spark, rows, schema="doc_id long, text string"):
    got = pii.find_pii(spark.createDataFrame(rows, schema), "doc_id", "text").collect()
    assert len(got) == len(rows)
    text = {r[0]: r[1] for r in rows}
    return {r.doc_id: [(m.kind, text[r.doc_id][m.start : m.end]) for m in r.more] for r in got}


@pytest.mark.parametrize("seeds, unseen", [(18, 1), (40, 10), (30, 12)])
def test_contexts_find_more(spark, seeds, unseen):
    """A word that mail addresses follow again and again also brings those that no pattern knows, be they a third of its instances; other words bring nothing."""
    rows = [(i, f"text before mailto user{i}@site{i}.com and more {i}\nnumber {i} of {i + 7} things") for i in range(seeds)]
    rows += [(1000 + i, f"please mailto someone{i}@localhost and so on") for i in range(unseen)]
    rows += [(2000, "version 2.0 of 7 things, 4 mailto 17"), (2001, None), (2002, "x mailto\nname@host"), (2003, "")]
    got = more_of(spark, rows)
    assert [got[1000 + i] for i in range(unseen)] == [[("email", f"someone{i}@localhost")] for i in range(unseen)]
    assert not any(v for k, v in got.items() if not 1000 <= k < 2000)


def test_planted_contexts(spark):
    """Kinds have contexts of their own, beside shared ones that tell nothing; found spans are held against what was planted."""
    rng = random.Random(31)
    word = lambda: rng.choice("ere tha wel ond ist ahn quo ber lim sat".split())
    ip = lambda bad: ".".join(str(rng.randint(300, 999) if bad else rng.randint(0, 255)) for _ in range(4))
    mail = lambda bad: f"u{rng.randrange(10**6)}@" + ("intern" if bad else f"h{rng.randrange(99)}.org")
    rows, want, planted = [], set(), set()
    for i in range(400):
        parts = [word() for _ in range(rng.randint(3, 9))]
        kind, make, lead = rng.choice([("ip", ip, "login from host"), ("email", mail, "write to"), (None, lambda _: str(rng.randrange(10**5)), "page")])
        bad = rng.random() < 0.2
        x = make(bad)
        parts.insert(rng.randrange(len(parts)), f"{rng.choice([lead, lead, 'the'])} {x} {word()}")
        rows.append((i, " ".join(parts)))
        planted.add((i, kind, x))
        if kind and bad and f"{lead} {x}" in rows[-1][1]:
            want.add((i, kind, x))
    got = {(k, *x) for k, xs in more_of(spark, rows).items() for x in xs}
    assert len(want) > 30 and len(got & want) >= 0.9 * len(want)
    assert got <= planted and all(kind for _, kind, _ in got)


def test_secrets(spark):
    rows = [(i, f'some words token = "{hashlib.sha1(str(i).encode()).hexdigest()}" and on') for i in range(20)]
    rows += [(100, 'here token = "abc123xyz" too'), (101, "a key: 0123456789abcdef0123"), (102, "0123456789abcdef0123456789abcdef"), (103, "the tokens = onlylettersaresofewhere"), (104, "token = 12")]
    got = more_of(spark, rows)
    assert all(len(got[i]) == 1 and got[i][0][0] == "secret" and len(got[i][0][1]) == 40 for i in range(20))
    assert got[101] == [("secret", "0123456789abcdef0123")] and not got[102] and not got[103] and not got[104]


def test_personal_data_edges(spark):
    """Nulls, repeated and clashing rows, an empty table, and texts of very many tokens, in time that grows with them."""
    rows = [(1, None, "a"), (1, "x@y.zz", "b"), (1, "x@y.zz", "b"), (None, "1.2.3.4", None), (2, "", "a")]
    df = spark.createDataFrame([(*r, "t", 0) for r in rows], "doc_id long, text string, kind string, tokens string, `a b.c` int")
    got = pii.find_pii(df, "doc_id", "text")
    assert Counter((r.doc_id, len(r.email), len(r.ip)) for r in got.collect()) == Counter({(1, 0, 0): 1, (1, 1, 0): 2, (None, 0, 1): 1, (2, 0, 0): 1})
    assert pii.find_pii(df.limit(0), "doc_id", "text").count() == 0
    long = " ".join(f"{i} 1.2.3.{i % 300}" for i in range(100_000))
    began = time.perf_counter()
    row = pii.find_pii(spark.createDataFrame([(1, long)], "doc_id long, text string"), "doc_id", "text").first()
    assert time.perf_counter() - began < 60
    assert [(s["start"], s["end"]) for s in row.ip] == [(a, e) for k, a, e in base_spans(long) if k == "ip"]


def test_sums_along_an_array(spark):
    df = spark.createDataFrame([([i % 7 for i in range(n)],) for n in (0, 1, 63, 64, 65, 4096, 4097, 300_000)], "xs array<int>")
    for r in df.select("xs", pii.sums_before(F.col("xs")).alias("s")).collect():
        assert r.s == [0, *np.cumsum(r.xs).tolist()][: len(r.xs)]


# --- repeated strings
def cut(rows, length=100):
    seen, out = set(), {}
    for i, t in sorted(rows, key=lambda r: r[0]):
        b = (t or "").encode()
        cover = bytearray(len(b))
        for s in range(len(b) - length + 1):
            w = b[s : s + length]
            if w in seen:
                cover[s : s + length] = b"\1" * length
            seen.add(w)
        kept = bytes(x for x, c in zip(b, cover, strict=True) if not c)
        out[i] = (len(b), sum(cover), len(re.findall(rb"\x01+", bytes(cover))), hashlib.sha256(kept).hexdigest())
    return out


def test_run_index():
    rng = random.Random(4)
    for _ in range(120):
        sig, length = rng.choice([1, 2, 3, 5]), rng.choice([6, 9, 14])
        make = lambda: bytes(rng.randrange(97, 97 + sig) for _ in range(rng.randrange(length, 3 * length)))  # noqa: B023, E731
        strings, queries = [make() for _ in range(rng.randint(1, 9))], [make() for _ in range(4)]
        text, starts = lay(strings)
        mask, ranks = first_seen(text, length)
        seen = set()
        for s, at in zip(strings, starts, strict=True):
            for i in range(len(s) - length + 1):
                assert mask[at + i] == (s[i : i + length] in seen)
                seen.add(s[i : i + length])
        for q, got in zip(queries, RunIndex(text, ranks).has(queries, length), strict=True):
            assert list(got) == [any(q[i : i + length] in s for s in strings) for i in range(len(q) - length + 1)]


def test_chunks_stream():
    rng = random.Random(5)
    strings = [bytes(rng.randrange(97, 99) for _ in range(rng.randrange(100, 160))) for _ in range(20)]
    strings += [s[10:] + b"zz" for s in strings]
    one, many = repeats.repeats(strings), repeats.repeats(strings, chunk=400)
    assert all((a == b).all() for a, b in zip(one, many, strict=True)) and sum(x.sum() for x in one)


def test_groups_stream():
    """Members of a group share a middle part; what follows or leads differs, here and there alike."""
    rng = random.Random(17)
    make = lambda n: bytes(rng.randrange(97, 123) for _ in range(n))
    groups = []
    for _ in range(12):
        core, left, right = make(60), [make(40) for _ in range(3)], [make(40) for _ in range(3)]
        groups.append(list(dict.fromkeys(rng.choice(left) + core + rng.choice(right) for _ in range(6))))
    for got, g in zip(repeats.grouped_repeats(groups), groups, strict=True):
        assert all((a == b).all() for a, b in zip(got, repeats.repeats(g), strict=True))


def test_anchors():
    rng = np.random.default_rng(6)
    for n in (99, 100, 101, 400, 5000):
        _, p, first, last = repeats.anchors(rng.integers(97, 100, n).astype(np.uint8))
        assert sum(last - first + 1) == max(0, n - 99)
        assert all((p >= first) & (p + 32 <= first + 100) & (p >= last) & (p < last + 69))


@pytest.mark.parametrize("least, chunk", [(repeats.HOT_LEAST, repeats.CHUNK_BYTES), (1, repeats.CHUNK_BYTES), (3, 300)])
def test_removal(spark, monkeypatch, least, chunk):
    """With and without frequent anchors, and with anchors too large for an index."""
    monkeypatch.setattr(repeats, "HOT_LEAST", least)
    monkeypatch.setattr(repeats, "CHUNK_BYTES", chunk)
    monkeypatch.setattr(repeats, "SAMPLE", 2)
    rng = random.Random(7)
    para = lambda n: " ".join(rng.choice(["lorem", "ipsum", "é", "dolor"]) + str(rng.randrange(50)) for _ in range(n))
    shared = [para(40) for _ in range(5)]
    rows = []
    for i in range(150):
        t = para(rng.randrange(30)) + rng.choice(shared)[rng.randrange(60) :] + para(rng.randrange(30))
        k = rng.randrange(7)
        rows.append((i, shared[0] if k == 0 else "abc " * rng.randrange(100) if k == 1 else None if k == 2 else rows[0][1] if k == 3 and rows else "a" * 700 if k == 4 else t))
    want = cut(rows)
    df = docs(spark, [(*r, None, None) for r in rows]).repartition(5)
    assert {r.doc_id: tuple(r)[1:] for r in repeats.removal(df, "doc_id", "text").collect()} == want
    if least == 3:
        _, second = repeats.frequent_anchors(df.select(F.col("doc_id").alias("d"), F.coalesce("text", F.lit("")).cast("binary").alias("body")).where("text is not null").dropDuplicates(["body"]), df.select(F.col("doc_id").alias("d"), F.sha2(F.col("text").cast("binary"), 256).alias("digest"), F.lit(0).alias("tie")))
        assert len(second)  # both cuts have been at work
    edge = repeats.removal(docs(spark, EDGE), "doc_id", "text").collect()
    assert len(edge) == len(EDGE) and {r.n_removed for r in edge if r.doc_id == 3} == {0} and {r.n_removed for r in edge if r.doc_id == 6} == {29999}
    assert repeats.removal(docs(spark, []), "doc_id", "text").count() == 0


def test_removal_of_equal_keys_and_long_texts(spark, monkeypatch):
    """Different texts under one key, or under none, count in the order of their digests; a text may be longer than what is hashed at a time."""
    monkeypatch.setattr(repeats, "_SPAN", 1024)
    rng = random.Random(23)
    make = lambda n: "".join(rng.choice("abcdefgh ") for _ in range(n))
    core, long = make(150), make(5000)
    rows = [(5, make(40) + core + make(30)) for _ in range(6)] + [(None, make(30) + core) for _ in range(4)] + [(9, long), (7, long[2000:4000] + make(9)), (9, long), (2, "short"), (5, "short"), (11, long + core + long)]
    texts = {(-1 if k is None else k, hashlib.sha256(t.encode()).hexdigest()): t for k, t in rows}
    order = sorted(texts)
    want = cut([(i, texts[k]) for i, k in enumerate(order)])
    want = Counter((k, *want[order.index((-1 if k is None else k, hashlib.sha256(t.encode()).hexdigest()))]) for k, t in rows)
    got = repeats.removal(docs(spark, [(*r, None, None) for r in rows]).repartition(4), "doc_id", "text").collect()
    assert Counter(map(tuple, got)) == want


# --- URLs
def test_urls(spark):
    rng = random.Random(8)
    hosts = ["com", "Example.com", "a.example.COM", "xexample.com", "net", "example.net", "de.example.net", "org", "b.org", ""]
    urls = [f"http://{rng.choice(hosts)}{rng.choice(['/en/', '/en/7', '/en/78?x', '/de/8#a', '/de/', '/es/9', '', '?en', '/EN/'])}" for _ in range(300)] + [None, "", "no scheme", "a://b://c/en/", "http://"]

    def judge(u):
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", u or "")
        host, path = (re.sub("[A-Z]", lambda x: x[0].lower(), m[1]), m[2]) if m else ("", "")
        fit = [(len(r), r, what) for what, r in URL_RULES if (h := r.partition("/")) and (host == h[0] or host.endswith("." + h[0])) and path.startswith("/" + h[2])]
        return host, path, max(fit)[1] if fit else None, max(fit)[2] if fit else "allow"

    df = spark.createDataFrame([(i, u, "x", "y") for i, u in enumerate(urls)], "page_id long, url string, rule string, key string")
    for r in url_filter.judge_urls(df, "url", URL_RULES).collect():
        assert (r.host, r.path, r.rule, r.verdict) == judge(r.url) and r.key == "y"
    assert url_filter.judge_urls(df.limit(0), "url", URL_RULES).count() == 0
    assert {r.verdict for r in url_filter.judge_urls(df, "url", []).collect()} == {"allow"}


@pytest.mark.parametrize("part", [1, 3, 1 << 17])
def test_cascade_is_exact(spark, monkeypatch, part):
    """Few bits a key make many levels, and a level may take many literals; membership stays exact."""
    from boxmine.llm.common import shared_dir

    shared_dir(spark)
    monkeypatch.setattr(url_filter, "PART_WORDS", part)
    monkeypatch.setattr(url_filter, "PATIENCE", 4)
    every = spark.range(3000).select(F.concat(F.lit("k"), "id").alias("key"))
    c = url_filter.build_cascade(every.where("cast(substr(key, 2) as int) % 7 = 0"), every.union(spark.createDataFrame([(None,)], "key string")), bits_per_key=2)
    assert len(c.levels) > 2
    assert every.where(c.has(F.col("key")) != (F.substring("key", 2, 9).cast("int") % 7 == 0)).isEmpty()


# --- tokens
def test_token_files(spark, tmp_path):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(tokenizer_path())
    rng = random.Random(9)
    rows = [(i, t) for i, t in enumerate(["İstanbul ΣΑΣ don't we'RE x's. a.b,c!!! <|endoftext|> <|ENDOFTEXT|> end", "éa. .́b", "1234.5 a1b2 ..x,, \x85 a\xa0b", "KK ﬁ ß Å", None, "", " \n"])]
    rows += [(i + 50, "".join(rng.choice("abE .,'|é\n1<>") for _ in range(rng.randint(0, 80)))) for i in range(300)] + [(9, "same"), (9, "same"), (None, "first of all")]
    path = str(tmp_path / "ids")
    token_files.write_ids(docs(spark, [(*r, None, None) for r in rows]), "doc_id", "text", tokenizer_path(), path)
    start, want = 0, []
    for k, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = [*plain.encode(t or "", add_special_tokens=False).ids, 1]
        want.append((k, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    got = sorted((tuple(r) for r in token_files.digest(spark, path).collect()), key=lambda r: r[1])
    assert got == want
    one = token_files.read_ids(spark, path).where("doc_id = 50").collect()
    assert len(one) == 1
    many = docs(spark, [(i, f"text {i}", None, None) for i in range(4000)] + [(None, f"no key {i}", None, None) for i in range(4000)])
    token_files.write_ids(many, "doc_id", "text", tokenizer_path(), str(tmp_path / "many"), stride=1000)
    looked = token_files.read_ids(spark, str(tmp_path / "many")).where("doc_id = 1234")
    assert looked.count() == 1 and looked.collect()[0].part_start >= 0
    read = looked._jdf.queryExecution().executedPlan().collectLeaves().head().metrics().get("numOutputRows").get().value()
    assert 0 < read <= 2000  # row groups that can't hold the key aren't read
    rows = token_files.digest(spark, str(tmp_path / "many")).orderBy("start").collect()
    assert [r.doc_id for r in rows[4000:]] == list(range(4000)) and all(a.start + a.n_tokens == b.start for a, b in zip(rows, rows[1:], strict=False))
    assert token_files.read_ids(spark, str(tmp_path / "many")).where("doc_id is null").select("part").distinct().count() > 1
    token_files.write_ids(docs(spark, []), "doc_id", "text", tokenizer_path(), str(tmp_path / "none"))
    assert token_files.digest(spark, str(tmp_path / "none")).count() == 0


# --- decontamination
def edit_distance(item, text):
    row = list(range(len(item) + 1))
    best = row[-1]
    for ch in text:
        new = [0]
        for i, c in enumerate(item):
            new.append(min(row[i] + (c != ch), row[i + 1] + 1, new[i] + 1))
        row = new
        best = min(best, row[-1])
    return best


def test_myers():
    rng = random.Random(10)
    for _ in range(200):
        item, text = ("".join(rng.choice("abc") for _ in range(rng.randint(a, 40))) for a in (1, 0))
        assert decontaminate.myers(item, text)[0] == edit_distance(item, text)


def test_find_items(spark):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8)))
    items = [(i, " ".join(word() for _ in range(rng.randint(4, 40)))) for i in range(12)]
    rows = []
    for i in range(80):
        t = list(rng.choice(items)[1])
        for _ in range(rng.randint(0, 14)):
            at = rng.randrange(len(t))
            rng.choice([lambda: t.insert(at, "q"), lambda: t.pop(at), lambda: t.__setitem__(at, "z")])()  # noqa: B023
        rows.append((i, " ".join(word() for _ in range(9)) + " " + "".join(t).upper() + "!! " + " ".join(word() for _ in range(9)), None, None))
    bench = spark.createDataFrame([*items, (None, "x y"), (50, None), (51, ""), (1, items[1][1])], "item_id long, text string")
    df = docs(spark, rows + EDGE)
    got = {(r.doc_id, r.item_id): r.distance for r in decontaminate.find_items(df, "doc_id", "text", bench, "item_id", "text").collect()}
    want = {}
    for k, t, *_ in rows:
        for i, item in items:
            if (d := edit_distance(item, decontaminate.normal(t))) <= decontaminate.budget(item):
                want[k, i] = d
    assert got == want and want and len({k for k, _ in want}) < len(rows)
    kept = decontaminate.drop_contaminated(df, "text", bench, "item_id", "text")
    assert kept.columns == df.columns and Counter(r.doc_id for r in kept.collect()) == Counter(r[0] for r in rows + EDGE if (r[0] not in {k for k, _ in want}) or r in EDGE and decontaminate.normal(r[1]) not in [t for _, t in items])
    assert decontaminate.find_items(df, "doc_id", "text", bench.limit(0), "item_id", "text").count() == 0
    assert decontaminate.find_items(df.limit(0), "doc_id", "text", bench, "item_id", "text").count() == 0


# --- shards
@pytest.mark.parametrize("most", [sharding.MOST, 20])
def test_shards(spark, monkeypatch, most):
    """Also with a cell that many rows share."""
    monkeypatch.setattr(sharding, "MOST", most)
    rows = [(i, None, None, None) for i in range(1003)] + [(77, f"t{i}", None, None) for i in range(300)] + [(None, "same", None, None)] * 40 + EDGE
    df = docs(spark, rows)
    out = sharding.shard_rows(df, "doc_id", [F.col("doc_id"), F.col("text")], 16)
    got = out.collect()
    by = Counter(r.shard for r in got)
    assert len(got) == len(rows) and set(by) == set(range(16)) and max(by.values()) - min(by.values()) <= 1
    for s in by:
        assert sorted(r.slot for r in got if r.shard == s) == list(range(by[s]))
    assert "h" in out.columns
    again = sharding.shard_rows(df.repartition(3), "doc_id", [F.col("doc_id"), F.col("text")], 16).collect()
    assert Counter((r.doc_id, r.shard) for r in got) == Counter((r.doc_id, r.shard) for r in again)
    assert sharding.shard_rows(df.limit(0), "doc_id", [F.col("doc_id")], 4).count() == 0


def test_ring_fills_clockwise():
    ring = [(10, 0), (20, 1), (30, 0), (40, 2)]
    plan = sharding.fill(ring, {0: 5, 1: 1, 3: 2}, [3, 3, 3])
    assert [(p["arc"], p["lo"], p["hi"], p["shard"], p["slot0"]) for p in plan] == [(0, 0, 3, 0, 0), (0, 3, 5, 1, 0), (1, 0, 1, 1, 2), (3, 0, 2, 2, 0)]


def test_few_rows_move():
    """Without overflow, another shard takes cells only into itself; with bounded loads few others move besides."""
    def owner(ring):
        at, out = 0, []
        for c in range(1 << sharding.RING_BITS):
            while at < len(ring) and ring[at][0] < c:
                at += 1
            out.append(ring[at % len(ring)][1])
        return out

    old, new = owner(sharding.places(16, 64)), owner(sharding.places(17, 64))
    moved = [b for a, b in zip(old, new, strict=True) if a != b]
    assert set(moved) == {16} and 0.03 < len(moved) / len(old) < 0.1


@pytest.mark.parametrize("slack, most", [(0.0, 0.6), (0.5, 0.15)])
def test_rows_that_move(spark, slack, most):
    at = [{r.doc_id: r.shard for r in sharding.shard_rows(spark.range(20_000).select(F.col("id").alias("doc_id")), "doc_id", [F.col("doc_id")], n, slack=slack).collect()} for n in (16, 17)]
    assert sum(at[0][k] != at[1][k] for k in at[0]) / 20_000 < most


# --- near-duplicates
def test_fingerprint():
    from xxhash import xxh64_intdigest

    for text in ("", None, "One", "one TWO", "a b c d e f g a b c", "É é\ta\x0bb\x0cc"):
        low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
        words = re.findall(r"[^\x20\x09-\x0D]+", low)
        shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
        h = [xxh64_intdigest(s.encode(), 42) for s in shingles]
        assert simhash.fingerprint(text) == sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def classes(values):
    parent = {v: v for v in values}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in parent:
        for b in parent:
            if a < b and (a ^ b).bit_count() <= 3:
                parent[max(find(a), find(b))] = min(find(a), find(b))
    return {v: find(v) for v in parent}


@pytest.mark.parametrize("small", [2, simhash.SMALL])
def test_links(spark, monkeypatch, small):
    """Keys of few and of many fingerprints give the same components as comparing all with all."""
    monkeypatch.setattr(simhash, "SMALL", small)
    rng = random.Random(12)
    values = set()
    for _ in range(25):
        v = rng.getrandbits(64)
        for _ in range(rng.randint(1, 12)):
            values.add(v)
            for _ in range(rng.randint(1, 4)):
                v ^= 1 << rng.randrange(64)
    core = rng.getrandbits(32) << 32
    values |= {core | rng.getrandbits(6) for _ in range(60)} | {core ^ (1 << 40) | rng.getrandbits(5) for _ in range(20)}
    signed = [(v - (1 << 64) if v >> 63 else v,) for v in values]
    df = spark.createDataFrame(signed, "fingerprint bigint")
    assert simhash.SMALL == small
    got = {r.node: r.root for r in components(simhash.links(df, "fingerprint"), "a", "b").collect()}
    want, ours = {}, {}
    for v, root in classes(values).items():
        want.setdefault(root, set()).add(v)
    for (v,) in signed:
        ours.setdefault(got.get(v, v), set()).add(v % (1 << 64))
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, ours.values()))


def test_near_duplicates(spark):
    long = " ".join(f"w{i}" for i in range(300))
    rows = [(10, long, None, None), (4, long, None, None), (12, long.replace("w7 ", "q "), None, None), (13, None, None, None), (8, "", None, None), (20, "entirely other text it is", None, None)] + EDGE
    df = docs(spark, rows)
    got = simhash.near_duplicates(df, "doc_id", "text").collect()
    assert len(got) == len(rows)
    at = {r.doc_id: r.component_id for r in got}
    assert at[10] == at[4] == 4 and at[13] == at[8] == at[1] == at[2] == 1 and at[20] == 20 and at[None] is None
    assert simhash.near_duplicates(df.limit(0), "doc_id", "text").count() == 0


def test_components(spark):
    rng = random.Random(13)
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 100 + i) for i in range(50)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(40)] + [(7, 7)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "x long, y long"), "x", "y").collect()}
    root = {}
    for a, b in edges:
        root.setdefault(a, a), root.setdefault(b, b)
    for _ in range(300):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    assert got == {k: v for k, v in root.items() if k in got} and set(root) - set(got) <= {a for a, b in edges if a == b}


# --- languages
def needed(text, known):
    """Phrases of a greedy parse of bytes; one that doesn't occur is a phrase of its own."""
    i, n = 0, 0
    while i < len(text):
        k = 1
        while i + k <= len(text) and text[i : i + k] in known:
            k += 1
        i, n = i + max(1, k - 1), n + 1
    return n


@pytest.mark.parametrize("lane, few", [(3, 64), (3, 0), (7, 5), (256, 64), (256, 0)])
def test_cross_parsing(monkeypatch, lane, few):
    """Phrases go on from lane to lane, in texts that repeat themselves too."""
    monkeypatch.setattr(language, "LANE", lane)
    monkeypatch.setattr(language, "FEW", few)
    rng = random.Random(14)
    refs = {"x": "".join(rng.choice("abc ") for _ in range(300)), "y": "".join(rng.choice("abdé") for _ in range(300))}
    model = language.train(list(refs.items()))
    texts = [language.normal("".join(rng.choice("Abcd éж7") for _ in range(rng.randint(1, 700)))) for _ in range(40)]
    texts = [t for t in [*texts, language.normal("abc" * 300), language.normal("ab" * 400 + "c")] if len(t)]
    best, score = language.parse(texts, model)
    for t, k, s in zip(texts, best, score, strict=True):
        cost = [needed(t.tobytes(), language.normal(refs[name]).tobytes()) * np.log2(size) for name, size in zip(model.names, model.sizes, strict=True)]
        assert k == int(np.argmin(cost)) and abs(s - (1 - min(cost) / max(cost))) < 1e-9


def test_large_scripts():
    """Languages of thousands of letters each, beside a small one."""
    rng = random.Random(21)
    sets = {"ja": [chr(0x4E00 + 2 * i) for i in range(3000)], "zh": [chr(0x4E01 + 2 * i) for i in range(3000)], "en": list("abcdefgh")}
    make = lambda lang, n: " ".join("".join(rng.choices(sets[lang], [1 / (k + 1) for k in range(len(sets[lang]))], k=4)) for _ in range(n))
    model = language.train([(lang, make(lang, 300)) for lang in sets for _ in range(4)])
    texts = [(lang, make(lang, 60)) for lang in sets for _ in range(10)]
    best, score = language.parse([language.normal(t) for _, t in texts], model)
    assert [model.names[k] for k in best] == [lang for lang, _ in texts] and score.min() > 0.1


def test_references_are_whole_texts(spark):
    """Texts too long for the sample are passed over, unless a language has no others."""
    rows = [(1, "b" * 9000, "a", "x"), (2, "short one", "a", "x"), (3, "c" * 9000, "a", "y"), (4, None, "a", "z"), (5, "12", "a", "z"), (6, "other", "a", None)]
    got = language.reference_samples(docs(spark, rows), "lang", "text", "doc_id")
    assert got == [("x", "short one"), ("y", "c" * language.REFERENCE_EACH), ("z", "12")]
    model = language.train(got)
    assert model.names == ["x", "y"]
    best, score = language.parse([language.normal("zzz")], language.train([("q", "abcd"), ("p", "efgh")]))
    assert best[0] == 0 and score[0] == 0


def test_language_on_held_out(spark, small):
    df = spark.read.parquet(f"{small}/documents.parquet").withColumn("out", F.crc32(F.col("doc_id").cast("string")) % 3 == 1)
    model = language.train(language.reference_samples(df.where("not out"), "lang", "text", "doc_id"))
    got = language.predict(df.where("out"), "text", model).collect()
    assert sum(r.lang == r.lang_pred for r in got) >= 0.97 * len(got) and all(0 <= r.score <= 1 for r in got)
    edge = language.predict(docs(spark, EDGE), "text", model)
    rows = {r.doc_id: r for r in edge.collect()}
    assert edge.count() == len(EDGE) and rows[1].lang_pred == rows[2].lang_pred == "und" and rows[1].score == 0 and rows[6].lang_pred in model.names
    assert language.predict(docs(spark, EDGE), "text", language.train([])).where("lang_pred != 'und'").isEmpty()
    assert language.predict(docs(spark, []), "text", model).count() == 0


# --- quality
def plain_stats(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    tri, covered = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2)), set()
    for i in range(len(w) - 2):
        if tri[tuple(w[i : i + 3])] > 1:
            covered |= {i, i + 1, i + 2}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(covered)


def test_statistics(spark):
    rng = random.Random(15)
    texts = ["", "a\n\n \na\na", "é é é é é é", "\x1c\x1c a"] + ["".join(rng.choice("ab é\n#|\t") for _ in range(rng.randint(0, 120))) for _ in range(300)]
    for t in texts:
        s = quality.text_stats(t)
        assert (s[0], s[1], s[2], s[4], s[5]) == plain_stats(t)
    out = quality.with_stats(docs(spark, EDGE).withColumn("n_words", F.lit(-1)), "text", ["doc_id", "n_words", "h"])
    rows = out.collect()
    assert len(rows) == len(EDGE) and {r.n_words for r in rows if r.doc_id == 1} == {0} and {r.n_words for r in rows if r.doc_id == 7} == {20000}


def test_decision_list(spark):
    rng = np.random.default_rng(16)
    x = {k: rng.random(3000) for k in quality.features()}
    bad = (x["symbol_share"] > 0.8) | ((x["upper_share"] > 0.5) & (x["mark_share"] > 0.7))
    rules = quality.learn(x, bad, np.arange(3000) % 3 == 0)
    said = np.zeros(3000, bool)
    for r in rules:
        said |= quality.covers(r, x, 3000)
    assert (said == bad).mean() > 0.98 and len(rules) >= 2
    assert quality.learn(x, np.zeros(3000, bool), np.arange(3000) % 3 == 0) == []
    assert quality.learn({k: v[:0] for k, v in x.items()}, bad[:0], bad[:0]) == []
    stats = quality.with_stats(docs(spark, EDGE), "text", ["doc_id"])
    assert stats.select(quality.verdict(rules).alias("k")).where("k is null").isEmpty()
    assert quality.learn_from(stats, spark.createDataFrame([(1, None)], "doc_id long, quality int")) == []
