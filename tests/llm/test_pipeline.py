"""The pipeline's stages against brute force on their own inputs, and its registration."""

import random
import zlib
from collections import Counter

import numpy as np

import corpus_pipeline as cp
from boxmine.llm import decontaminate, registry, simhash
from boxmine.llm.queries import tokenizer_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _stay int"


def frame(spark, rows):
    return spark.createDataFrame([(*r, len(r[1] or ""), 1) for r in rows], SCHEMA)


def made():
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7)))
    rows = [(i, " ".join(word() for _ in range(rng.randint(30, 90))), rng.choice(["en", None]), rng.choice(["a", "b", None])) for i in range(60)]
    rows += [(100 + i, rows[i][1], None, "a") for i in range(5)] + [(200, None, None, None), (201, "", "en", "a"), (202, "12 34 !!", "en", "b"), (3, rows[3][1], "en", "a")]
    return rows


def test_language_stage(spark, small):
    """Each language has letters of its own, so what the missing labels must become is known."""
    rng = random.Random(2)
    letters = {"en": "abcde", "fr": "fghij", "de": "klmno"}
    word = lambda lang: "".join(rng.choice(letters[lang]) for _ in range(rng.randint(2, 7)))
    rows, truth = [], {}
    for i in range(90):
        truth[i] = rng.choice(list(letters))
        rows.append((i, " ".join(word(truth[i]) for _ in range(rng.randint(3, 90))), truth[i] if rng.random() < 0.6 else None, "a"))
    rows += [(200, None, "en", None), (201, "", "en", "a"), (202, "12 34 !!", None, "b"), (3, rows[3][1], None, "a")]
    got = cp.identify_language(spark, frame(spark, rows), small)
    assert got.columns == frame(spark, rows).columns
    assert Counter((r.doc_id, r.lang) for r in got.collect()) == Counter((r[0], truth[r[0]]) for r in rows if r[0] in truth)


def test_near_duplicate_stage(spark, small):
    rows = made()
    got = [r.doc_id for r in cp.drop_near_duplicates(spark, frame(spark, rows), small).collect()]
    fps = {}
    for k, t, *_ in rows:
        fps.setdefault(simhash.fingerprint(t), []).append(k)
    left, want = set(fps), set()
    while left:
        group, todo = set(), [left.pop()]
        while todo:
            a = todo.pop()
            group.add(a)
            near = {b for b in left if (a ^ b).bit_count() <= 3}
            left -= near
            todo += near
        want.add(min(k for f in group for k in fps[f]))
    assert sorted(got) == sorted(want)


def test_near_duplicate_stage_against_brute_force(spark, small):
    """Copies with some words replaced, from nearly equal to far apart, in chains and in a large group; 0.8 of five-word shingles decides."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(3, 7)))
    line, rows = " ".join(word() for _ in range(30)), []
    for _ in range(40):
        words = [word() for _ in range(rng.randint(5, 150))]
        for _ in range(rng.choice([1, 2, 3, 25])):
            words = list(words)
            for _ in range(rng.randint(0, 5)):
                words[rng.randrange(len(words))] = word()
            rows.append((len(rows), " ".join(words) + rng.choice(["", "", f"\n{line}"]), "en", "a"))
    rng.shuffle(rows)
    rows = [(i, t, lang, source) for i, (_, t, lang, source) in enumerate(rows)]
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (t.split() for _, t, *_ in rows)]
    pairs = [(i, j) for j in range(len(sets)) for i in range(j) if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])]
    root = list(range(len(rows)))
    for _ in rows:
        for i, j in pairs:
            root[i] = root[j] = min(root[i], root[j])
    want = [i for i, r in enumerate(root) if i == r]
    assert 50 < len(want) < len(rows) - 50
    assert sum((simhash.fingerprint(rows[i][1]) ^ simhash.fingerprint(rows[j][1])).bit_count() > 3 for i, j in pairs) > 20
    assert sorted(r.doc_id for r in cp.drop_near_duplicates(spark, frame(spark, rows), small).collect()) == want


def test_near_duplicate_stage_goes_by_rows(spark, small):
    """Rows of one doc_id, or of none, are judged by their own texts."""
    rng = random.Random(4)
    a, b, c, d, e, f, g = [" ".join("".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(60)) for _ in range(7)]
    rows = [(1, a, "en", "a"), (1, b, "en", "a"), (None, c, "en", "a"), (None, d, "en", "a"), (None, d, "en", "a"), (5, e, "en", "a"), (7, f"{e} more", "en", "a"), (7, f, "en", "a"), (None, f"{f} more", "en", "a"), (8, g, "en", "b"), (8, g, "en", "a"), (9, g, "en", "a")]
    got = [(r.doc_id, r.text) for r in cp.drop_near_duplicates(spark, frame(spark, rows), small).collect()]
    assert Counter(got) == Counter([(1, a), (1, b), (None, c), (None, d), (5, e), (7, f), (8, g)])


def test_decontamination_stage(spark, small):
    item = spark.read.parquet(f"{small}/benchmark.parquet").orderBy("item_id").first().text
    rows = [*made(), (900, f"before {item} after", "en", "a")]
    got = cp.decontaminate(spark, frame(spark, rows), small)
    assert 900 not in {r.doc_id for r in got.collect()} and got.count() == len(rows) - 1
    assert decontaminate.normal(item)


def test_mixing_stage(spark, small):
    rows = made()
    got = cp.mix_sources(spark, frame(spark, rows), small).collect()
    size = lambda t: len((t or "").encode().split())
    total = sum(size(r[1]) for r in rows)
    assert abs(sum(size(r.text) for r in got) - 1.5 * total) < 150
    assert max(Counter((r.doc_id, r.source) for r in got if r.doc_id not in (3,)).values()) <= 2


def test_token_stage(spark, small):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(tokenizer_path())
    rows, start, want = made(), 0, []
    for k, t, *_ in sorted(rows, key=lambda r: (r[0], r[1] or "")):
        ids = [*plain.encode(t or "", add_special_tokens=False).ids, 1]
        want.append((k, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted(map(tuple, cp.write_tokens(spark, frame(spark, rows), small).collect()), key=lambda r: r[1]) == want


def test_whole_run(spark, small):
    assert [name for name, _ in cp.STAGES] == ["language ID", "SimHash near-dedup", "benchmark decontamination", "mixing sources to target weights", "token-ID / binary output"]
    rows = cp.run(spark, small).collect()
    assert rows and sum(r.n_tokens for r in rows) == max(r.start + r.n_tokens for r in rows)
    empty = spark.read.parquet(f"{small}/documents.parquet").limit(0)
    for _, stage in cp.STAGES:
        out = stage(spark, empty, small)
        assert out.count() == 0


def test_queries_are_registered():
    names = registry.queries()
    assert all(any(n.startswith(f"op{i}_") for n in names) for i in range(1, 11)) and "pipeline" in names
