"""Every operator's query on the smallest tables, against plain Python or SQL."""

import hashlib
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from test_operators import base_spans, classes, cut, plain_stats

from boxmine.llm import decontaminate, mixing, registry, simhash
from boxmine.llm.queries import tokenizer_path

WORDS = lambda t: len((t or "").encode().split())


@pytest.fixture(scope="module")
def texts(spark, small):
    return {r.doc_id: r for r in spark.read.parquet(f"{small}/documents.parquet").collect()}


def run(spark, small, name):
    return registry.queries()[name](spark, small).collect()


def test_op1(spark, small, texts):
    rows = run(spark, small, "op1_cube")
    sizes = Counter()
    for r in texts.values():
        sizes[r.source] += WORDS(r.text)
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    goal = mixing.targets(sizes, {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}, 1.5 * sum(sizes.values()))
    assert len(rows) == len(texts) and abs(sum(goal.values()) - 1.5 * sum(sizes.values())) < 1e-6
    taken = Counter()
    for r in rows:
        t = texts[r.doc_id]
        assert (r.size, r.source_size) == (WORDS(t.text), sizes[t.source]) and abs(r.target - goal[t.source]) < 1e-6
        assert r.size == 0 or r.taken in (0, r.size, 2 * r.size)
        taken[t.source] += r.taken
    most = {s: max(WORDS(t.text) for t in texts.values() if t.source == s) for s in sizes}
    assert all(abs(taken[s] - goal[s]) <= max(5, most[s] / 2) for s in sizes)
    assert sorted(map(tuple, rows)) == sorted(map(tuple, run(spark, small, "op1_cube")))


def test_op2(spark, small, texts):
    rows = run(spark, small, "op2_contexts")
    assert Counter(r.doc_id for r in rows) == Counter(list(texts))
    for r in rows:
        base = base_spans(texts[r.doc_id].text)
        listed = [f"{k}:{a}:{b}" for k, a, b in base]
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == x for x, *_ in base) for k in ("email", "ip", "card", "phone")]
        assert r.base_sha256 == hashlib.sha256(",".join(listed).encode()).hexdigest()
        every = r.spans.split(",") if r.spans else []
        assert set(listed) <= set(every) and len(every) == len(listed) + r.n_discovered == len(set(every))


def test_op3(spark, small, texts):
    assert {r.doc_id: tuple(r)[1:] for r in run(spark, small, "op3_run_index")} == cut([(k, t.text) for k, t in texts.items()])


def test_op4(spark, small):
    c = duckdb.connect()
    c.execute(f"CREATE VIEW pages AS SELECT * FROM '{small}/pages.parquet'")
    want = c.execute(registry.oracle_sql()["op4_bloom_cascade"]).fetchall()
    assert Counter(map(tuple, run(spark, small, "op4_bloom_cascade"))) == Counter(want)


def test_op5(spark, small, texts):
    from tokenizers import Tokenizer

    plain, start, want = Tokenizer.from_file(tokenizer_path()), 0, []
    for k in sorted(texts):
        ids = [*plain.encode(texts[k].text or "", add_special_tokens=False).ids, 1]
        want.append((k, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted(map(tuple, run(spark, small, "op5_orc_tokens"))) == want


def test_op6(spark, small, texts):
    items = [(r.item_id, decontaminate.normal(r.text)) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    want = {}
    for k, t in texts.items():
        text = decontaminate.normal(t.text)
        for i, item in items:
            if item and (d := decontaminate.myers(item, text)[0]) <= decontaminate.budget(item):
                want[k, i] = d
    assert {(r.doc_id, r.item_id): r.distance for r in run(spark, small, "op6_pigeonhole")} == want and want


def test_op7(spark, small, texts):
    rows = run(spark, small, "op7_hash_ring")
    by = Counter(r.shard for r in rows)
    assert len(rows) == len(texts) and set(by) == set(range(16)) and max(by.values()) - min(by.values()) <= 1
    assert all(sorted(r.slot for r in rows if r.shard == s) == list(range(by[s])) for s in by)
    assert all((r.size, r.text_crc32, r.law, r.grown_shard) == (len((b := (texts[r.doc_id].text or "").encode())) + 1, zlib.crc32(b), "rows", None) for r in rows)


def test_op8(spark, small, texts):
    prints = {k: simhash.fingerprint(t.text) for k, t in texts.items()}
    root = classes(set(prints.values()))
    least = {}
    for k, v in prints.items():
        least[root[v]] = min(k, least.get(root[v], k))
    assert sorted(map(tuple, run(spark, small, "op8_deletion_variants"))) == sorted((k, f"{v:016x}", least[root[v]]) for k, v in prints.items())


def test_op9(spark, small, texts):
    rows = run(spark, small, "op9_cross_parsing")
    known = {t.lang for t in texts.values()}
    assert Counter(r.doc_id for r in rows) == Counter(list(texts)) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1 for r in rows)
    assert all(r.lang_pred in known if any(map(str.isalpha, texts[r.doc_id].text or "")) else r.lang_pred == "und" for r in rows)
    out = [r for r in rows if r.held_out]
    assert sum(r.lang_pred == texts[r.doc_id].lang for r in out) >= 0.97 * len(out)


def test_op10(spark, small, texts):
    rows = run(spark, small, "op10_decision_list")
    assert Counter(r.doc_id for r in rows) == Counter(list(texts))
    for r in rows:
        n, chars, symbols, dup, repeat = plain_stats(texts[r.doc_id].text or "")
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, dup, repeat)
        assert r.base_failed == (n < 50 or 100 * repeat > 50 * n) and not (r.base_failed and r.kept)
    good = {r.doc_id: r.quality for r in spark.read.parquet(f"{small}/labels.parquet").collect()}
    judged = [r.kept == bool(good[r.doc_id]) for r in rows if r.doc_id in good and not r.base_failed]
    assert judged and np.mean(judged) > 0.9
