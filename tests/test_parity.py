"""Both methods against the definition on random contexts, and properties that must hold."""

import random
from itertools import product

import pytest

from boxmine.context import BoxContext, LocalContext
from boxmine.functions.bits import WORD, from_words, members, to_words
from boxmine.operators import slices, splitting
from boxmine.operators.frontier import assign
from boxmine.operators.rectangles import RECT_MINERS
from boxmine.operators.splitting import CHECKS, Splitter
from boxmine.sources import generator


def brute(ctx, t):
    out = set()
    for hs, rs in product(range(1, 1 << ctx.l), range(1, 1 << ctx.n)):
        if hs.bit_count() < t[0] or rs.bit_count() < t[1]:
            continue
        cs = ctx.every
        for h in members(hs):
            for r in members(rs):
                cs &= ctx.ones[h][r]
        if cs.bit_count() < max(1, t[2]):
            continue
        full = lambda h, r: ctx.ones[h][r] & cs == cs  # noqa: B023, E731
        if any(not hs >> h & 1 and all(full(h, r) for r in members(rs)) for h in range(ctx.l)):
            continue
        if any(not rs >> r & 1 and all(full(h, r) for h in members(hs)) for r in range(ctx.n)):
            continue
        out.add((hs, rs, cs))
    return out


def made(rng, l=None, n=None, m=None):
    l, n, m = l or rng.randint(1, 4), n or rng.randint(1, 4), m or rng.randint(1, 8)
    p = rng.random()
    return LocalContext(l, n, m, [[sum((rng.random() < p) << c for c in range(m)) for _ in range(n)] for _ in range(l)])


def mined(ctx, t, order="given", checks=CHECKS, blockers=None):
    s = Splitter(ctx, t, order, checks)
    if blockers:
        blockers(s.blockers)
    return [(x.heights, x.rows, x.columns) for x, _ in s.search([(n, 0) for n in s.root()])]


def test_splitting_on_random_contexts():
    rng = random.Random(5)
    for _ in range(400):
        ctx, t = made(rng), (rng.randint(1, 2), rng.randint(1, 2), rng.randint(1, 3))
        truth = brute(ctx, t)
        for how in ({"order": "given"}, {"order": "zero_desc"}, {"order": "zero_asc"}, {"blockers": rng.shuffle}, {"blockers": lambda b: b.reverse()}):
            got = mined(ctx, t, **how)
            assert len(got) == len(set(got)) and set(got) == truth


def test_every_check_matters():
    rng = random.Random(6)
    wrong = dict.fromkeys(["tracks", "h_open", "r_open"], 0)
    for _ in range(60):
        ctx = made(rng, 4, 4, 8)
        truth = brute(ctx, (1, 1, 1))
        for name, checks in (("tracks", CHECKS - {"h_track", "r_track"}), ("h_open", CHECKS - {"h_open"}), ("r_open", CHECKS - {"r_open"})):
            got = mined(ctx, (1, 1, 1), checks=checks)
            wrong[name] += set(got) != truth or len(got) != len(truth)
    assert all(wrong.values())


def test_answers_shrink_with_thresholds():
    rng = random.Random(7)
    for _ in range(50):
        ctx = made(rng)
        low = mined(ctx, (1, 1, 1))
        for t in product((1, 2), (1, 2), (1, 3)):
            assert set(mined(ctx, t)) == {b for b in low if all(x.bit_count() >= y for x, y in zip(b, t, strict=True))}


def test_transposition_and_doubled_columns():
    rng = random.Random(8)
    for _ in range(50):
        ctx = made(rng)
        for axes in ("rhc", "chr", "crh", "hcr", "rch"):
            turned = ctx.transposed(axes)
            back = {splitting.turn_back(b, axes) for b in mined(turned, (1, 1, 1))}
            assert back == set(mined(ctx, (1, 1, 1)))
        double = LocalContext(ctx.l, ctx.n, 2 * ctx.m, [[x | x << ctx.m for x in row] for row in ctx.ones])
        assert set(mined(double, (1, 1, 2))) == {(h, r, c | c << ctx.m) for h, r, c in mined(ctx, (1, 1, 1))}


def test_plain_shapes():
    full = LocalContext(3, 3, 4, [[15] * 3 for _ in range(3)])
    assert mined(full, (1, 1, 1)) == [(7, 7, 15)]
    assert mined(LocalContext(2, 2, 3, [[0, 0], [0, 0]]), (1, 1, 1)) == []
    assert mined(full, (4, 1, 1)) == []
    holed = LocalContext(3, 3, 4, [[14, 15, 15], [15] * 3, [15] * 3])
    assert len(mined(holed, (1, 1, 1))) == 3


def test_rectangles():
    rng = random.Random(9)
    for _ in range(500):
        n = rng.randint(1, 5)
        masks = list({rng.randrange(2**n) for _ in range(rng.randint(1, 7))})
        weights, t = [rng.randint(1, 3) for _ in masks], (rng.randint(1, 2), rng.randint(1, 3))
        truth = {}
        for s in range(1, 2**n):
            hold = [i for i, x in enumerate(masks) if x & s == s]
            both = -1
            for i in hold:
                both &= masks[i]
            if hold and both & (2**n - 1) == s and s.bit_count() >= t[0] and sum(weights[i] for i in hold) >= t[1]:
                truth[s] = sum(weights[i] for i in hold)
        for f in RECT_MINERS.values():
            got = list(f(masks, weights, n, *t))
            assert len(got) == len(truth) and dict(got) == truth


def test_words():
    x = (1 << 130) | (1 << WORD) | 5
    assert from_words(to_words(x, 140)) == x and members(x) == [0, 2, WORD, 130]


def test_allocation():
    tasks = [(splitting.Node((1 << i) - 1, 1, 1), 0) for i in range(1, 9)]
    assert assign(tasks, 3) == [0, 1, 2, 0, 1, 2, 0, 1]
    load = [0, 0]
    for (x, _), k in zip(tasks, assign(tasks, 2, "cost"), strict=True):
        load[k] += x.heights.bit_count()
    assert abs(load[0] - load[1]) <= 8


@pytest.mark.parametrize("seed", range(2))
def test_spark_forms_agree(spark, seed):
    rng = random.Random(seed)
    local = made(rng, 3, 4, 7)
    text = {f"h{h}": ["".join(str(local.ones[h][r] >> c & 1) for c in range(7)) for r in range(4)] for h in range(3)}
    ctx = BoxContext.from_matrices(spark, text)
    t = (1, 2, 2)
    truth = {(tuple(members(h)), tuple(members(r)), c.bit_count()) for h, r, c in brute(local, t)}
    raw = lambda df: {(tuple(x.h_ids), tuple(x.r_ids), x.n_c) for x in df.collect()}
    assert raw(splitting.mine_by_splitting(ctx, t)) == truth
    assert raw(splitting.mine_by_splitting(ctx, t, exec="distributed")) == truth
    assert raw(slices.mine_by_slices(ctx, t, base="h")) == truth
    assert raw(slices.mine_by_slices(ctx, t, base="r", rect="sql")) == truth


def test_wide_signatures(spark):
    """More bits than one word: 8 x 20."""
    ctx = generator.generated(spark, 8, 20, 200, 280, generator.scaled_boxes(1, 1, 0.2))
    assert len(ctx.words) == 3
    t = (3, 3, 8)
    a = {(tuple(x.h_ids), tuple(x.r_ids), x.n_c) for x in splitting.mine_by_splitting(ctx, t).collect()}
    b = {(tuple(x.h_ids), tuple(x.r_ids), x.n_c) for x in slices.mine_by_slices(ctx, t, base="h").collect()}
    assert a and a == b
