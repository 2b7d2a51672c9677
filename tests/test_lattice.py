from itertools import combinations

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from ruleparley.operators import lattice


def frequent_of(rows, least):
    items = sorted({i for r in rows for i in r})
    out = {}
    for k in range(1, len(items) + 1):
        for c in combinations(items, k):
            n = sum(set(c) <= r for r in rows)
            if n >= least:
                out[frozenset(c)] = n
    return out


def brute(counts, num, den):
    return {(x, y) for y in counts for x in counts if x < y and den * counts[y] >= num * counts[x]}


def walked(counts, total, num, den, **more):
    support = {**counts, frozenset(): total}
    settle = lambda rules: {(x, y) for x, y in rules if den * support[y] >= num * support[x]}
    return lattice.walk(counts, settle, **more)


@settings(max_examples=100, deadline=None)
@given(st.integers(0, 2**32 - 1))
def test_walk_finds_just_the_confident_rules(seed):
    rng = np.random.default_rng(seed)
    rows = [set(np.flatnonzero(rng.random(5) < 0.5).tolist()) for _ in range(20)]
    counts = frequent_of(rows, 3)
    num = int(rng.integers(1, 10))
    found = walked(counts, len(rows), num, 10)
    assert {r for r in found.confident if r[0]} == brute(counts, num, 10)


def test_walk_asks_less_than_all_rules():
    rng = np.random.default_rng(5)
    rows = [set(np.flatnonzero(rng.random(6) < 0.6).tolist()) for _ in range(60)]
    counts = frequent_of(rows, 6)
    all_rules = sum(2 ** len(y) - 2 for y in counts)
    assert walked(counts, 60, 3, 4).tested < all_rules


def test_trivial_pairs_are_needed():
    rows = [{"a", "b"}] * 3 + [{"a"}, {"b"}] + [set()] * 5
    counts = frequent_of(rows, 1)
    rule = (frozenset("a"), frozenset("ab"))
    assert rule in walked(counts, 10, 3, 4).confident
    assert rule not in walked(counts, 10, 3, 4, keep_trivial=False).confident


def test_inference_and_refutation():
    got = lattice.infer_confident((frozenset("a"), frozenset("abc")))
    assert (frozenset("ab"), frozenset("abc")) in got and (frozenset("a"), frozenset("ab")) in got
    assert all(x < y for x, y in got)
    bad = [(frozenset("ab"), frozenset("abc"))]
    assert lattice.is_refuted((frozenset("a"), frozenset("abc")), bad)
    assert not lattice.is_refuted((frozenset("ab"), frozenset("ab")), bad)
