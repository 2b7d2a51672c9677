"""Groups of similar shingle sets against all pairs in plain Python."""

import random
from itertools import combinations

import numpy as np
import pytest

from ruleparley.llm import shingle_groups, simhash_near_dedup


def brute(texts):
    """doc_id -> least doc_id of its component."""
    sets = {}
    for i, t in texts.items():
        w = (t or "").lower().split()
        sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))}
    root = {i: i for i in texts}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in combinations(sorted(texts), 2):
        x, y = sets[a], sets[b]
        if 5 * len(x & y) >= 4 * len(x | y):
            p, q = sorted((top(a), top(b)))
            root[q] = p
    return {i: top(i) for i in texts}


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(5)
    words = [f"w{i}" for i in range(300)]
    out, common = {}, [rng.choice(words) for _ in range(12)]
    for g in range(25):
        whole = [rng.choice(words) for _ in range(rng.randrange(20, 160))]
        for _ in range(rng.randrange(1, 7)):
            copy = list(whole)
            for _ in range(rng.randrange(0, max(1, len(whole) // 30))):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            out[len(out)] = " ".join(copy + (common if g % 2 else []))
    for odd in (None, "", "  ", "a b", "A  b", "a b c d e", "a b c d e f", out[0].upper()):
        out[len(out)] = odd
    return out


@pytest.mark.parametrize("cell_rows", [4, 4096])
def test_similar_groups_are_brute_force(spark, texts, cell_rows):
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    got = {r["doc_id"]: r["component"]["doc_id"] for r in shingle_groups.similar_groups(docs, cell_rows=cell_rows).collect()}
    want = brute(texts)
    assert got == want
    assert 1 < len(set(want.values())) < len(want)


def test_stage_drops_near_copies_beyond_the_grids_radius(spark):
    rng = random.Random(1)
    base = [f"v{rng.randrange(500)}" for _ in range(60)]
    pair = next(
        (" ".join(base), " ".join(copy))
        for copy in ([*base[:k], "changed", *base[k + 1 :]] for k in range(60))
        if bin((simhash_near_dedup.fingerprint(" ".join(base).encode()) ^ simhash_near_dedup.fingerprint(" ".join(copy).encode())) & (2**64 - 1)).count("1") > 4 and brute(dict(enumerate((" ".join(base), " ".join(copy)))))[1] == 0
    )
    docs = spark.createDataFrame([(1, pair[0]), (2, pair[1]), (3, "words of another text that has nothing to do with them")], "doc_id bigint, text string")
    assert sorted(r["doc_id"] for r in shingle_groups.stage(spark, docs, "").collect()) == [1, 3]


def test_stage_on_the_given_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = brute({r["doc_id"]: r["text"] for r in docs.collect()})
    got = {r["doc_id"] for r in shingle_groups.stage(spark, docs, sf).collect()}
    assert got == {i for i, c in want.items() if i == c}


def test_sketches_never_refuse_similar_sets():
    rng = np.random.default_rng(2)
    refused = 0
    for _ in range(400):
        n = int(rng.integers(1, 400))
        a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
        b = np.unique(np.concatenate((a[rng.random(len(a)) > rng.random() / 2], rng.integers(0, 1 << 63, int(rng.integers(0, 1 + n // 4))).astype(np.uint64))))
        if not len(b):
            continue
        allowed = shingle_groups.may_be_similar(shingle_groups.sketch(a), shingle_groups.sketch(b), len(a) + len(b))
        assert allowed or not shingle_groups.similar(a, b)
        refused += not allowed
    assert refused > 100


def test_star_of_copies_and_repeated_ids(spark):
    """Copies of one text that are alike only through it, ids that repeat, and nulls."""
    rng = random.Random(8)
    words = [f"w{i}" for i in range(900)]
    base = [rng.choice(words) for _ in range(120)]
    rows = [(500, " ".join(base))]
    for i in range(40):
        copy = list(base)
        copy[rng.randrange(5, 115)] = f"edit{i}"
        copy[rng.randrange(5, 115)] = f"edit{i}"
        rows.append((i, " ".join(copy)))
    want = brute(dict(rows))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r["doc_id"]: r["component"]["doc_id"] for r in shingle_groups.similar_groups(docs).collect()} == want
    odd = spark.createDataFrame([(1, "a b c"), (1, "A B c"), (1, "x"), (None, "a b c"), (None, None), (2, "")], "doc_id bigint, text string")
    kept = [(r["doc_id"], r["text"]) for r in shingle_groups.stage(spark, odd, "").collect()]
    assert len(kept) == 3 and {t.strip().lower() if t else "" for _, t in kept} == {"a b c", "x", ""}
    assert shingle_groups.stage(spark, odd.limit(0), "").count() == 0
