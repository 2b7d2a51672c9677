"""The language model against a slow automaton with explicit states, walked word by word."""

import math
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from ruleparley.llm import lm_score

ROWS = [(i, " ".join(f"w{(i * k) % 11}" for k in range(1, 3 + i % 23))) for i in range(90)]
ROWS += [(200, None), (201, ""), (202, "ONLY here \u00e9"), (203, " \t\n "), (7, "w1 w2 w3"), (7, "w1 w2 w3"), (None, "w1 W2\x0bw3")]
ROWS += [(300, "long " * 30_000 + "x" * 50_000), (301, "long " * 7)]


def learns(i):
    return i is None or zlib.crc32(str(i).encode()) % 7 != 2


class SlowAutomaton:
    """States are tuples of words; arcs and failure arcs are looked up one at a time."""

    def __init__(self, texts, order, prior):
        self.order, self.prior = order, prior
        self.count = Counter()
        for words in texts:
            line = ["<s>", *words, ""]
            for n in range(1, order + 1):
                self.count.update(tuple(line[i : i + n]) for i in range(len(line) - n + 1))
        single = {k[0]: c for k, c in self.count.items() if len(k) == 1 and k != ("<s>",)}
        self.n, self.v = sum(single.values()), len(single)
        self.vocabulary = [*single, "<unknown>"]

    def share(self, state, word):
        if not state:
            return (self.count[word,] + 1) / (self.n + self.v + 1)
        below = self.share(state[1:], word)
        c = self.count[state]
        return (self.count[(*state, word)] + self.prior * below) / (c + self.prior) if c else below

    def score(self, words):
        state, paid = ("<s>",) if self.order > 1 and self.count["<s>",] else (), 0.0
        for word in [*words, ""]:
            at = state
            while at and not self.count[(*at, word)]:
                paid += math.log10(self.prior / (self.count[at] + self.prior))
                at = at[1:]
            paid += math.log10(self.share(at, word))
            state = (*state, word)[-(self.order - 1) :] if self.order > 1 else ()
            while state and not self.count[state]:
                state = state[1:]
        return paid


def words_of(text):
    return [w.decode() for w in (text or "").encode().lower().split()]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, "doc_id bigint, text string")


@pytest.mark.parametrize("order,chunk,bucket", [(3, 1 << 24, 1 << 24), (3, 300, 30_000), (2, 2000, 1 << 20), (1, 500, 100_000), (4, 1000, 50_000)])
def test_scores_are_those_of_the_slow_automaton(docs, order, chunk, bucket):
    slow = SlowAutomaton([words_of(t) for i, t in ROWS if learns(i)], order, 5.0)
    got = lm_score.scored(docs, ~lm_score.held_out(F.col("doc_id")), order=order, prior=5.0, chunk_bytes=chunk, bucket_bytes=bucket).collect()
    want = []
    for i, t in ROWS:
        words = words_of(t)
        if len(words) > 1000:
            continue
        base = sum(math.log10(slow.share((), w)) for w in [*words, ""])
        want.append((i is None, i or 0, len(words) + 1, sum(slow.count[w,] > 0 for w in [*words, ""]), slow.n, round(base, 6), round(slow.score(words), 6)))
    rows = [(r["doc_id"] is None, r["doc_id"] or 0, r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6), round(r["score"], 6)) for r in got]
    assert len(rows) == len(ROWS)
    assert sorted(r for r in rows if r[2] <= 1001) == sorted(want)


def test_every_state_is_a_distribution():
    slow = SlowAutomaton([["a", "b", "a"], ["a", "b", "c"], []], 3, 5.0)
    for state in [(), *[k for k in slow.count if len(k) < 3 and k[-1]]]:
        assert sum(slow.share(state, w) for w in slow.vocabulary) == pytest.approx(1)


def test_long_words_blocks_and_blanks():
    words = lm_score.WordKeys()
    data = b"a bb\n\n a " + b"y" * (lm_score.BLOCK_BYTES + 10) + b"\x0b\x0c a  bb" + b" c" * (lm_score.BLOCK_BYTES // 2)
    keys, offsets = words.words(data)
    split = data.split()
    assert len(keys) == len(split) and [data[o : o + len(w)] for o, w in zip(offsets[:6], split[:6], strict=True)] == split[:6]
    known = {}
    assert all(known.setdefault(w, k) == k for w, k in zip(split, keys.tolist(), strict=True)) and len(set(known.values())) == len(known)


def test_packing_of_numbers():
    for x in ([], [0], [5, 5, 9, 2**63 + 1], list(range(0, 2**40, 2**33))):
        x = np.array(x, np.uint64)
        assert (lm_score.unpacked(lm_score.packed(x)) == x).all() and (lm_score.unpacked(lm_score.packed(x, True), True) == x).all()


def test_edges(spark, docs):
    none = docs.limit(0)
    assert lm_score.scored(none, F.lit(True)).count() == 0
    unlearnt = lm_score.scored(docs.where("doc_id < 3"), F.lit(None).cast("boolean")).collect()
    assert len(unlearnt) == 3 and all(r["train_tokens"] == r["n_known"] == r["score"] == r["base_score"] == 0 for r in unlearnt)


def test_what_is_learnt_grows_with_the_input(spark):
    """A text that stands twice scores far above one of the same words that stands once, whatever else there is."""
    rows = [(i, " ".join(f"u{(i * 37 + k * k) % 997}" for k in range(60))) for i in range(400)]
    rows += [(1000, " ".join(f"u{(k * 71) % 997}" for k in range(60))), (1001, " ".join(f"u{(k * 71) % 997}" for k in range(60)))]
    found = {r["doc_id"]: r["score"] for r in lm_score.scored(spark.createDataFrame(rows, "doc_id bigint, text string"), F.lit(True)).collect()}
    assert found[1000] == found[1001] > sorted(v for k, v in found.items() if k < 1000)[int(0.95 * 400)]


def test_held_out_texts_score_better_than_by_words_alone(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    found = lm_score.scored(docs, ~lm_score.held_out(F.col("doc_id"))).where(lm_score.held_out(F.col("doc_id")))
    score, base = found.agg(F.sum("score"), F.sum("base_score")).first()
    assert score > base
