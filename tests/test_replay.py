"""Replay on counts against the miners' own serial runs, and ledgers at many sites."""

from itertools import combinations

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from ruleparley.operators import counting, ledger
from ruleparley.operators.miner import mine
from ruleparley.operators.replay import frames, levels_of, replay
from ruleparley.plans import experiments
from ruleparley.plans.durable import shared_dir
from ruleparley.spec import Encoding, MiningSpec, Schedule, Threshold

RNG = np.random.default_rng(11)
ROWS = [(str(s), sorted(f"i{k}" for k in range(6) if RNG.random() < 0.25 + 0.08 * k * (s < 3))) for s in range(5) for _ in range(14)]


def counts_of(rows):
    sites = sorted({s for s, _ in rows})
    items = sorted({i for _, r in rows for i in r})
    d = np.array([sum(s == t for t, _ in rows) for s in sites])
    out = {}
    for k in range(1, len(items) + 1):
        for c in combinations(range(len(items)), k):
            out[c] = np.array([sum(s == t and {items[i] for i in c} <= set(r) for t, r in rows) for s in sites])
    return out, d


@pytest.mark.parametrize("method", ["all_counts", "polling_site", "negotiated", "leader_gated", "threshold_only", "combined"])
def test_replay_costs_what_the_ring_of_the_miner_costs(spark, method):
    counts, d = counts_of(ROWS)
    t, confidence = Threshold(3, 10), Threshold(1, 2)
    got = replay(counts, d, t, confidence, method)
    found = mine(spark.createDataFrame(ROWS, "site string, items array<string>"), MiningSpec(t, confidence, schedule=Schedule(kind="serial")), method)
    said = ledger.totals(found.ledger, Encoding()).first()
    assert (got["messages"], got["bytes"]) == (said["messages"], said["bytes"])
    assert got["candidates"] == sum(x["candidates"] for x in found.levels if x["level"]) and got["frequent"] == found.itemsets.count() and got["rules"] == found.rules.count()
    if method not in ("all_counts", "polling_site"):
        assert got["passes"] == said["passes"]


@pytest.mark.parametrize("size", [6, 96, 1500])
def test_buffers_of_a_replay_hold_all_bytes(size):
    counts, d = counts_of(ROWS)
    for method in ("all_counts", "polling_site", "negotiated", "leader_gated", "threshold_only"):
        m = replay(counts, d, Threshold(2, 10), Threshold(1, 2), method, size)
        assert m["used"] == m["bytes"] and m["buffers"] * max(size, 12) >= m["used"]


def test_levels_at_a_higher_support_are_those_of_fewer_candidates():
    counts, d = counts_of(ROWS)
    total = int(d.sum())
    for num in (1, 3, 5, 9):
        for k, (cands, frequent) in enumerate(levels_of(counts, total, Threshold(num, 10)), 1):
            assert {s for s in frequent} == {s for s in counts if len(s) == k and 10 * counts[s].sum() >= num * total}
            assert set(frequent) <= set(cands)


def test_frames_place_counts_by_site():
    rows = pd.DataFrame([(3, "", 5), (1, "", 4), (3, "0|2", 2), (1, "7", 1)], columns=["site", "cand", "x"])
    counts, d = frames(rows)
    assert d.tolist() == [4, 5] and counts[0, 2].tolist() == [0, 2] and counts[7,].tolist() == [1, 0]


def test_ledgers_at_many_sites_have_few_rows(spark):
    """A thousand sites of four baskets: counts of 0 are one row a site, not one a candidate."""
    rows = spark.range(4000).select((F.col("id") % 1000).cast("string").alias("site"), F.array_sort(F.array_distinct(F.array(F.concat(F.lit("a"), F.col("id") % 7), F.concat(F.lit("b"), F.col("id") % 3)))).alias("items"))
    found = mine(rows, MiningSpec(Threshold(3, 10)), "all_counts")
    said = ledger.totals(found.ledger, Encoding()).first()
    assert said["messages"] == 1000 * sum(x["candidates"] for x in found.levels)
    assert found.ledger.count() < said["messages"]
    negotiated = mine(rows, MiningSpec(Threshold(3, 10)), "negotiated")
    assert {tuple(r["items"]): r["support"] for r in negotiated.itemsets.collect()} == {tuple(r["items"]): r["support"] for r in found.itemsets.collect()}


@pytest.mark.parametrize("method", ["all_counts", "polling_site", "negotiated", "leader_gated", "threshold_only", "combined"])
def test_singles_that_are_frequent_nowhere_need_no_counts(method):
    counts, d = counts_of(ROWS)
    rare = {(k,): np.array([1, 0, 0, 0, 0]) for k in range(100)}  # numbered among the items
    full = rare | {tuple(3 + 17 * i for i in c): x for c, x in counts.items()}
    few = {c: x for c, x in full.items() if len(c) > 1 or x.sum() > 1}
    for size in (None, 96):
        settings = (d, Threshold(3, 10), Threshold(1, 2), method, size)
        assert replay(few, *settings, singles=100) == replay(full, *settings)
    nothing = replay({}, d, Threshold(3, 10), Threshold(1, 2), method, None, singles=100)
    assert nothing == replay(rare, d, Threshold(3, 10), Threshold(1, 2), method)


@pytest.mark.parametrize("placements", [(2, 5), ("skew65",)])
def test_sweeps_count_rare_items_once_and_not_per_site(spark, placements):
    rows = [(i, sorted({f"w{i}", f"x{i % 150}", f"é{i}", *(f"common{k}" for k in range(5) if (i // 3 + k) % 5 > 1)})) for i in range(300)]
    n = experiments.cells_of(placements)
    tx = spark.createDataFrame([(i % n, r) for i, r in rows], "cell long, items array<string>")
    cells, n_items = experiments.cell_counts(tx, placements, experiments.Fixture("any", f"hash{n}", 40))
    vocabulary = sorted({w for _, r in rows for w in r}, key=str.encode)
    assert n_items == len(vocabulary) == 755 and n == {2: 10}.get(placements[0], 128)
    if placements == (2, 5):
        assert {int(r["cand"]) for r in cells.where("cand <> '' and cand not like '%|%'").collect()} == {vocabulary.index(f"common{k}") for k in range(5)}
    for place in placements:
        counts, d = frames(experiments.at_sites(cells, (place,)).toPandas())
        site_of = (lambda i: i % place) if place != "skew65" else lambda i: min(i % 128, 64)  # noqa: B023
        at = {s: i for i, s in enumerate(sorted({site_of(i) for i, _ in rows}))}
        for c, x in counts.items():
            want = np.zeros(len(at), np.int64)
            for i, r in rows:
                want[at[site_of(i)]] += {vocabulary[k] for k in c} <= set(r)
            assert x.tolist() == want.tolist()
        frequent = {c for k in (1, 2, 3) for c in combinations([vocabulary.index(f"common{j}") for j in range(5)], k) if 100 * sum({vocabulary[j] for j in c} <= set(r) for _, r in rows) >= 40 * len(rows)}
        assert frequent == {c for c, x in counts.items() if 100 * x.sum() >= 40 * d.sum()}


@pytest.mark.parametrize("hits", [4_000_000, 40])
def test_hits_leave_a_task_as_a_row_a_cell(spark, monkeypatch, hits):
    monkeypatch.setattr(counting, "HITS", hits)
    rows = [(i % 3, sorted({f"w{i}", f"x{i % 7}", f"é{i % 2}", f"common{i % 4}"} if i % 5 else set())) for i in range(200)]
    some = sorted({w for _, r in rows for w in r if w[0] != "w"}, key=str.encode)
    kept = [k for k, w in enumerate(some) if w[0] == "c"]
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 30)
    try:
        split = counting.split_baskets(spark.createDataFrame(rows, "cell long, items array<string>").repartition(2), some, kept).cache()
        found = split.collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    baskets = sorted((r["cell"], [some[k] for k in r["ids"]]) for r in found if r["x"] is None)
    assert baskets == sorted((c, [w for w in r if w[0] == "c"]) for c, r in rows)
    assert hits == 40 or len(found) - len(rows) == 2 * 3
    got = {(r["cell"], r["cand"]): r["x"] for r in counting.add_up(split, [f"<{w}>" for w in some]).collect()}
    assert got == {(c, f"<{w}>"): n for c in range(3) for w in some if (n := sum(c == at and w in r for at, r in rows))}
    split.unpersist()


def test_a_sweep_stores_no_basket_of_words(spark, sf):
    from pathlib import Path

    folder = Path(shared_dir(spark).removeprefix("file://"), "ruleparley")
    before = set(folder.glob("*"))
    rows = experiments.sweep(spark, sf, "doc_words", (8, 16), (40,), ("all_counts",), (96,)).collect()
    frequent = max(r["frequent"] for r in rows)
    stored = set()
    for path in set(folder.glob("*")) - before:
        df = spark.read.parquet(str(path))
        for name, kind in df.dtypes:
            if kind == "array<string>":
                stored |= {r[0] for r in df.select(F.explode(name)).distinct().collect()}
    assert len(rows) == 2 and 0 < len(stored) <= frequent
