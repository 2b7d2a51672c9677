"""Miners on small tables against brute force and each other."""

import pytest
from pyspark.sql import functions as F

from ruleparley.operators import baselines, counting, ledger, rules, sites
from ruleparley.operators.miner import METHODS, mine
from ruleparley.spec import Encoding, MiningSpec, Schedule, Threshold

ROWS = (
    [("0", ["a", "b", "c"])] * 6 + [("0", ["a"])] * 3 + [("1", ["a", "b"])] * 5 + [("1", ["c"])] * 4
    + [("2", ["b", "c"])] * 2 + [("2", [])] * 3 + [("2", ["d"])]
)


@pytest.fixture(scope="module")
def tx(spark):
    return spark.createDataFrame(ROWS, "site string, items array<string>")


def answer(result):
    sets = {tuple(r["items"]): r["support"] for r in result.itemsets.collect()}
    found = {(tuple(r["ante"]), tuple(r["whole"])) for r in result.rules.collect()}
    return sets, found


def brute(rows, num, den, cnum=1, cden=2):
    from itertools import combinations

    items = sorted({i for _, r in rows for i in r})
    sets = {}
    for k in range(1, len(items) + 1):
        for c in combinations(items, k):
            n = sum(set(c) <= set(r) for _, r in rows)
            if n and den * n >= num * len(rows):
                sets[c] = n
    found = {(a, w) for w in sets for a in sets if set(a) < set(w) and cden * sets[w] >= cnum * sets[a]}
    return sets, found


@pytest.mark.parametrize("method", METHODS)
def test_methods_agree_with_brute_force(tx, method):
    sets, found = answer(mine(tx, MiningSpec(Threshold(3, 10)), method))
    want, rules_wanted = brute(ROWS, 3, 10)
    assert set(sets) == set(want) and found == rules_wanted
    if method not in ("threshold_only", "combined"):
        assert sets == want


@pytest.mark.parametrize(
    "schedule", [Schedule(kind="serial"), Schedule(kind="strongest_voice"), Schedule(kind="buffered", buffer_bytes=6), Schedule(kind="buffered", buffer_bytes=96, order="cand", gate=True)]
)
def test_schedules_agree(tx, schedule):
    sets, _ = answer(mine(tx, MiningSpec(Threshold(3, 10), schedule=schedule), "negotiated"))
    assert sets == brute(ROWS, 3, 10)[0]


@pytest.mark.parametrize("stage2,schedule", [("pruned", Schedule()), ("flat", Schedule(kind="serial"))])
def test_second_stages_agree(tx, stage2, schedule):
    _, found = answer(mine(tx, MiningSpec(Threshold(2, 10), Threshold(3, 4), schedule=schedule), "threshold_only", stage2))
    assert found == brute(ROWS, 2, 10, 3, 4)[1]


def test_edges(spark, tx):
    empty = spark.createDataFrame([], "site string, items array<string>")
    assert answer(mine(empty, MiningSpec(Threshold(1, 2)))) == ({}, set())
    assert answer(mine(tx, MiningSpec(Threshold(1, 1)))) == ({}, set())
    one = sites.single(tx.drop("site"))
    assert answer(mine(one, MiningSpec(Threshold(3, 10)))) == brute(ROWS, 3, 10)
    blank = spark.createDataFrame([("0", [])] * 3, "site string, items array<string>")
    assert answer(mine(blank, MiningSpec(Threshold(1, 2)))) == ({}, set())
    with pytest.raises(ValueError):
        mine(tx, MiningSpec(Threshold(1, 2)), "guess")


def test_ledger_is_due_and_priced(tx):
    spec = MiningSpec(Threshold(3, 10))
    found = mine(tx, spec, "negotiated")
    named = ledger.named(found.ledger, found.names).withColumn("cand", counting.label_of(F.col("items")))
    counts = counting.singletons(tx)
    pairs = spark_pairs(tx)
    assert named.where("kind = 'count'").count() > 0
    assert ledger.audit(named, counts.unionByName(pairs), spec.min_support, len(ROWS)).first()[0] == 0
    kinds = {r["kind"]: r["n"] for r in found.ledger.groupBy("kind").agg(F.sum("times").alias("n")).collect()}
    said = ledger.totals(found.ledger, Encoding()).first()
    assert said["bytes"] == 6 * (kinds["count"] + kinds["final"]) and said["passes"] == kinds["pass"]
    bare = ledger.totals(found.ledger, Encoding(final_with_id=False)).first()
    assert bare["bytes"] == said["bytes"] - 2 * kinds.get("final", 0)


def spark_pairs(tx):
    cands = tx.sparkSession.createDataFrame([("a|b", ["a", "b"]), ("a|c", ["a", "c"]), ("b|c", ["b", "c"])], "cand string, items array<string>")
    return counting.local_support(tx, cands)


def test_counting_engines_agree(tx):
    cands = tx.sparkSession.createDataFrame([("a|b", ["a", "b"]), ("a|b|c", ["a", "b", "c"]), ("b|c", ["b", "c"])], "cand string, items array<string>")
    rows = lambda df: sorted(map(tuple, df.select("site", "cand", "x").collect()))
    assert rows(counting.count_arrow(tx, cands)) == rows(counting.count_sql(tx, cands))


def test_baseline_costs(tx):
    spec = MiningSpec(Threshold(3, 10))
    every = baselines.all_counts(tx, spec)
    assert ledger.totals(every.ledger, Encoding()).first()["bytes"] == 4 * 3 * sum(x["candidates"] for x in every.levels)
    polled = baselines.polling_site(tx, spec)
    assert ledger.totals(polled.ledger, Encoding()).first()["bytes"] == 8 * 2 * sum(x["polled"] for x in polled.levels)


def test_fpgrowth_agrees(tx):
    spec = MiningSpec(Threshold(3, 10))
    ours = {tuple(r["items"]): r["support"] for r in baselines.exact(tx, spec).itemsets.collect()}
    theirs = {tuple(r["items"]): r["support"] for r in baselines.fpgrowth_check(tx, spec).collect()}
    assert ours == theirs


def test_rule_measures(tx):
    found = baselines.exact(tx, MiningSpec(Threshold(3, 10)))
    rows = rules.measures(found.rules, found.itemsets, len(ROWS)).collect()
    for r in rows:
        assert r["confidence"] == pytest.approx(r["support"] / r["ante_support"])
        assert r["leverage"] == pytest.approx(r["frequency"] - r["ante_support"] / len(ROWS) * r["confidence"] / r["lift"])


def test_plan_of_counting_moves_no_baskets(tx):
    cands = tx.sparkSession.createDataFrame([("a|b", ["a", "b"])], "cand string, items array<string>")
    plan = counting.count_arrow(tx, cands)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.index("Exchange") < plan.index("MapInArrow")


ODD = [("0", ["a", "a|b", "b"])] * 4 + [("1", ["a", "b"])] * 3 + [("1", ["", "0=>1", "a|b"])] * 3 + [("2", ["", "0=>1"])] * 2


@pytest.mark.parametrize("method", ["negotiated", "leader_gated", "threshold_only", "polling_site"])
def test_items_may_hold_separators(spark, method):
    tx = spark.createDataFrame(ODD, "site string, items array<string>")
    want, rules_wanted = brute(ODD, 2, 10)
    schedule = Schedule(kind="serial" if method in ("threshold_only", "leader_gated") else "unlimited")
    sets, found = answer(mine(tx, MiningSpec(Threshold(2, 10), schedule=schedule), method))
    assert set(sets) == set(want) and found == rules_wanted


@pytest.mark.parametrize("method", ["all_counts", "polling_site"])
def test_baselines_answer_from_their_messages(tx, method):
    found = mine(tx, MiningSpec(Threshold(3, 10)), method)
    said = ledger.named(found.ledger.where("kind in ('bare', 'reply')"), found.names)
    sums = {tuple(r["items"]): r["s"] for r in said.groupBy("items").agg(F.sum("x").alias("s")).collect()}
    truth = brute(ROWS, 0, 10)[0]
    for items, s in sums.items():
        own = truth[items] - s
        assert own == 0 if method == "all_counts" else 0 <= own <= 9
    n_sets = sum(x["candidates"] for x in found.levels)
    assert {r[0] for r in found.ledger.where("kind = 'bare'").groupBy("site").agg(F.sum("times").alias("n")).select("n").collect()} <= {n_sets}


def priced(rating, site):
    return rating / (1 + site.cast("int"))


def test_rating_callback_changes_the_order_everywhere(tx):
    plain, paid = (answer_ledger(mine(tx, MiningSpec(Threshold(3, 10), schedule=Schedule(kind="serial", rating=r)))) for r in (None, priced))
    assert plain[0] == paid[0] == brute(ROWS, 3, 10)[0] and plain[1] != paid[1]
    with pytest.raises(ValueError):
        mine(tx, MiningSpec(Threshold(3, 10), schedule=Schedule(kind="serial", rating=lambda r, s: r + 1)))


def answer_ledger(found):
    return answer(found)[0], [(r["site"], r["cand"], r["rating"]) for r in found.ledger.where("kind = 'count'").orderBy("level", "seq").collect()]


@pytest.mark.parametrize(
    "stage1,stage2,walk",
    [
        (Schedule(), Schedule(gate=True), "flat"),
        (Schedule(kind="serial"), Schedule(kind="serial", gate=True, order="cand"), "pruned"),
        (Schedule(), Schedule(kind="buffered", buffer_bytes=12, order="random"), "flat"),
        (Schedule(), Schedule(gate=True), "pruned"),
    ],
)
def test_second_stage_schedules(tx, stage1, stage2, walk):
    spec = MiningSpec(Threshold(2, 10), Threshold(3, 4), schedule=stage1, stage2_schedule=stage2)
    assert answer(mine(tx, spec, "combined", walk))[1] == brute(ROWS, 2, 10, 3, 4)[1]


def test_buffers_hold_every_message_and_leaders_flush(tx):
    found = mine(tx, MiningSpec(Threshold(3, 10)), "leader_gated")
    said = ledger.totals(found.ledger, Encoding()).first()
    for size in (None, 12, 96):
        use = ledger.utilisation(found.ledger, Encoding(), size).first()
        assert use["used"] == said["bytes"]
    none, wide = (ledger.utilisation(found.ledger, Encoding(), size).first()["buffers"] for size in (None, 1500))
    flushes = ledger.behaviour(found.ledger).agg(F.sum("flushes")).first()[0]
    assert none == said["messages"] + flushes and flushes > 0
    by = found.ledger.where("kind in ('count', 'final')").select("level", "round", "site").distinct().count()
    assert wide == by + flushes
    every = ledger.utilisation(mine(tx, MiningSpec(Threshold(3, 10)), "all_counts").ledger, Encoding(), 1500).first()
    assert every["buffers"] == 3 * 2  # levels with candidates


def test_zero_rows_are_made_on_demand(spark):
    rows = [("0", ["a"])] * 6 + [("0", [])] * 4 + [("1", ["b"])] * 10 + [("2", ["b"])] * 10
    found = mine(spark.createDataFrame(rows, "site string, items array<string>"), MiningSpec(Threshold(1, 2)))
    said = ledger.named(found.ledger, found.names).where("items[0] = 'a' and kind = 'count'")
    assert {(r["site"], r["x"]) for r in said.collect()} >= {("0", 6)} and said.where("x = 0").count() >= 1
    assert answer(found)[0] == {("b",): 20}
