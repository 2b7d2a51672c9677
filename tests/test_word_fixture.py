"""Frequent word sets of every level against FP-growth."""

from itertools import combinations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import functions as F

from ruleparley.plans.registry import registry
from ruleparley.plans.runs import WORDS, placed

SF = "/root/testdata/sf0.01"


def test_words_are_mined_to_the_last_level(spark):
    queries, sql = registry()
    tx = placed(spark, SF, WORDS).cache()
    found = FPGrowth(itemsCol="items", minSupport=WORDS.support / 100).fit(tx.where(F.size("items") > 0)).freqItemsets.collect()
    least = -(-WORDS.support * tx.count() // 100)
    want = {"|".join(sorted(r["items"])): r["freq"] for r in found if r["freq"] >= least}
    got = {r["itemset"]: r["support"] for r in queries[f"frequent_exact_{WORDS.label}"](spark, SF).collect()}
    assert got == want
    assert max(k.count("|") + 1 for k in got) == 7
    rules = {(r["antecedent"], r["consequent"]) for r in queries[f"rules_exact_{WORDS.label}"](spark, SF).collect()}
    expected = set()
    for name, support in want.items():
        items = name.split("|")
        for n in range(1, len(items)):
            for ante in combinations(items, n):
                if 2 * support >= want["|".join(ante)]:
                    expected.add(("|".join(ante), "|".join(i for i in items if i not in ante)))
    assert rules == expected
    assert f"frequent_exact_{WORDS.label}" not in sql
