"""SQL surface: guesses as SQL functions, subset table functions, result views, mining of one site's table."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ruleparley.operators.counting import label_of
from ruleparley.spec import MiningResult


@F.pandas_udf(T.BooleanType())
def contains_all(items: pd.Series, cand: pd.Series) -> pd.Series:
    """Whether a basket holds all items of a candidate; null if either is null."""
    return pd.Series([None if a is None or b is None else set(b) <= set(a) for a, b in zip(items, cand, strict=True)], dtype="boolean")


@F.udtf(returnType="subset array<string>")
class ProperSubsets:
    """Non-empty proper subsets of an itemset."""

    def eval(self, items: list[str]) -> Iterator[tuple]:
        for k in range(1, len(items or [])):
            for chosen in combinations(sorted(items), k):
                yield (list(chosen),)


@F.udtf(returnType="ante array<string>, whole array<string>")
class Sublattice:
    """Rules that a confident rule makes confident."""

    def eval(self, ante: list[str], whole: list[str]) -> Iterator[tuple]:
        from ruleparley.operators.lattice import infer_confident

        for x, y in sorted(infer_confident((frozenset(ante), frozenset(whole))), key=lambda r: (sorted(r[0]), sorted(r[1]))):
            yield sorted(x), sorted(y)


@F.udtf(returnType="itemset string, support bigint")
class MineSite:
    """Frequent itemsets of one site's baskets: mine_site(TABLE(...items...) WITH SINGLE PARTITION, num, den).

    One task holds the table, so it is for one site's own share. Without the clause each
    partition is mined as a site of its own.
    """

    def __init__(self):
        self.baskets: list[frozenset] = []
        self.least = (1, 1)

    def eval(self, row, num: int, den: int) -> None:
        self.least = num, den
        self.baskets.append(frozenset(row["items"] or ()))

    def terminate(self) -> Iterator[tuple]:
        num, den = self.least
        level = sorted({frozenset([i]) for b in self.baskets for i in b}, key=sorted)
        while level:
            counts = {c: sum(c <= b for b in self.baskets) for c in level}
            kept = {c: n for c, n in counts.items() if den * n >= num * len(self.baskets)}
            for c in sorted(kept, key=sorted):
                yield "|".join(sorted(c)), kept[c]
            joined = {a | b for a in kept for b in kept if len(a | b) == len(a) + 1}
            level = sorted((c for c in joined if all(c - {i} in kept for i in c)), key=sorted)


def register(spark: SparkSession) -> None:
    """shared_guess, private_guess and rating as SQL functions; the Python ones beside them."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION shared_guess(s DOUBLE, d_g DOUBLE, d DOUBLE) RETURNS DOUBLE RETURN CASE WHEN d_g = 0 THEN 0 ELSE s * d / d_g END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION private_guess(s DOUBLE, d_g DOUBLE, d DOUBLE, x DOUBLE, own DOUBLE) RETURNS DOUBLE RETURN s + x * (d - d_g) / own")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rating(s DOUBLE, d_g DOUBLE, x DOUBLE, own DOUBLE) RETURNS DOUBLE RETURN abs(x - CASE WHEN d_g = 0 THEN 0 ELSE s * own / d_g END)")
    spark.udf.register("contains_all", contains_all)
    spark.udtf.register("proper_subsets", ProperSubsets)
    spark.udtf.register("sublattice", Sublattice)
    spark.udtf.register("mine_site", MineSite)


def views(result: MiningResult, prefix: str = "") -> None:
    """itemsets, rules and ledger as temporary views."""
    named = label_of(F.col("items")).alias("itemset")
    result.itemsets.select(named, "items", "support").createOrReplaceTempView(f"{prefix}itemsets")
    result.rules.createOrReplaceTempView(f"{prefix}rules")
    result.ledger.createOrReplaceTempView(f"{prefix}ledger")
