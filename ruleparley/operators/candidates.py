"""Level-wise candidates. Items of a set are any ordered type: plain strings, or numbered items (id, item)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ruleparley.operators.counting import label_of


def first(tx: DataFrame) -> DataFrame:
    """Every single item as a candidate (cand, items)."""
    return tx.select(F.explode("items").alias("cand")).distinct().select("cand", F.array("cand").alias("items"))


def join_step(freq: DataFrame) -> DataFrame:
    """Pairs of k-sets that share all but their last item, joined to (k+1)-sets."""
    last, rest = F.element_at("items", -1), F.slice("items", F.lit(1), F.size("items") - 1)
    a = freq.select(F.col("items").alias("a"), last.alias("a_last"), rest.alias("prefix"))
    b = freq.select(last.alias("b_last"), rest.alias("b_prefix"))
    pairs = a.join(b, (F.col("prefix") == F.col("b_prefix")) & (F.col("a_last") < F.col("b_last")))
    return pairs.select(F.concat("a", F.array("b_last")).alias("items"))


def prune_step(joined: DataFrame, freq: DataFrame) -> DataFrame:
    """Those of whose subsets without one item all are frequent."""
    subsets = F.transform("items", lambda x: F.array_remove(F.col("items"), x))
    rows = joined.select("items", F.size("items").alias("k"), F.explode(subsets).alias("subset"))
    known = freq.select(F.col("items").alias("subset"))
    return rows.join(known, "subset", "left_semi").groupBy("items", "k").agg(F.count("*").alias("n")).where("n = k").select("items")


def next_candidates(freq: DataFrame, key: Callable[[Column], Column] = label_of) -> DataFrame:
    """(cand, items) one item longer than the frequent (items)."""
    return prune_step(join_step(freq), freq).select(key(F.col("items")).alias("cand"), "items")
