"""Baselines and independent checks."""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ruleparley.functions.hypothesis import excess_rule
from ruleparley.operators.confidence import rule_rows
from ruleparley.operators.miner import mine
from ruleparley.spec import MiningResult, MiningSpec, Threshold, ceil_share


def all_counts(tx: DataFrame, spec: MiningSpec) -> MiningResult:
    """Every site sends every candidate's count, in the agreed order."""
    return mine(tx, spec, "all_counts")


def polling_site(tx: DataFrame, spec: MiningSpec) -> MiningResult:
    """A candidate that some site finds frequent is counted everywhere, by a poller chosen by hash."""
    return mine(tx, spec, "polling_site")


def exact(tx: DataFrame, spec: MiningSpec) -> MiningResult:
    return mine(tx, spec, "exact")


def polled_rules(rules: DataFrame, local: DataFrame, sites: DataFrame, t: Threshold) -> DataFrame:
    """Rules (ante, whole) that some site finds confident; the others need no message in the polling style."""
    rows = rule_rows(rules, local, sites)
    e = excess_rule(F.col("x_whole"), F.col("x_ante"), t)
    return rows.groupBy("ante", "whole").agg(F.bool_or((e >= 0) & (F.col("x_ante") > 0)).alias("polled")).where("polled").drop("polled")


def fpgrowth_check(tx: DataFrame, spec: MiningSpec) -> DataFrame:
    """Frequent itemsets (items, support) by Spark's FP-growth, as a second opinion."""
    total = tx.count()
    least = ceil_share(spec.min_support, total)
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(1, total)), minConfidence=1.0).fit(tx.select("items"))
    found = model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("support"))
    return found.where(F.size("items") <= spec.max_len) if spec.max_len else found
