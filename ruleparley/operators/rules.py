"""Rules from frequent itemsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ruleparley.plans.durable import small
from ruleparley.spec import Threshold


def enumerate_rules(frequent: DataFrame) -> DataFrame:
    """(ante, whole) of every frequent (items) and each of its non-empty proper subsets: 2^k - 2 a set, made in place."""
    masks = F.expr("sequence(1, shiftleft(1, size(items)) - 2)")
    chosen = F.filter("whole", lambda x, i: F.getbit("mask", i) == 1)
    sets = frequent.where(F.size("items") > 1).select(F.col("items").alias("whole"), F.explode(masks).alias("mask"))
    return sets.select(chosen.alias("ante"), "whole")


def from_counts(frequent: DataFrame, t: Threshold) -> DataFrame:
    """Confident rules (ante, whole, ante_support, support) of frequent (items, support)."""
    counts = frequent.select("items", "support")
    rules = enumerate_rules(frequent.select("items"))
    rules = rules.join(small(counts.withColumnsRenamed({"items": "ante", "support": "ante_support"})), "ante")
    rules = rules.join(small(counts.withColumnRenamed("items", "whole")), "whole").select("ante", "whole", "ante_support", "support")
    return rules.where(F.lit(t.den) * F.col("support") >= F.lit(t.num) * F.col("ante_support"))


def measures(rules: DataFrame, frequent: DataFrame, total: int) -> DataFrame:
    """rules with consequent, frequency, confidence, and (extensions) lift and leverage."""
    counts = frequent.select(F.col("items").alias("consequent"), F.col("support").alias("_then"))
    out = rules.withColumn("consequent", F.array_except("whole", "ante"))
    out = out.join(small(counts), "consequent", "left").select(*rules.columns, "consequent", "_then")
    n = F.lit(float(total))
    out = out.withColumns({"frequency": F.col("support") / n, "confidence": F.col("support") / F.col("ante_support")})
    lift = F.col("confidence") / (F.col("_then") / n)
    return out.withColumns({"lift": lift, "leverage": F.col("frequency") - F.col("ante_support") / n * F.col("_then") / n}).drop("_then")


def about(rules: DataFrame, item: str) -> DataFrame:
    """Rules that name an item on either side."""
    return rules.where(F.array_contains("whole", item))


def top_rules(measured: DataFrame, k: int, by: str = "confidence") -> DataFrame:
    return measured.orderBy(F.desc(by), F.desc("support"), "ante", "whole").limit(k)
