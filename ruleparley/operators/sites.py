"""Placing baskets at sites, and the sites' sizes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def by_column(baskets: DataFrame, col: str = "key") -> DataFrame:
    return baskets.withColumn("site", F.col(col).cast("string"))


def by_mod(baskets: DataFrame, n: int, col: str = "key") -> DataFrame:
    """n about equal sites by the key's remainder; keys that are no numbers by their CRC-32."""
    numeric = dict(baskets.dtypes)[col] in ("bigint", "int", "smallint", "tinyint")
    key: Column = F.col(col) if numeric else F.crc32(F.col(col).cast("binary"))
    return baskets.withColumn("site", F.pmod(key, F.lit(n)).cast("string"))


def skewed(baskets: DataFrame, n_small: int = 64, col: str = "key") -> DataFrame:
    """n_small equal sites and one as large as their sum."""
    at = F.pmod(F.col(col), F.lit(2 * n_small))
    return baskets.withColumn("site", F.when(at < n_small, at).otherwise(F.lit(n_small)).cast("string"))


def single(baskets: DataFrame) -> DataFrame:
    return baskets.withColumn("site", F.lit("0"))


def sizes(tx: DataFrame) -> DataFrame:
    """(site, d): baskets a site, empty ones too. Sites without baskets are not there, so d > 0."""
    return tx.groupBy("site").agg(F.count("*").alias("d"))


def drop_empty(sites: DataFrame) -> DataFrame:
    return sites.where(F.col("d") > 0)
