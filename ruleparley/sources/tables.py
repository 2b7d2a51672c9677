"""Reading tables and basket files, writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ruleparley.spec import MiningResult


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_baskets(spark: SparkSession, path: str, fmt: str = "text", schema: T.StructType | str | None = None, sep: str = " ") -> DataFrame:
    """(tid, items) from user files.

    text: one basket a line, items split by ``sep``; the line's place is its tid. json and
    parquet: columns tid and items (array). csv: one (tid, item) a row. A blank line is an
    empty basket; it counts as a transaction.
    """
    if fmt == "text":
        items = F.array_sort(F.array_distinct(F.filter(F.split("value", sep), lambda x: x != "")))
        return spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), items.alias("items"))
    if fmt == "csv":
        rows = spark.read.schema(schema or "tid string, item string").csv(path, header=True)
        return rows.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    reader = spark.read.format(fmt)
    rows = (reader.schema(schema) if schema else reader.schema("tid string, items array<string>") if fmt == "json" else reader).load(path)
    return rows.select("tid", F.array_sort(F.array_distinct(F.filter("items", lambda x: x.isNotNull()))).alias("items"))


def save_baskets(tx: DataFrame, path: str, mode: str = "error") -> None:
    """One folder a site, so that counting reads each site by itself."""
    tx.write.partitionBy("site").mode(mode).parquet(path)


def save_baskets_table(tx: DataFrame, table: str, buckets: int, mode: str = "error") -> None:
    """A table bucketed by site: later counting and joins by site move nothing."""
    tx.write.bucketBy(buckets, "site").sortBy("site").mode(mode).saveAsTable(table)


def save_result(result: MiningResult, path: str, mode: str = "error") -> None:
    """itemsets, rules and ledger as Parquet, and rules as JSON lines for other tools."""
    result.itemsets.write.mode(mode).parquet(f"{path}/itemsets")
    result.rules.write.mode(mode).parquet(f"{path}/rules")
    result.ledger.write.mode(mode).parquet(f"{path}/ledger")
    result.rules.select(F.to_json(F.struct("*")).alias("value")).write.mode(mode).text(f"{path}/rules_json")
