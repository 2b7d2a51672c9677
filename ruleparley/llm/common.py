"""Shared helpers: tables, durable intermediates, skew-safe lookups, UTF-8 kernels."""

from __future__ import annotations

import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Word pattern of all contracts: runs of anything but ASCII white space.
BLANKS = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"

#: Keys that a skew-safe lookup broadcasts: a key outside the largest 256 holds under 1/256 of all rows.
HEAVY_KEYS = 256
#: Rows that a key may have without a task noticing.
PLAIN_ROWS = 4096

#: Number of a row where ids don't tell rows apart, and a kernel's text column: names that no table has.
ROW = "_ruleparley_row"
TEXT = "_ruleparley_text"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; a local one only where it is unset and the master is local (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return (found or "file:///tmp/checkpoints").rstrip("/")


def work_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/ruleparley/{uuid.uuid4().hex}/{name}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write and read back: cuts lineage and survives lost executors, as the files are in the shared folder."""
    path = work_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def lookup_join(left: DataFrame, right: DataFrame, key: str, size: str, heavy: int = HEAVY_KEYS) -> DataFrame:
    """Left outer join of rows with a summary that has one row per key and the key's row count in ``size``.

    The ``heavy`` largest keys go by broadcast (a fixed number of summary rows), so no key
    that holds more than 1/heavy of all rows takes part in the shuffle; rows already
    answered get a salt and spread out. Keys must not be null. No row is lost or added.
    """
    rest = [c for c in right.columns if c != key]
    top = right.orderBy(F.desc(size), F.asc(key)).limit(heavy)
    top = top.select(F.col(key).alias("_heavy_key"), F.struct(*rest).alias("_heavy"))
    spread = F.when(F.col("_heavy").isNull(), F.lit(0)).otherwise(F.lit(1) + F.pmod(F.xxhash64(*left.columns), F.lit(4096)).cast("int"))
    rows = left.join(F.broadcast(top), left[key] == top["_heavy_key"], "left").drop("_heavy_key").withColumn("_salt", spread)
    summary = right.select(F.col(key).alias("_right_key"), F.lit(0).alias("_zero"), F.struct(*rest).alias("_light"))
    out = rows.join(summary, (rows[key] == summary["_right_key"]) & (rows["_salt"] == summary["_zero"]), "left")
    found = F.coalesce("_heavy", "_light")
    return out.select(*[out[c] for c in left.columns], *[found[c].alias(c) for c in rest])


def sized_join(left: DataFrame, right: DataFrame, key: str, size: str, plain: int = PLAIN_ROWS) -> DataFrame:
    """lookup_join where some key stands on more than ``plain`` rows; where none does, a plain join is as even. The rows are the same."""
    most = right.agg(F.max(size)).first()[0] or 0
    if most > plain:
        return lookup_join(left, right, key, size)
    rest = [c for c in right.columns if c != key]
    summary = right.select(F.col(key).alias("_right_key"), *rest)
    return left.join(summary, left[key] == summary["_right_key"], "left").select(*[left[c] for c in left.columns], *[summary[c] for c in rest])


def utf8_column(batch: pa.RecordBatch, name: str) -> list[bytes]:
    """The column's values in UTF-8; null is empty."""
    column = batch.column(batch.schema.get_field_index(name))
    return [v or b"" for v in column.cast(pa.large_binary()).to_pylist()]


def unique_ids(docs: DataFrame, id_col: str = "doc_id") -> bool:
    """Whether no id is null or repeated; only ids are shuffled."""
    odd = docs.groupBy(id_col).agg(F.count("*").alias("n")).where((F.col("n") > 1) | F.col(id_col).isNull())
    return odd.isEmpty()


def identified(docs: DataFrame, id_col: str = "doc_id") -> tuple[DataFrame, list[str]]:
    """docs, and the columns that identify and order its rows. Where ids are null or repeated, a written row number joins them."""
    if unique_ids(docs, id_col):
        return docs, [id_col]
    return materialize(docs.withColumn(ROW, F.monotonically_increasing_id()), "numbered"), [id_col, ROW]


def without(docs: DataFrame, dropped: DataFrame, ids: list[str]) -> DataFrame:
    """docs without the rows that ``dropped`` names; null ids match. Text is shuffled only where the ids are too many to broadcast."""
    gone = dropped.select(*[F.col(c).alias(f"_gone_{c}") for c in ids])
    same: Column = F.lit(True)
    for c in ids:
        same = same & docs[c].eqNullSafe(gone[f"_gone_{c}"])
    return docs.join(gone, same, "left_anti").drop(ROW)
