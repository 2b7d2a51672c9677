"""Mixing sources to target weights: repetition rates and one hash-seeded draw a document. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ruleparley.llm.common import WORD, lookup_join, materialize, table

WEIGHTS = (3, 1, 2)
SHARE = 1.5
MAX_RATE = 2
SEED = "mix-1"


def source_key(source: Column) -> Column:
    """A key that is never null and sorts sources by code point, null last."""
    return F.when(source.isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), source))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, max_rate: float = MAX_RATE) -> DataFrame:
    """(key, size, ...) -> (key, rows, source_size, target): one row per source.

    Targets share ``share`` of all sizes by weight and stop at ``max_rate`` times the source;
    the excess is shared again by weight until none is above. That ends where target =
    least(cap, level * weight) for one level, found on the caps sorted by cap/weight: the
    sources before the first one whose cap the level does not reach are full. Levels rise up
    to that source and fall after it, so the wanted level is the greatest that fits its source.
    Only sources (aggregated, one row each) are ordered and summed here.
    """
    by = sizes.groupBy("key").agg(F.count("*").alias("rows"), F.sum("size").alias("source_size"))
    turn = F.pmod(F.row_number().over(W.orderBy("key")) - 1, F.lit(len(weights)))
    by = by.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), turn.cast("int") + 1))
    by = by.withColumn("cap", F.col("source_size") * F.lit(float(max_rate)))
    order = W.orderBy(F.col("cap") / F.col("weight"), "key")
    before = order.rowsBetween(W.unboundedPreceding, -1)
    every = W.partitionBy()
    total = F.sum("source_size").over(every) * F.lit(share)
    level = (total - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    by = by.withColumn("level", level)
    reached = F.max(F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.col("level"))).over(every)
    target = F.least("cap", F.coalesce(F.col("reached") * F.col("weight"), F.col("cap")))
    return by.withColumn("reached", reached).select("key", "rows", "source_size", target.alias("target"))


def draw(ids: list[str], seed: str = SEED) -> Column:
    """Uniform in [0, 1), fixed by the seed and the ids (52 bits of an MD5)."""
    parts = [F.coalesce(F.col(c).cast("string"), F.lit("null")) for c in ids]
    digits = F.substring(F.md5(F.concat_ws(":", F.lit(seed), *parts).cast("binary")), 1, 13)
    return F.conv(digits, 16, 10).cast("long") / F.lit(float(16**13))


def mixed(docs: DataFrame, text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, max_rate: float = MAX_RATE, seed: str = SEED) -> DataFrame:
    """Every document with size, source_size, target and copies (how often the mix takes it, 0 too), in place of columns so named.

    copies = floor(rate) and one more with probability rate - floor(rate), rate being the
    source's target over its size. A null text has size 0; a null source is a source; equal
    doc_ids draw alike. A source of size 0 has target 0. Reruns agree.
    """
    size = F.regexp_count(F.coalesce(F.col(text_col), F.lit("")), F.lit(WORD)).cast("long")
    docs = docs.drop("size", "source_size", "target", "copies")
    sizes = docs.withColumns({"_key": source_key(F.col(source_col)), "_size": size})
    return _taken(sizes, source_targets(sizes.select(F.col("_key").alias("key"), F.col("_size").alias("size")), weights, share, max_rate), seed)


def _taken(sizes: DataFrame, targets: DataFrame, seed: str) -> DataFrame:
    targets = materialize(targets.withColumnsRenamed({"key": "_key", "rows": "_rows"}), "targets")
    out = lookup_join(sizes, targets, "_key", "_rows")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    copies = F.floor("_rate") + (draw(["doc_id"], seed) < F.col("_rate") - F.floor("_rate")).cast("long")
    return out.withColumn("_rate", rate).withColumn("copies", copies).withColumnRenamed("_size", "size").drop("_key", "_rows", "_rate")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: each document stands as often as the mix takes it."""
    own = docs.columns
    named = docs.select(F.struct(*own).alias("_doc"), "doc_id", "text", "source")
    taken = mixed(named).select("_doc", "copies").where("copies > 0")
    return taken.select("_doc", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).select("_doc.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    size = F.regexp_count(F.coalesce("text", F.lit("")), F.lit(WORD)).cast("long")
    sizes = materialize(docs.select("doc_id", source_key(F.col("source")).alias("_key"), size.alias("_size")), "sizes")
    found = _taken(sizes, source_targets(sizes.select(F.col("_key").alias("key"), F.col("_size").alias("size"))), SEED)
    return found.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


SQL = """
WITH sizes AS (
  SELECT doc_id, CASE WHEN source IS NULL THEN '1' ELSE '0' || source END AS k,
         coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS size
  FROM documents),
per AS (SELECT k, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY k) AS turn FROM sizes GROUP BY k),
weighed AS (
  SELECT k, source_size, CASE (turn - 1) % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS weight,
         source_size * 2.0::DOUBLE AS cap FROM per),
levelled AS (
  SELECT *, (sum(source_size) OVER () * 1.5::DOUBLE - coalesce(sum(cap) OVER before, 0))
         / (sum(weight) OVER () - coalesce(sum(weight) OVER before, 0)) AS level
  FROM weighed WINDOW before AS (ORDER BY cap / weight, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
aimed AS (
  SELECT k, source_size, least(cap, coalesce(max(CASE WHEN level * weight <= cap THEN level END) OVER () * weight, cap)) AS target
  FROM levelled),
rated AS (
  SELECT doc_id, size, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate,
         ('0x' || substr(md5('mix-1:' || coalesce(doc_id::VARCHAR, 'null')), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE AS drawn
  FROM sizes JOIN aimed USING (k))
SELECT doc_id, size, source_size, target,
       (size * (floor(rate)::BIGINT + CASE WHEN drawn < rate - floor(rate) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM rated
"""
