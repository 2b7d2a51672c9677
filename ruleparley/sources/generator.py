"""Generated market baskets: a pool of patterns, Poisson sizes, corrupted picks. Seeded, so any part can be made anywhere."""

from __future__ import annotations

import math
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def _uniform(seed: int, *parts: Column | int) -> Column:
    """In [0, 1), fixed by seed and parts."""
    cols = [p if isinstance(p, Column) else F.lit(p) for p in parts]
    return F.pmod(F.xxhash64(F.lit(seed), *cols), F.lit(1 << 30)) / F.lit(float(1 << 30))


def _poisson(u: Column, mean: float, most: int) -> Column:
    """Number of cumulative Poisson shares below u, at least 1."""
    share, total, out = math.exp(-mean), 0.0, F.lit(0)
    for k in range(most):
        total += share
        out = out + F.when(u > total, 1).otherwise(0)
        share *= mean / (k + 1)
    return F.greatest(out, F.lit(1))


def basket_db(
    spark: SparkSession, n_tx: int, n_items: int = 100, n_patterns: int = 50, avg_len: float = 5.0, avg_pattern: float = 3.0, seed: int = 0, corruption: float = 0.3
) -> DataFrame:
    """(tid, key, items): each basket is a few patterns, popular ones more often, minus dropped items. Only spark.range and expressions."""
    most = int(3 * avg_len) + 3
    tx = spark.range(n_tx).withColumn("picks", _poisson(_uniform(seed, 1, F.col("id")), max(1.0, avg_len / avg_pattern), most))
    picks = tx.select("id", F.explode(F.sequence(F.lit(1), "picks")).alias("p"))
    # squared: small numbers, and so a few patterns, are popular
    picks = picks.withColumn("pattern", F.floor(F.pow(_uniform(seed, 2, F.col("id"), F.col("p")), 2) * n_patterns).cast("int"))
    picks = picks.withColumn("len", _poisson(_uniform(seed, 3, F.col("pattern")), avg_pattern, int(3 * avg_pattern) + 3))
    rows = picks.select("id", "p", "pattern", F.explode(F.sequence(F.lit(1), "len")).alias("j"))
    rows = rows.where(_uniform(seed, 4, F.col("id"), F.col("p"), F.col("j")) >= corruption)
    rows = rows.withColumn("item", F.floor(F.pow(_uniform(seed, 5, F.col("pattern"), F.col("j")), 1.5) * n_items).cast("int"))
    made = rows.groupBy("id").agg(F.array_sort(F.collect_set(F.format_string("i%04d", "item"))).alias("items"))
    empty = F.array().cast("array<string>")
    return spark.range(n_tx).join(made, "id", "left").select(F.col("id").alias("tid"), F.col("id").alias("key"), F.coalesce("items", empty).alias("items"))


class _Part(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n = int(options.get("rows", 1000))
        self.items = int(options.get("items", 100))
        self.mean = float(options.get("mean", 5))
        self.seed = int(options.get("seed", 0))
        self.parts = int(options.get("partitions", 4))

    def partitions(self) -> list[_Part]:
        step = -(-self.n // self.parts)
        return [_Part(a, min(self.n, a + step)) for a in range(0, self.n, step)]

    def read(self, partition: _Part) -> Iterator[tuple]:
        import random

        for tid in range(partition.start, partition.stop):
            rng = random.Random(self.seed * 1_000_003 + tid)
            size = max(1, round(rng.gammavariate(self.mean, 1)))
            yield tid, tid, sorted({f"i{int(self.items * rng.random() ** 2):04d}" for _ in range(size)})


class BasketSource(DataSource):
    """format('basketgen') with options rows, items, mean, seed, partitions."""

    @classmethod
    def name(cls) -> str:
        return "basketgen"

    def schema(self) -> str:
        return "tid bigint, key bigint, items array<string>"

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return _Reader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(BasketSource)
