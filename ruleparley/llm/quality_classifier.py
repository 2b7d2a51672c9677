"""Quality classifier: logistic regression on hashed word n-grams, trained by follow-the-regularised-leader."""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ruleparley.llm.common import TEXT, materialize, table, utf8_column

DIMENSIONS = 1 << 20
#: Labelled rows that a fit takes at most: those of the smallest id hashes. More labels don't change the cost of a fit.
SAMPLE_ROWS = 8000
#: Distinct features that the sample's rows have together, at most: those of the smallest hashes that fit.
SAMPLE_TERMS = 16_000_000
#: Passes over the sample: as many as make this number of updates, within these bounds.
UPDATES = 16_000
PASSES = (2, 40)
ALPHA, BETA, L1, L2 = 0.5, 1.0, 0.02, 0.1
THRESHOLD = 0.3
FOLDS = 5
CACHE_TOKENS = 1_000_000

TOKEN = re.compile(r"\w+|[^\w\s]+")


def held_out(id_col: Column, folds: int = FOLDS, fold: int = 0) -> Column:
    return F.pmod(F.crc32(id_col.cast("string").cast("binary")), F.lit(folds)) == fold


def features(text: str, cache: dict[str, int]) -> np.ndarray:
    """Buckets of the text's words and punctuation runs and of their bigrams, with repeats."""
    codes = []
    for t in TOKEN.findall(text):
        h = cache.get(t)
        if h is None:
            if len(cache) > CACHE_TOKENS:
                cache.clear()
            h = cache[t] = zlib.crc32(t.encode())
        codes.append(h)
    one = np.array(codes, np.uint64)
    two = (one[:-1] * np.uint64(0x9E3779B1) + one[1:]) >> np.uint64(7)
    return np.concatenate((one, two)).astype(np.int64) & (DIMENSIONS - 1)


class Leader:
    """Per-coordinate follow-the-regularised-leader for logistic loss, with lazily solved sparse weights."""

    def __init__(self, dimensions: int = DIMENSIONS, alpha: float = ALPHA, beta: float = BETA, l1: float = L1, l2: float = L2):
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z, self.n = np.zeros(dimensions + 1), np.zeros(dimensions + 1)

    def weights(self, at: np.ndarray | slice) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        shrunk = np.sign(z) * self.l1 - z
        return np.where(np.abs(z) <= self.l1, 0.0, shrunk / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, x: np.ndarray, y: int) -> None:
        w = self.weights(at)
        g = (1 / (1 + np.exp(-np.clip(w @ x, -30, 30))) - y) * x
        self.z[at] += g - (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.alpha * w
        self.n[at] += g * g


def norm(counts: np.ndarray) -> np.ndarray:
    """Dampened counts of unit length."""
    x = np.sqrt(counts)
    return x / np.sqrt((x * x).sum())


def featurised(docs: DataFrame, keep: list[str], text_col: str = "text") -> DataFrame:
    """keep, at (distinct buckets) and times (their counts) of each whole text; null is empty."""
    n = len(keep)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[str, int] = {}
        for batch in batches:
            pairs = [np.unique(features(t.decode(), cache), return_counts=True) for t in utf8_column(batch, TEXT)]
            cols = [pa.array([p[i].astype(np.int32) for p in pairs], pa.list_(pa.int32())) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *cols], [*batch.schema.names[:n], "at", "times"])

    rows = docs.select(*keep, F.col(text_col).alias(TEXT))
    kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:n])
    return rows.mapInArrow(kernel, f"{kinds}, at array<int>, times array<int>")


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality", id_col: str = "doc_id", sample_rows: int = SAMPLE_ROWS) -> np.ndarray:
    """Weights (float32, the last is the bias) from at most ``sample_rows`` labelled rows outside the held-out fold.

    Rows come in the order of a hash of their id, and end before SAMPLE_TERMS features. An id
    with several labels counts by the largest, one with several texts by the smallest text;
    null ids and labels teach nothing, a null text is empty. Without rows all weights are 0.
    """
    order = F.xxhash64(F.lit("fit"), F.col("_id"))
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(F.col(id_col)))
    known = known.groupBy(F.col(id_col).alias("_id")).agg(F.max(label_col).cast("int").alias("_y"))
    known = known.orderBy(order, "_id").limit(sample_rows)
    rows = docs.join(F.broadcast(known), docs[id_col] == known["_id"]).groupBy("_id", "_y").agg(F.min(F.coalesce("text", F.lit(""))).alias("text"))
    leader = Leader()
    found = materialize(featurised(rows, ["_id", "_y"]), "sample")
    so_far = F.sum(F.size("at")).over(W.orderBy(F.xxhash64(F.lit("fit"), F.col("_id")), "_id").rowsBetween(W.unboundedPreceding, 0))
    fitting = found.select("_id", "at").withColumn("_so_far", so_far).where(F.col("_so_far") <= SAMPLE_TERMS).select("_id")
    sample = found.join(F.broadcast(fitting), "_id").select("_id", "_y", "at", "times").toArrow()
    order = np.argsort([zlib.crc32(str(i).encode()) for i in sample.column("_id").to_pylist()], kind="stable")
    ys = sample.column("_y").to_pylist()
    at, times = (sample.column(c).combine_chunks() for c in ("at", "times"))
    if len(ys):
        at, times = (c.chunk(0) if isinstance(c, pa.ChunkedArray) else c for c in (at, times))
    bias = np.array([DIMENSIONS])
    for _ in range(min(PASSES[1], max(PASSES[0], -(-UPDATES // max(1, len(ys)))))):
        for i in order:
            counts = times[i].values.to_numpy() if len(times[i].values) else np.empty(0)
            buckets = at[i].values.to_numpy() if len(counts) else np.empty(0, np.int64)
            x = np.concatenate((norm(counts) if len(counts) else counts, [0.3]))
            leader.learn(np.concatenate((buckets, bias)), x, ys[i])
    return leader.weights(slice(None)).astype(np.float32)


def scored(docs: DataFrame, weights: np.ndarray, keep: list[str], text_col: str = "text") -> DataFrame:
    """keep and score (0 to 1) of every whole text: the logistic of a sparse dot product.

    An empty or null text has the bias alone; repeated rows score alike; an empty table gives
    none; a kept column named score gives way.
    """
    keep = [c for c in keep if c.lower() != "score"]
    spark = docs.sparkSession
    shared, n = spark.sparkContext.broadcast(weights), len(keep)  # 4 MB whatever the data

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, w = {}, shared.value.astype(np.float64)
        for batch in batches:
            scores = []
            for text in utf8_column(batch, TEXT):
                z = 0.3 * w[-1]
                found = features(text.decode(), cache)
                if len(found):
                    found.sort()
                    cuts = np.flatnonzero(np.concatenate(([True], found[1:] != found[:-1])))
                    z += norm(np.diff(np.concatenate((cuts, [len(found)])))) @ w[found[cuts]]
                scores.append(1 / (1 + np.exp(-z)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], pa.array(scores, pa.float64())], [*batch.schema.names[:n], "score"])

    rows = docs.select(*keep, F.col(text_col).alias(TEXT))
    kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:n])
    return rows.mapInArrow(kernel, f"{kinds}, score double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    weights = fit(docs.select("doc_id", "text"), table(spark, sf_dir, "labels").select("doc_id", "quality"))
    found = scored(docs, weights, ["doc_id"])
    return found.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
