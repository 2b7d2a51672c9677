"""Exact deduplication against a persistent digest index, bucketed and sorted by hash."""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import identified, lookup_join, materialize, table, utf8_column, without, work_path

#: Buckets of an index; a table keeps the number it was made with. About 1 GB of digests a bucket at most.
BUCKETS = 64


def text_digests(docs: DataFrame, ids: list[str], text_col: str = "text") -> DataFrame:
    """ids and the SHA-256 of each text after lower-casing A-Z; a null text counts as empty."""
    n = len(ids)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            digests = [hashlib.sha256(t.lower()).digest() for t in utf8_column(batch, "_text")]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], pa.array(digests, pa.binary())], [*batch.schema.names[:n], "digest"])

    rows = docs.select(*ids, F.col(text_col).alias("_text"))
    kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:n])
    return rows.mapInArrow(kernel, f"{kinds}, digest binary")


class DigestIndex:
    """A table (digest, keeper, group_size) bucketed and sorted by digest: a row per text and batch, with the keeper in the first.

    Both sides of the anti-join are then laid out by digest: the index is read and summed up
    without a shuffle, and only the digests of new data move. Batches append; nothing is rewritten.
    """

    def __init__(self, spark: SparkSession, name: str, path: str | None = None, buckets: int = BUCKETS):
        self.spark, self.name, self.path, self.buckets = spark, name, path, buckets

    def exists(self) -> bool:
        return self.spark.catalog.tableExists(self.name)

    def rows(self) -> DataFrame:
        """One row per distinct text: its keeper and how often it came so far."""
        return self.spark.table(self.name).groupBy("digest").agg(F.max("keeper").alias("keeper"), F.sum("group_size").alias("group_size"))

    def fresh(self, groups: DataFrame) -> DataFrame:
        """What a batch's groups add: texts that the index lacks, and without a keeper the new copies of those it has."""
        if not self.exists():
            return groups
        known = self.spark.table(self.name).select("digest").distinct()
        unseen = groups.join(known, "digest", "left_anti")
        again = groups.join(known, "digest", "left_semi").withColumn("keeper", F.lit(None).cast(groups.schema["keeper"].dataType))
        return unseen.unionByName(again)

    def append(self, groups: DataFrame) -> None:
        """One file a bucket and batch, sorted by digest."""
        out = groups.repartition(self.buckets, "digest").write.format("parquet").bucketBy(self.buckets, "digest").sortBy("digest")
        (out.option("path", self.path) if self.path else out).mode("append").saveAsTable(self.name)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")


def exact_dedup(docs: DataFrame, index: DigestIndex, ids: list[str] | None = None, text_col: str = "text") -> DataFrame:
    """One row per document: ids, digest, keeper (struct of the ids that stay), group_size, kept.

    Within a batch the row with the largest ids stays (nulls are smallest). A text that the
    index knows from an earlier batch is dropped wholly, and its keeper is the index's.
    group_size counts all batches so far, this one too. Rows that share ids and text are all
    kept or all dropped: pass ids that tell rows apart (common.identified). Null and empty
    texts are one group; an empty table adds nothing; other columns don't matter.
    """
    ids = ids or ["doc_id"]
    digests = materialize(text_digests(docs, ids, text_col), "digests")
    groups = materialize(digests.groupBy("digest").agg(F.max(F.struct(*ids)).alias("keeper"), F.count("*").alias("group_size")), "groups")
    index.append(index.fresh(groups))
    known = groups.select("digest", F.col("group_size").alias("_batch")).join(index.rows(), "digest")
    found = lookup_join(digests, known, "digest", "_batch").drop("_batch")
    return found.withColumn("kept", F.struct(*ids).eqNullSafe(F.col("keeper")))


def new_index(spark: SparkSession) -> DigestIndex:
    """An empty index of its own name in the shared folder."""
    return DigestIndex(spark, f"digest_index_{uuid.uuid4().hex}", work_path(spark, "digest_index"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of equal texts, the row with the largest doc_id stays."""
    rows, ids = identified(docs)
    index = new_index(spark)
    dropped = materialize(exact_dedup(rows, index, ids).where("not kept").select(*ids), "equal_texts")
    index.drop()
    return without(rows, dropped, ids).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, ids = identified(table(spark, sf_dir, "documents"))
    index = new_index(spark)
    found = materialize(exact_dedup(rows, index, ids), "kept")
    index.drop()
    return found.select("doc_id", F.col("keeper.doc_id").alias("keep_id"), "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


SQL = """
WITH normalised AS (
  SELECT doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS text_sha256
  FROM documents)
SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
       doc_id = max(doc_id) OVER g AS kept, text_sha256
FROM normalised WINDOW g AS (PARTITION BY text_sha256)
"""
