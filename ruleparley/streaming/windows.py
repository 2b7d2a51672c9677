"""Streams: baskets of closed windows are negotiated window by window; messages may come late, twice and out of order."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ruleparley.operators.miner import mine
from ruleparley.spec import MiningSpec


def windowed_baskets(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "1 day", sites: int = 8) -> DataFrame:
    """(window, user_id, site, items) per user and window of events (user_id, ts, event_type); rows older than the watermark are dropped."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", late) if rows.isStreaming else rows
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    baskets = rows.groupBy(window.alias("window"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return baskets.withColumn("site", F.pmod("user_id", F.lit(sites)).cast("string"))


def session_baskets(events: DataFrame, gap: str = "30 minutes", late: str = "1 day", sites: int = 8) -> DataFrame:
    """The same with a basket a session of a user."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", late) if rows.isStreaming else rows
    baskets = rows.groupBy(F.session_window("ts", gap).alias("window"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return baskets.withColumn("site", F.pmod("user_id", F.lit(sites)).cast("string"))


def windowed_counts(events: DataFrame, length: str = "1 day", late: str = "1 day", sites: int = 8) -> DataFrame:
    """(window, site, item, x): occurrences of items, counted as they come and emitted again when late rows change them."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    rows = rows.withWatermark("ts", late) if rows.isStreaming else rows
    site = F.pmod("user_id", F.lit(sites)).cast("string")
    return rows.groupBy(F.window("ts", length).alias("window"), site.alias("site"), F.col("event_type").alias("item")).agg(F.count("*").alias("x"))


def negotiate_batch(spec: MiningSpec, path: str, method: str = "negotiated"):
    """For foreachBatch: mine a batch of closed windows and write its rules under the batch's number, so that a repeated batch replaces itself."""

    def each(batch: DataFrame, batch_id: int) -> None:
        if batch.isEmpty():
            return
        found = mine(batch.select("site", "items"), spec, method)
        found.itemsets.write.mode("overwrite").parquet(f"{path}/itemsets/batch={batch_id}")
        found.rules.write.mode("overwrite").parquet(f"{path}/rules/batch={batch_id}")
        found.ledger.write.mode("overwrite").parquet(f"{path}/ledger/batch={batch_id}")

    return each


def start(events: DataFrame, spec: MiningSpec, path: str, checkpoint: str, **window) -> StreamingQuery:
    """Mine each closed window of an event stream."""
    writer = windowed_baskets(events, **window).writeStream.outputMode("append").option("checkpointLocation", checkpoint)
    return writer.trigger(availableNow=True).foreachBatch(negotiate_batch(spec, path)).start()


BOARD = "cand string, s bigint, d_g bigint, n_g int, frequent boolean"


def message_state(messages: DataFrame, num: int, den: int) -> DataFrame:
    """The board kept as messages (cand, site, x, d) arrive in any order, repeated ones once: state per candidate."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        s, d_g, spoken = state.get if state.exists else (0, 0, [])
        heard = set(spoken)
        for frame in frames:
            for site, x, d in zip(frame["site"], frame["x"], frame["d"], strict=True):
                if site not in heard:
                    heard.add(site)
                    s, d_g = s + int(x), d_g + int(d)
        state.update((s, d_g, sorted(heard)))
        yield pd.DataFrame([(key[0], s, d_g, len(heard), den * s >= num * d_g)], columns=["cand", "s", "d_g", "n_g", "frequent"])

    state = "s bigint, d_g bigint, spoken array<string>"
    return messages.groupBy("cand").applyInPandasWithState(update, BOARD, state, "update", GroupStateTimeout.NoTimeout)


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """events as a file stream with the table's own schema."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
