"""Local support counts.

Inside a run an item is known by its number and a candidate by its items' numbers, so that
no text can be mistaken for another; names come back at the end. Labels, names joined by
'|', are for reading only.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ruleparley.functions.hypothesis import locally_frequent
from ruleparley.plans.durable import BROADCAST_ROWS, counted, durable
from ruleparley.spec import Threshold

SEP = "|"
#: Rows that the counting kernel looks at together, and hits that it gathers before adding up.
BLOCK_ROWS = 65_536
HITS = 4_000_000


def label_of(items: Column) -> Column:
    """Names of a set joined for reading; two sets can look alike if items contain the separator."""
    return F.array_join(items, SEP)


def key_of(coded: Column) -> Column:
    """Key of a set of numbered items (id, item)."""
    return F.array_join(F.transform(coded, lambda s: s["id"].cast("string")), SEP)


def names_of(coded: Column) -> Column:
    return F.transform(coded, lambda s: s["item"])


def numbered(items: DataFrame) -> DataFrame:
    """(item, id) of distinct items: ids are dense and in the items' order. Few items are sorted by one task; of many only the rows per partition come to the driver."""
    spark = items.sparkSession
    distinct, n = counted(items.select("item").distinct())
    if n <= BROADCAST_ROWS:
        return distinct.coalesce(1).sortWithinPartitions("item").select("item", F.monotonically_increasing_id().cast("int").alias("id"))
    sorted_rows = distinct.repartitionByRange("item").sortWithinPartitions("item")
    placed = durable(sorted_rows.withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", 33)
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("n")).orderBy("_part").collect()
    starts = [(int(r["_part"]), sum(int(s["n"]) for s in sizes[:i])) for i, r in enumerate(sizes)]
    offsets = spark.createDataFrame(starts, "_part bigint, _start bigint")
    inside = F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    rows = placed.withColumn("_part", part).join(F.broadcast(offsets), "_part")
    return rows.select("item", (F.col("_start") + inside).cast("int").alias("id"))


def places(items: DataFrame, few: list[str]) -> list[int]:
    """How many of the distinct items (item) come before each of a sorted few of them, in the items' order: their ids without numbering all."""
    shared = items.sparkSession.sparkContext.broadcast([x.encode() for x in few])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = shared.value
        before = np.zeros(len(keys) + 1, np.int64)
        for batch in batches:
            at = [bisect_right(keys, x) for x in batch.column(0).to_pylist()]
            before += np.bincount(np.array(at, np.int64), minlength=len(before))
        hit = np.flatnonzero(before)
        yield pa.RecordBatch.from_arrays([pa.array(hit, pa.int64()), pa.array(before[hit], pa.int64())], ["at", "n"])

    rows = items.select(F.col("item").cast("binary").alias("item")).mapInArrow(kernel, "at bigint, n bigint").groupBy("at").agg(F.sum("n").alias("n"))
    before = np.zeros(len(few) + 1, np.int64)
    for r in rows.collect():
        before[r["at"]] = r["n"]
    return np.cumsum(before)[: len(few)].tolist()


def split_baskets(tx: DataFrame, items: list[str], kept: list[int]) -> DataFrame:
    """(cell, ids, x) of tx (cell, items) in one scan, an id being a place among ``items``.

    A row without x is a basket, with those ids that are ``kept``. A row with x has the hits of
    all items in a task's baskets of a cell, ids as steps from one to the next: small
    numbers, which take about a byte where they are written.
    """
    shared = tx.sparkSession.sparkContext.broadcast((items, kept))
    schema = "cell bigint, ids array<int>, x array<int>"

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, of = shared.value
        stays = np.zeros(len(names), bool)
        stays[of] = True
        cells: dict[int, int] = {}
        parts: list[np.ndarray] = []
        held = 0

        def record(cell: np.ndarray, sizes: np.ndarray, ids: np.ndarray, x: np.ndarray | None) -> pa.RecordBatch:
            at = pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32())
            lists = [pa.ListArray.from_arrays(at, pa.array(v, pa.int32())) if v is not None else pa.nulls(len(cell), pa.list_(pa.int32())) for v in (ids, x)]
            return pa.RecordBatch.from_arrays([pa.array(cell, pa.int64()), *lists], ["cell", "ids", "x"])

        def sums() -> pa.RecordBatch:
            nonlocal held
            keys, x = np.unique(np.concatenate(parts or [np.empty(0, np.int64)]), return_counts=True)
            parts.clear()
            held = 0
            at, ids = np.divmod(keys, max(1, len(names)))
            some, first, sizes = np.unique(at, return_index=True, return_counts=True)
            steps = np.diff(ids, prepend=0)
            steps[first] = ids[first]
            return record(np.array(list(cells), np.int64)[some], sizes, steps, x)

        for batch in batches:
            cell, lists = batch.column(0).to_numpy(), batch.column(1)
            values = lists.flatten()
            codes = pc.index_in(values, value_set=pa.array(names, values.type)).fill_null(-1).to_numpy()
            owner = np.repeat(np.arange(len(cell)), np.diff(lists.offsets.to_numpy()))[codes >= 0]
            codes = codes[codes >= 0].astype(np.int64)
            place = np.array([cells.setdefault(c, len(cells)) for c in cell.tolist()], np.int64)
            parts.append(place[owner] * len(names) + codes)
            held += len(codes)
            stay = stays[codes]
            yield record(cell, np.bincount(owner[stay], minlength=len(cell)), codes[stay], None)
            if held > HITS:
                yield sums()
        yield sums()

    return tx.select("cell", "items").mapInArrow(kernel, schema)


def add_up(split: DataFrame, cands: list[str]) -> DataFrame:
    """(cell, cand, x) from the rows with x of split_baskets; ``cands``: the ids' keys."""
    shared = split.sparkSession.sparkContext.broadcast(cands)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = shared.value
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for cell, steps, x in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                sums.setdefault(cell, np.zeros(len(keys), np.int64))[np.cumsum(steps.values.to_numpy())] += x.values.to_numpy()
        for cell, x in sums.items():
            hit = np.flatnonzero(x)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(hit), cell), pa.int64()), pa.array([keys[k] for k in hit.tolist()], pa.string()), pa.array(x[hit])], ["cell", "cand", "x"])

    return split.where(F.col("x").isNotNull()).repartition("cell").mapInArrow(kernel, "cell bigint, cand string, x bigint")


def singletons(tx: DataFrame) -> DataFrame:
    """(site, cand, x) of every item: each basket's items are distinct, so a count is a sum of ones, added up before the shuffle."""
    return tx.select("site", F.explode("items").alias("cand")).groupBy("site", "cand").agg(F.count("*").alias("x"))


def count_sql(tx: DataFrame, cands: DataFrame) -> DataFrame:
    """Built-in form: a basket's items meet the candidates' items; a candidate is in if all were met."""
    wanted = cands.select("cand", F.size("items").alias("k"), F.explode("items").alias("item"))
    rows = tx.select("site", "items", F.monotonically_increasing_id().alias("_row")).select("site", "_row", F.explode("items").alias("item"))
    held = rows.join(wanted, "item").groupBy("_row", "site", "cand", "k").agg(F.count("*").alias("met")).where(F.col("met") == F.col("k"))
    return held.groupBy("site", "cand").agg(F.count("*").alias("x"))


def count_arrow(tx: DataFrame, cands: DataFrame) -> DataFrame:
    """Kernel form: rows of a block are intersected along the sorted candidates, shared prefixes once.

    What a task keeps grows with the hits it has met, not with sites times candidates; it
    sends sums of hits per (site, candidate). The candidates go to every task; their number
    is checked by the caller.
    """
    rows = sorted((tuple(r["items"]), r["cand"]) for r in cands.select("items", "cand").collect())
    shared = tx.sparkSession.sparkContext.broadcast(rows)
    schema = "site string, cand string, x bigint"

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted = shared.value
        items = {item: i for i, item in enumerate(sorted({x for c, _ in wanted for x in c}))}
        names: dict[str, int] = {}
        parts: list[np.ndarray] = []
        held, waiting, n_waiting = 0, [], 0

        def sums() -> pa.RecordBatch:
            nonlocal held
            keys, x = np.unique(np.concatenate(parts or [np.empty(0, np.int64)]), return_counts=True)
            parts.clear()
            held = 0
            by = list(names)
            site = pa.array([by[k] for k in (keys // max(1, len(wanted))).tolist()], pa.string())
            cand = pa.array([wanted[k][1] for k in (keys % max(1, len(wanted))).tolist()], pa.string())
            return pa.RecordBatch.from_arrays([site, cand, pa.array(x.astype(np.int64), pa.int64())], ["site", "cand", "x"])

        def block() -> None:
            nonlocal held, waiting, n_waiting
            site = np.array([names.setdefault(s, len(names)) for b in waiting for s in b.column(0).to_pylist()], np.int64)
            sizes = np.concatenate([np.diff(b.column(1).offsets.to_numpy()) for b in waiting])
            codes = np.array([items.get(v, -1) for b in waiting for v in b.column(1).flatten().to_pylist()], np.int64)
            owner = np.repeat(np.arange(len(site)), sizes)[codes >= 0]
            codes = codes[codes >= 0]
            by = np.argsort(codes, kind="stable")
            cuts = np.searchsorted(codes[by], np.arange(len(items) + 1))
            rows_with = owner[by]
            waiting, n_waiting = [], 0
            path: list[tuple[str, np.ndarray, np.ndarray | None]] = []
            for i, (cand, _) in enumerate(wanted):
                keep = 0
                while keep < min(len(path), len(cand)) and path[keep][0] == cand[keep]:
                    keep += 1
                del path[keep:]
                for item in cand[keep:]:
                    mine = rows_with[cuts[items[item]] : cuts[items[item] + 1]]
                    if path:
                        above = path[-1][2]
                        if above is None:
                            above = np.zeros(len(site), bool)
                            above[path[-1][1]] = True
                            path[-1] = (*path[-1][:2], above)
                        mine = mine[above[mine]]
                    path.append((item, mine, None))
                hits = path[-1][1]
                if len(hits):
                    parts.append(site[hits] * len(wanted) + i)
                    held += len(hits)

        for batch in batches:
            if batch.num_rows:
                waiting.append(batch)
                n_waiting += batch.num_rows
            if n_waiting >= BLOCK_ROWS:
                block()
                if held > HITS:
                    yield sums()
        if waiting:
            block()
        yield sums()

    return tx.select(F.col("site").cast("string").alias("site"), "items").mapInArrow(kernel, schema).groupBy("site", "cand").agg(F.sum("x").alias("x"))


def local_support(tx: DataFrame, cands: DataFrame, engine: str = "arrow", rows: int | None = None) -> DataFrame:
    """(site, cand, x) with x > 0 for candidates (cand, items: names). engine: arrow or sql; the same rows.

    A site may span many tasks (a giant one is split like any other data); its counts are
    summed before anybody negotiates. Too many candidates for a task go the SQL way.
    """
    if engine == "sql" or (cands.count() if rows is None else rows) > BROADCAST_ROWS:
        return count_sql(tx, cands)
    return count_arrow(tx, cands)


def activate(local: DataFrame, t: Threshold) -> DataFrame:
    """Candidates (cand) that some site finds frequent: while nobody spoke, nobody else objects."""
    return local.where(locally_frequent(F.col("x"), F.col("d"), t)).select("cand").distinct()


def zero_objectors(board: DataFrame, local: DataFrame, sites: DataFrame, t: Threshold, total: int) -> DataFrame:
    """(site, cand, x = 0, d) of sites without any occurrence, made just for candidates on which they object.

    Such a site expects nobody silent to add anything, so all of them object, alike, where the
    public counts look frequent but do not reach the threshold by themselves.
    """
    doubtful = board.where((F.col("excess") >= 0) & (F.col("excess") < F.lit(t.num) * (F.lit(total) - F.col("d_g")))).select("cand")
    pairs = doubtful.join(sites.select("site", "d"))
    return pairs.join(local.select("site", "cand"), ["site", "cand"], "left_anti").select("site", "cand", F.lit(0).cast("long").alias("x"), "d")
