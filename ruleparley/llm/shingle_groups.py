"""Near-duplicates of word-shingle sets: SimHash links first, then exact Jaccard similarity for what no grid of fingerprints can bridge.

A fingerprint grid finds the groups of close copies; each of its links is verified by the
sets themselves. Sets of similarity 0.8 may differ in a dozen bits of their fingerprints,
beyond any grid, so a prefix join completes the links between what is still apart.
Candidate pairs are thinned out by a lower bound of the sets' difference before any set moves.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ruleparley.llm.common import identified, lookup_join, materialize, sized_join, utf8_column, without
from ruleparley.llm.components import component_roots
from ruleparley.llm.simhash_near_dedup import RADIUS, bits_of, grid_links

SHINGLE = 5
#: Least similarity, as a fraction.
NUM, DEN = 4, 5
SEED = 42
#: Counters of the order of shingles; any order gives the same groups, this one puts common shingles last.
COUNTERS = 1 << 18
#: Rows of a cell that are compared in one block; larger cells are cut into pairs of chunks.
CELL_ROWS = 4096


def shingles(text: bytes, k: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the lower-cased k-word shingles; fewer words (or none) are one shingle."""
    digest = xxhash.xxh64_intdigest
    words = text.lower().split()
    if len(words) < k:
        return np.array([digest(b" ".join(words), SEED)], np.uint64)
    codes = np.fromiter((digest(w, SEED) for w in words), np.uint64, len(words))
    n = len(words) - k + 1
    out = codes[:n].copy()
    for i in range(1, k):
        out = out * np.uint64(0x9E3779B97F4A7C15) + codes[i : i + n]
    out ^= out >> np.uint64(32)
    out *= np.uint64(0xD6E8FEB86659FD93)
    out ^= out >> np.uint64(32)
    return np.unique(out)


def set_key(hashes: np.ndarray) -> int:
    """64-bit key of a shingle set."""
    return xxhash.xxh64_intdigest(hashes.tobytes()) - (1 << 63)


def similar(a: np.ndarray, b: np.ndarray) -> bool:
    common = len(np.intersect1d(a, b, assume_unique=True))
    return DEN * common >= NUM * (len(a) + len(b) - common)


def sketch(hashes: np.ndarray) -> bytes:
    """Parities of the set's numbers per remainder modulo a power of two of at least their number: an eighth of a byte a shingle."""
    bits = max(64, 1 << (len(hashes) - 1).bit_length())
    odd = np.bincount((hashes & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def may_be_similar(x: bytes, y: bytes, sizes: int) -> bool:
    """Whether two sketches allow sets of these sizes (summed) to be similar: remainders of unequal parity hold a shingle that the other set lacks.

    The longer sketch is folded to the shorter one's remainders.
    """
    if len(x) > len(y):
        x, y = y, x
    wide = int.from_bytes(y, "little")
    n = len(y)
    while n > len(x):
        n //= 2
        wide = (wide >> (8 * n)) ^ (wide & ((1 << (8 * n)) - 1))
    return (NUM + DEN) * (wide ^ int.from_bytes(x, "little")).bit_count() <= (DEN - NUM) * sizes


def set_keys(docs: DataFrame, ids: list[str], text_col: str, k: int) -> DataFrame:
    """ids; key, size, SimHash fingerprint and sketch of each text's shingle set."""
    n = len(ids)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingles(t, k) for t in utf8_column(batch, "_text")]
            cols = [pa.array([set_key(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array([bits_of(s) for s in sets], pa.int64()), pa.array([sketch(s) for s in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *cols], [*batch.schema.names[:n], "key", "size", "fp", "sketch"])

    rows = docs.select(*ids, F.col(text_col).alias("_text"))
    kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:n])
    return rows.mapInArrow(kernel, f"{kinds}, key bigint, size bigint, fp bigint, sketch binary")


def counter(hashes: np.ndarray) -> np.ndarray:
    return (hashes % np.uint64(COUNTERS)).astype(np.int64)


def counters(texts: DataFrame, k: int) -> np.ndarray:
    """In how many sets the shingles of each counter are: a table of fixed size."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COUNTERS, np.int64)
        for batch in batches:
            for text in utf8_column(batch, "_text"):
                np.add.at(total, counter(shingles(text, k)), 1)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["at", "c"])

    out = np.zeros(COUNTERS, np.int64)
    found = texts.select("_text").mapInArrow(kernel, "at bigint, c bigint").groupBy("at").agg(F.sum("c").alias("c")).toArrow()
    out[found.column("at").to_numpy()] = found.column("c").to_numpy()
    return out


def prefixes(texts: DataFrame, k: int, counts: np.ndarray) -> DataFrame:
    """(cell, key, size, pos): the first shingles of each set, rare ones first, as many as similar sets must share one of.

    Similar sets of x and y shingles have at least NUM/DEN * max(x, y) in common, so the
    first common one is among the first x - ceil(NUM/DEN * x) + 1 of either.
    """
    shared = texts.sparkSession.sparkContext.broadcast(counts)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = shared.value
        for batch in batches:
            parts: list[tuple] = []
            rows = 0
            for text in utf8_column(batch, "_text"):
                hashes = shingles(text, k)
                size = len(hashes)
                n = size + (-NUM * size) // DEN + 1
                first = hashes[np.lexsort((hashes, order[counter(hashes)]))[:n]]
                parts.append((first.view(np.int64), np.full(n, set_key(hashes)), np.full(n, size), np.arange(n)))
                rows += n
                if rows > 100_000:
                    yield out(parts)
                    parts, rows = [], 0
            if parts:
                yield out(parts)

    def out(parts):
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(np.int64)) for c in zip(*parts, strict=True)], ["cell", "key", "size", "pos"])

    return texts.select("_text").mapInArrow(kernel, "cell bigint, key bigint, size bigint, pos bigint")


def bounded_cells(rows: DataFrame, cell_rows: int) -> DataFrame:
    """rows with cells of over ``cell_rows`` rows dealt in chunks, each pair of chunks a cell of its own: every pair of rows still meets."""
    large = materialize(rows.groupBy("cell").agg(F.count("*").alias("in_cell")).where(F.col("in_cell") > cell_rows), "large_cells")
    if large.isEmpty():
        return rows
    sized = lookup_join(rows, large, "cell", "in_cell").withColumn("chunks", F.coalesce(F.ceil(F.col("in_cell") / F.lit(max(1, cell_rows // 2))).cast("int"), F.lit(1)))
    dealt = sized.withColumn("own", F.pmod(F.xxhash64(F.lit(7), "key"), F.col("chunks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    pair = F.xxhash64("cell", F.least("own", "other"), F.greatest("own", "other"))
    return dealt.withColumn("cell", F.when(F.col("chunks") == 1, F.col("cell")).otherwise(pair)).select(*rows.columns)


def apart_pairs(rows: DataFrame) -> DataFrame:
    """rows (cell, key, size, pos, root) -> pairs (a, b) in one cell, of different roots, that sizes and positions let be similar."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = tuple(np.empty(0, np.int64) for _ in range(5))

        def pairs(cell, key, size, pos, root):
            found, n = [], 0
            runs = np.diff(np.flatnonzero(np.concatenate(([True], cell[1:] != cell[:-1], [True]))))
            end = np.repeat(np.cumsum(runs), runs)
            for d in range(1, int(runs.max(initial=0))):
                i = np.flatnonzero(np.arange(d, len(cell) + d) < end)
                j = i + d
                most = np.minimum(size[i] - pos[i], size[j] - pos[j])
                near = (root[i] != root[j]) & ((NUM + DEN) * most >= NUM * (size[i] + size[j]))
                i, j = i[near], j[near]
                found.append(np.stack((np.minimum(key[i], key[j]), np.maximum(key[i], key[j]))))
                n += len(i)
                if n > 1_000_000:
                    yield out(found)
                    found, n = [], 0
            if n:
                yield out(found)

        def out(found):
            a, b = np.unique(np.concatenate(found, axis=1), axis=1)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

        for batch in batches:
            cols = tuple(np.concatenate((k, batch.column(i).to_numpy())) for i, k in enumerate(kept))
            if not len(cols[0]):
                continue
            last = int(np.searchsorted(cols[0], cols[0][-1]))
            kept = tuple(c[last:] for c in cols)
            if last:
                yield from pairs(*(c[:last] for c in cols))
        yield from pairs(*kept)

    ordered = rows.select("cell", "key", "size", "pos", "root").repartition("cell").sortWithinPartitions("cell")
    return ordered.mapInArrow(kernel, "a bigint, b bigint").distinct()


def possible(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """The pairs (a, b) of set keys that the sketches allow to be similar."""
    of = lambda c: classes.select(F.col("key").alias(c), F.col("size").alias(f"size_{c}"), F.col("sketch").alias(f"sketch_{c}"))
    joined = pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "sketch_a", "sketch_b", (F.col("size_a") + F.col("size_b")).alias("sizes"))

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y, sizes = (c.to_pylist() for c in batch.columns[2:])
            yield batch.select([0, 1]).filter(pa.array([may_be_similar(p, q, n) for p, q, n in zip(x, y, sizes, strict=True)], pa.bool_()))

    return joined.mapInArrow(check, "a bigint, b bigint")


def verified(pairs: DataFrame, docs: DataFrame, classes: DataFrame, text_col: str, k: int) -> DataFrame:
    """The pairs (a, b) of set keys whose sets are similar, by the sets themselves."""
    pairs = materialize(possible(pairs, classes), "candidates")
    needed = pairs.select(F.explode(F.array("a", "b")).alias("key")).distinct()
    ids = classes.schema["least"].dataType.names
    least = classes.join(needed, "key").select("key", *[F.col("least")[c].alias(f"_least_{c}") for c in ids])
    same = F.lit(True)
    for c in ids:
        same = same & docs[c].eqNullSafe(least[f"_least_{c}"])
    texts = docs.join(least, same).select("key", F.col(text_col).alias("_text"))

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hashes = [shingles(t, k).tobytes() for t in utf8_column(batch, "_text")]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(hashes, pa.binary())], ["key", "hashes"])

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (c.to_pylist() for c in batch.columns[2:])
            good = [similar(np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64)) for p, q in zip(x, y, strict=True)]
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    known = texts.mapInArrow(sets, "key bigint, hashes binary")
    of = lambda c: known.select(F.col("key").alias(c), F.col("hashes").alias(f"of_{c}"))
    joined = pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "of_a", "of_b")
    return materialize(joined.mapInArrow(check, "a bigint, b bigint"), "similar")


def fingerprint_pairs(classes: DataFrame, radius: int) -> DataFrame:
    """Pairs (a, b) of set keys that link all sets of equal fingerprints, and the groups that the grid links."""
    by_fp = materialize(classes.groupBy("fp").agg(F.min("key").alias("first"), F.count("*").alias("sets")), "by_fingerprint")
    equal = sized_join(classes.select("key", "fp"), by_fp, "fp", "sets").where("key <> first").select(F.col("first").alias("a"), F.col("key").alias("b"))
    links = grid_links(by_fp.select("fp"), by_fp.count(), radius=radius).distinct()
    ends = {c: by_fp.select(F.col("fp").alias(c), F.col("first").alias(f"first_{c}")) for c in "ab"}
    near = links.join(ends["a"], "a").join(ends["b"], "b").select(F.col("first_a").alias("a"), F.col("first_b").alias("b"))
    return equal.unionByName(near).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def apart(pairs: DataFrame, roots: DataFrame) -> DataFrame:
    """Pairs whose ends are not connected yet."""
    ends = {c: roots.select(F.col("node").alias(c), F.col("root").alias(f"root_{c}")) for c in "ab"}
    joined = pairs.join(ends["a"], "a", "left").join(ends["b"], "b", "left")
    return joined.where(~F.col("root_a").eqNullSafe(F.col("root_b")) | F.col("root_a").isNull()).select("a", "b")


def similar_groups(docs: DataFrame, ids: list[str] | None = None, text_col: str = "text", k: int = SHINGLE, cell_rows: int = CELL_ROWS, radius: int = RADIUS) -> DataFrame:
    """One row per document: ids, key, component (struct of the smallest ids that pairs of similarity NUM/DEN or more reach).

    Exact but for collisions of 64-bit hashes; null and wordless texts have one set, that of
    the empty shingle. First come the links of the fingerprint grid. Then sets that share a
    cell by a shingle of their prefixes: each meets its neighbour by size and the cell's hub,
    the set in which that shingle stands first, as it does in the original of many copies.
    Last come all pairs of a cell that are still in different components, so that a group of
    copies costs no square of its size.
    """
    ids = ids or ["doc_id"]
    rows = materialize(set_keys(docs, ids, text_col, k), "set_keys")
    facts = [F.any_value(c).alias(c) for c in ("size", "fp", "sketch")]
    classes = materialize(rows.groupBy("key").agg(F.min(F.struct(*ids)).alias("least"), F.count("*").alias("rows"), *facts), "classes")
    near = verified(fingerprint_pairs(classes, radius), docs, classes, text_col, k)
    roots = materialize(component_roots(near), "fingerprint_roots")

    repeated = lookup_join(rows.drop("size", "fp", "sketch"), classes.where("rows > 1").select("key", "rows", "least"), "key", "rows")
    repeated = repeated.where(F.col("least").isNotNull() & ~F.struct(*ids).eqNullSafe(F.col("least"))).select(*ids)
    texts = without(docs, materialize(repeated, "repeated"), ids).select(F.col(text_col).alias("_text"))
    cell = Window.partitionBy("cell")
    by_size = cell.orderBy("size", "key")
    met = prefixes(texts, k, counters(texts, k)).withColumn("n", F.count("*").over(cell)).where("n > 1")
    met = met.withColumns({
        "next": F.struct(F.lead("key").over(by_size).alias("key"), F.lead("size").over(by_size).alias("size")),
        "hub": F.min(F.struct("pos", "size", "key")).over(cell),
    })
    met = materialize(met, "cells")
    others = F.filter(F.array(F.struct("next.key", "next.size"), F.struct("hub.key", "hub.size")), lambda o: o["key"].isNotNull() & (o["key"] != F.col("key")))
    seen = met.select("key", "size", F.explode(others).alias("o")).where((F.col("size") * DEN >= F.col("o.size") * NUM) & (F.col("o.size") * DEN >= F.col("size") * NUM))
    tried = materialize(seen.select(F.least("key", "o.key").alias("a"), F.greatest("key", "o.key").alias("b")).distinct(), "tried")
    near = near.unionByName(verified(apart(tried, roots), docs, classes, text_col, k))

    roots = materialize(component_roots(near), "first_roots")
    rooted = met.select("cell", "key", "size", "pos").join(roots.withColumnRenamed("node", "key"), "key", "left").withColumn("root", F.coalesce("root", "key"))
    mixed = rooted.withColumn("lo", F.min("root").over(cell)).withColumn("hi", F.max("root").over(cell)).where("lo <> hi").drop("lo", "hi")
    mixed = materialize(mixed, "mixed_cells")
    rest = apart_pairs(bounded_cells(mixed, cell_rows)).join(tried, ["a", "b"], "left_anti")
    final = component_roots(near.unionByName(verified(rest, docs, classes, text_col, k))).withColumnRenamed("node", "key")
    linked = classes.join(final, "key", "left").withColumn("root", F.coalesce("root", "key"))
    least = linked.groupBy("root").agg(F.min("least").alias("component"), F.count("*").alias("classes"))
    whole = lookup_join(linked.select("key", "rows", "root"), least, "root", "classes")
    return lookup_join(rows.select(*ids, "key"), whole.select("key", "rows", "component"), "key", "rows").drop("rows")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each group that pairs of five-word shingle similarity 0.8 or more connect, the row with the smallest doc_id stays."""
    rows, ids = identified(docs)
    dropped = similar_groups(rows, ids).where(~F.struct(*ids).eqNullSafe(F.col("component"))).select(*ids)
    return without(rows, materialize(dropped, "near_copies"), ids).select(*docs.columns)
