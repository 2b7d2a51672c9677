"""SimHash near-duplicates: segment-popcount embedding, grid range-join, exact verification."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import lookup_join, materialize, table, utf8_column
from ruleparley.llm.components import component_roots

SHINGLE = 4
SEED = 42
RADIUS = 4
#: The embedding: 32 segments of two bits each, whose popcounts stand in the segments' own two bits.
SEGMENTS = 32
LOW = 0x5555555555555555
#: Chance that two unrelated segments have equal popcounts: 1/16 + 4/16 + 1/16.
MATCH = 0.375
#: Rows of one grid cell that are compared in one block; larger cells are cut into pairs of chunks.
CELL_ROWS = 4096


def bits_of(hashes: np.ndarray) -> int:
    """64-bit SimHash of hashes: a bit is 1 if set in over half of them."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 8192):
        ones += np.unpackbits(hashes[at : at + 8192].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes)).tobytes(), "big", signed=True)


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """SimHash of a UTF-8 text's shingles of so many words, repeats included; fewer words are one shingle, none give 0."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = max(1, len(words) - shingle + 1)
    starts = np.concatenate(([0], ends[:-1] + 1))[:n].tolist()
    stops = ends[-n:].tolist()
    digest = xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, stops, strict=True)), np.uint64, n)
    return bits_of(hashes)


def fingerprints(docs: DataFrame, ids: list[str], text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """ids and fp (bigint, the 64 bits as a signed number); null and wordless texts have 0."""
    n = len(ids)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = [fingerprint(t, shingle) for t in utf8_column(batch, "_text")]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], pa.array(fps, pa.int64())], [*batch.schema.names[:n], "fp"])

    rows = docs.select(*ids, F.col(text_col).alias("_text"))
    kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:n])
    return rows.mapInArrow(kernel, f"{kinds}, fp bigint")


def embed(fp: F.Column) -> F.Column:
    """Popcounts of the 32 segments, packed two bits each: the sum of both bits, with its carry."""
    one, two = fp.bitwiseAND(F.lit(LOW)), F.shiftrightunsigned(fp, 1).bitwiseAND(F.lit(LOW))
    return one.bitwiseXOR(two).bitwiseOR(F.shiftleft(one.bitwiseAND(two), 1))


def grid_masks(n: int, bands: int | None = None, radius: int = RADIUS) -> list[int]:
    """Projections of the grid: bit masks that choose whole bands of segments.

    A Manhattan distance of at most ``radius`` touches as many bands at most, so two linked
    fingerprints share a cell in some projection onto all but ``radius`` of the bands. More bands make finer
    cells and more projections: their number follows from the expected rows of a cell.
    """
    if bands is None:
        bands = next((b for b in range(radius + 2, radius + 8) if n * MATCH ** (SEGMENTS * (b - radius) / b) <= 64), radius + 8)
    edges = [round(i * SEGMENTS / bands) for i in range(bands + 1)]
    band = [sum(3 << (2 * s) for s in range(edges[i], edges[i + 1])) for i in range(bands)]
    return [sum(band[i] for i in chosen) for chosen in combinations(range(bands), bands - radius)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def manhattan(x: np.ndarray) -> np.ndarray:
    """Manhattan distances from the bitwise differences of packed popcounts (0, 1, 2; 1 against 2 differs in both bits)."""
    low = x & np.uint64(LOW)
    return np.bitwise_count(low).astype(np.int16) + 2 * np.bitwise_count((x >> np.uint64(1)) & np.uint64(LOW) & ~low).astype(np.int16)


def forest(cells: np.ndarray, fps: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Links between the fingerprints of each run of equal cells, at most one a row: (row's, its root's)."""
    n = len(fps)
    counts = (fps & np.uint64(LOW)) + ((fps >> np.uint64(1)) & np.uint64(LOW))
    root = np.arange(n)
    cuts = np.flatnonzero(np.concatenate(([True], cells[1:] != cells[:-1])))
    sizes = np.diff(np.concatenate((cuts, [n])))

    def unite(i: np.ndarray, j: np.ndarray) -> None:
        near = manhattan(counts[i] ^ counts[j]) <= radius
        i, j = i[near], j[near]
        near = np.bitwise_count(fps[i] ^ fps[j]) <= radius
        i, j = i[near], j[near]
        while len(i):
            a, b = root[i], root[j]
            apart = a != b
            if not apart.any():
                break
            i, j, a, b = i[apart], j[apart], a[apart], b[apart]
            np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
            while not np.array_equal(root, up := root[root]):
                root[:] = up

    small = np.repeat(sizes <= 64, sizes)
    for d in range(1, int(sizes[sizes <= 64].max(initial=1))):
        i = np.flatnonzero(small[:-d] & (cells[:-d] == cells[d:]))
        if len(i):
            unite(i, i + d)
    for at, size in zip(cuts[sizes > 64].tolist(), sizes[sizes > 64].tolist(), strict=True):
        for d in range(1, size):
            i = np.arange(at, at + size - d)
            unite(i, i + d)
    moved = np.flatnonzero(root != np.arange(n))
    return fps[moved], fps[root[moved]]


def links_in_cells(rows: DataFrame, radius: int = RADIUS) -> DataFrame:
    """rows (cell, fp), a cell's together and sorted -> links (a, b) that span each cell's components."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = (np.empty(0, np.int64), np.empty(0, np.int64))

        def out(cells, fps):
            a, b = forest(cells, fps.view(np.uint64), radius)
            return pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)) for x in (a, b)], ["a", "b"])

        for batch in batches:
            cells, fps = (np.concatenate((k, batch.column(i).to_numpy())) for i, k in enumerate(kept))
            if not len(cells):
                continue
            last = int(np.searchsorted(cells, cells[-1]))
            kept = cells[last:], fps[last:]
            if last:
                yield out(cells[:last], fps[:last])
        if len(kept[0]):
            yield out(*kept)

    return rows.repartition("cell").sortWithinPartitions("cell").mapInArrow(kernel, "a bigint, b bigint")


def grid_links(fps: DataFrame, n: int, bands: int | None = None, cell_rows: int = CELL_ROWS, radius: int = RADIUS) -> DataFrame:
    """Links (a, b) that connect just what pairs of distinct fps within the radius connect.

    A cell of more than ``cell_rows`` rows is dealt in chunks, and each pair of chunks is a
    cell of its own: every pair is still compared, in bounded tasks.
    """
    cells = F.array(*[F.xxhash64(F.lit(k), F.col("e").bitwiseAND(F.lit(signed(m)))) for k, m in enumerate(grid_masks(n, bands, radius))])
    rows = fps.select("fp", embed(F.col("fp")).alias("e")).select("fp", F.explode(cells).alias("cell"))
    large = materialize(rows.groupBy("cell").agg(F.count("*").alias("size")).where(F.col("size") > cell_rows), "large_cells")
    if not large.isEmpty():
        chunks = F.ceil(F.col("size") / F.lit(cell_rows // 2)).cast("int")
        own = F.pmod(F.xxhash64(F.lit(7), "fp"), F.col("chunks")).cast("int")
        sized = lookup_join(rows, large, "cell", "size").withColumn("chunks", F.coalesce(chunks, F.lit(1))).withColumn("own", own)
        other = F.explode(F.sequence(F.lit(0), F.col("chunks") - 1))
        paired = sized.select("fp", "cell", "chunks", "own", other.alias("other"))
        pair = F.xxhash64("cell", F.least("own", "other"), F.greatest("own", "other"))
        rows = paired.select("fp", F.when(F.col("chunks") == 1, F.col("cell")).otherwise(pair).alias("cell"))
    return links_in_cells(rows.select("cell", "fp"), radius)


def near_groups(
    docs: DataFrame, ids: list[str] | None = None, text_col: str = "text", bands: int | None = None, cell_rows: int = CELL_ROWS, shingle: int = SHINGLE, radius: int = RADIUS
) -> DataFrame:
    """One row per document: ids, fp, component (struct of the smallest ids that links of at most ``radius`` bits reach).

    Equal fingerprints are one class, represented once, so copies cost nothing further.
    Null, empty and wordless texts share fingerprint zero and link like any other; a text
    of under four words is one shingle; nulls among ids sort first; an empty table gives none.
    """
    ids = ids or ["doc_id"]
    rows = materialize(fingerprints(docs, ids, text_col, shingle), "fingerprints")
    classes = materialize(rows.groupBy("fp").agg(F.min(F.struct(*ids)).alias("least"), F.count("*").alias("size")), "classes")
    roots = component_roots(grid_links(classes.select("fp"), classes.count(), bands, cell_rows, radius))
    linked = classes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = linked.groupBy("root").agg(F.min("least").alias("component"), F.count("*").alias("classes"))
    whole = lookup_join(linked.select("fp", "size", "root"), least, "root", "classes")
    return lookup_join(rows, whole.select("fp", "size", "component"), "fp", "size").drop("size")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_groups(table(spark, sf_dir, "documents"))
    bits = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return found.select("doc_id", bits.alias("fingerprint"), F.col("component.doc_id").alias("component_id"))
