"""Language-model scoring by a weighted backoff automaton whose n-grams are counted, kept and looked up distributed.

Every n-gram of every learning text counts, at any size of the corpus; nothing that grows
with it is broadcast or sent to the driver. Texts are worked on in chunks. A chunk sends
the sorted distinct keys of its n-grams with its own counts to the buckets of the key
space; a bucket adds up all chunks and answers each with the totals of just the keys it
sent, in their order. From these a chunk builds the part of the automaton that its texts
can reach and walks them.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import materialize, table, utf8_column, work_path

FOLDS, FOLD = 7, 2
ORDER = 3
#: Strength of a state's prior: its shorter state's distribution counts like so many words seen after it.
PRIOR = 20.0
#: Bytes of text that a chunk gathers and that a bucket's keys stem from, about; they bound a task's memory (30 times as much).
CHUNK_BYTES = 6 << 20
BUCKET_BYTES = 8 << 20
#: Bytes of text whose words are hashed at once.
BLOCK_BYTES = 1 << 20

BLANKS = re.compile(rb"[\x20\x09-\x0D]")
STEP = 0x9E3779B97F4A7C15


def held_out(id_col: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(id_col.cast("string").cast("binary")), F.lit(FOLDS)) == FOLD, F.lit(False))


def mixed(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64-bit numbers."""
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def tagged(x: np.ndarray, n: int) -> np.ndarray:
    """Keys whose first two bits tell the length (0: START, which no text contains; 3: 3 or more); a word has 62 bits of hash, longer n-grams 54."""
    x = (x >> np.uint64(2)) | np.uint64(min(n, 3) << 62)
    return x & ~np.uint64(255) if n > 1 else x


START, END = (tagged(mixed(np.array([v], np.uint64)), n) for v, n in ((1, 0), (2, 1)))


class WordKeys:
    """Keys of words: each a polynomial over random numbers of its bytes, of whole blocks of text at once."""

    def __init__(self):
        self.blank = np.zeros(256, bool)
        self.blank[[9, 10, 11, 12, 13, 32]] = True
        self.number = np.random.default_rng(7).integers(0, 1 << 64, 256, np.uint64)
        self.up = self.down = np.empty(0, np.uint64)

    def powers(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """n powers of STEP and of its inverse modulo 2**64, made once."""
        if n > len(self.up):
            both = []
            for base in (STEP, pow(STEP, -1, 1 << 64)):
                x = np.full(n, base, np.uint64)
                x[0] = 1
                both.append(np.multiply.accumulate(x))
            self.up, self.down = both
        return self.up, self.down

    def words(self, data: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Keys and offsets of the words of lower-cased data."""
        keys, offsets = [np.empty(0, np.uint64)], [np.empty(0, np.int64)]
        at = 0
        while at < len(data):
            stop = min(len(data), at + BLOCK_BYTES)
            if stop < len(data):
                gap = BLANKS.search(data, stop)
                stop = gap.start() if gap else len(data)
            part = np.frombuffer(data, np.uint8, stop - at, at)
            blank = np.concatenate(([True], self.blank[part], [True]))
            edges = np.flatnonzero(blank[1:] != blank[:-1])
            first, last = edges[0::2], edges[1::2]
            up, down = self.powers(1 << max(20, int(len(part)).bit_length()))
            sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(self.number[part] * up[: len(part)], dtype=np.uint64)))
            keys.append(tagged(mixed((sums[last] - sums[first]) * down[first]), 1))
            offsets.append(first + at)
            at = stop
        return np.concatenate(keys), np.concatenate(offsets)

    def sequences(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Keys of all texts, each between START and END, one after another; and where each starts, with the end of all."""
        lowered = [t.lower() for t in texts]
        keys, offsets = self.words(b"\n".join(lowered))
        at = np.cumsum([0, *(len(t) + 1 for t in lowered)])[:-1]
        cuts = np.append(np.searchsorted(offsets, at), len(keys))
        turn = np.arange(len(texts))
        starts = np.append(cuts[:-1] + 2 * turn, len(keys) + 2 * len(texts))
        out = np.empty(len(keys) + 2 * len(texts), np.uint64)
        out[np.arange(len(keys)) + 2 * np.repeat(turn, np.diff(cuts)) + 1] = keys
        out[starts[:-1]] = START
        out[starts[1:] - 1] = END
        return out, starts


def ngrams(keys: np.ndarray, starts: np.ndarray, order: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For n = 1..order: the keys of the n-grams that end at each place, and whether there is one (texts do not run into each other)."""
    inside = np.ones(len(keys), bool)
    inside[starts[:-1]] = False
    out = [(keys, np.ones(len(keys), bool))]
    for n in range(2, order + 1):
        before, there = out[-1]
        gram, valid = np.zeros_like(keys), np.zeros(len(keys), bool)
        gram[1:] = tagged(mixed(before[:-1] * np.uint64(STEP) + keys[1:]), n)
        valid[1:] = there[:-1] & inside[1:]
        out.append((gram, valid))
    return out


def packed(x: np.ndarray, ascending: bool = False) -> bytes:
    """Numbers as compressed byte planes; ascending ones by their differences."""
    x = x.astype(np.uint64)
    if ascending:
        x = np.diff(x, prepend=np.uint64(0))
    planes = np.ascontiguousarray(x.view(np.uint8).reshape(-1, 8).T).tobytes()
    return len(x).to_bytes(4, "little") + pa.compress(planes, "zstd", asbytes=True)


def unpacked(data: bytes, ascending: bool = False) -> np.ndarray:
    n = int.from_bytes(data[:4], "little")
    planes = np.frombuffer(pa.decompress(data[4:], 8 * n, "zstd", asbytes=True), np.uint8).reshape(8, n)
    x = np.ascontiguousarray(planes.T).view(np.uint64).ravel()
    return np.cumsum(x, dtype=np.uint64) if ascending else x


def runs(ordered: np.ndarray) -> np.ndarray:
    """Where the runs of equal numbers start."""
    return np.flatnonzero(np.concatenate((np.ones(min(1, len(ordered)), bool), ordered[1:] != ordered[:-1])))


PART = "bucket int, chunk bigint, path string, at bigint, size bigint, tokens bigint, keys binary, counts binary"
ANSWER = "bucket int, chunk bigint, path string, at bigint, size bigint, tokens bigint, vocabulary bigint, totals binary"


def rows_of(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "bigint": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    fields = [c.split() for c in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(zip(*rows, strict=True), fields, strict=True)], [n for n, _ in fields])


def asked(docs: DataFrame, folder: str, order: int, bits: int, chunk_bytes: int) -> DataFrame:
    """docs (_id, _text, _learn) -> PART rows: a chunk's distinct n-grams of a bucket, with its own counts if it is learnt from.

    The chunks' texts go to files of the shared folder, one a task attempt, for the walk.
    """

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        place, base = fs.FileSystem.from_uri(folder)
        task = TaskContext.get()
        name = f"part-{task.partitionId():06d}-{task.taskAttemptId()}"
        words = WordKeys()
        held: dict[bool, tuple[list, list[bytes]]] = {True: ([], []), False: ([], [])}
        sizes, made, written, out, id_type = {True: 0, False: 0}, 0, 0, None, None
        edges = np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits) if bits else np.zeros(1, np.uint64)

        def chunk(learn: bool) -> Iterator[pa.RecordBatch]:
            nonlocal made, written, out
            ids, texts = held[learn]
            held[learn], sizes[learn] = ([], []), 0
            if out is None:
                place.create_dir(base, recursive=True)
                out = place.open_output_stream(f"{base}/{name}", compression=None)
            batch = pa.RecordBatch.from_arrays([pa.array(ids, id_type), pa.array(texts, pa.large_binary())], ["id", "text"])
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as writer:
                writer.write_batch(batch)
            data = sink.getvalue()
            out.write(data)
            keys, starts = words.sequences(texts)
            ordered = np.sort(np.concatenate([k[v] for k, v in ngrams(keys, starts, order)]))
            first = runs(ordered)
            distinct, counts = ordered[first], np.diff(np.append(first, len(ordered)))
            cuts = np.append(np.searchsorted(distinct, edges), len(distinct))
            tokens = len(keys) - len(texts) if learn else 0
            rows = []
            for b in np.flatnonzero(np.diff(cuts)).tolist():
                mine = slice(cuts[b], cuts[b + 1])
                rows.append((b, (task.partitionId() << 32) + made, f"{folder}/{name}", written, data.size, tokens, packed(distinct[mine], True), packed(counts[mine]) if learn else None))
                tokens = 0
            written += data.size
            made += 1
            yield rows_of(PART, rows)

        for batch in batches:
            id_type = batch.schema.field(0).type
            for doc, text, learn in zip(batch.column(0).to_pylist(), utf8_column(batch, "_text"), batch.column(2).to_pylist(), strict=True):
                held[learn][0].append(doc)
                held[learn][1].append(text)
                sizes[learn] += len(text) + 2
                if sizes[learn] >= chunk_bytes:
                    yield from chunk(learn)
        for learn in held:
            if held[learn][0]:
                yield from chunk(learn)
        if out is not None:
            out.close()

    return docs.mapInArrow(kernel, PART)


def grouped(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[list[dict]]:
    """Rows of one key after another, of batches in which a key's rows stand together."""
    rows: list[dict] = []
    for batch in batches:
        for i in range(batch.num_rows):
            row = {n: c[i].as_py() for n, c in zip(batch.schema.names, batch.columns, strict=True)}
            if rows and rows[0][key] != row[key]:
                yield rows
                rows = []
            rows.append(row)
    if rows:
        yield rows


def answered(parts: DataFrame, buckets: int) -> DataFrame:
    """ANSWER rows: for each chunk and bucket the totals over all learnt chunks, in the order of the keys sent; a bucket's first row has its vocabulary."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in grouped(batches, "bucket"):
            keys = [unpacked(r["keys"], True) for r in rows]
            lengths = [len(k) for k in keys]
            own = np.concatenate([unpacked(r["counts"]) if r["counts"] else np.zeros(n, np.uint64) for r, n in zip(rows, lengths, strict=True)])
            keys = np.concatenate(keys)
            order = np.argsort(keys)
            ordered = keys[order]
            first = runs(ordered)
            totals = np.add.reduceat(own[order], first)
            vocabulary = int(np.count_nonzero((ordered[first] >> np.uint64(62) == 1) & (totals > 0)))
            back = np.empty(len(keys), np.uint64)
            back[order] = np.repeat(totals, np.diff(np.append(first, len(keys))))
            out, at = [], 0
            for r, n in zip(rows, lengths, strict=True):
                out.append((r["bucket"], r["chunk"], r["path"], r["at"], r["size"], r["tokens"], 0 if at else vocabulary, packed(back[at : at + n])))
                at += n
            yield rows_of(ANSWER, out)

    return parts.repartition(buckets, "bucket").sortWithinPartitions("bucket", "chunk").mapInArrow(kernel, ANSWER)


class Automaton:
    """The backoff automaton of an order-n model, as far as the n-grams of some texts reach.

    States are the contexts of up to n-1 words that were seen; 0 words is the root. From a
    state an arc leads on by each word seen after it, at the log10 of the word's smoothed
    share; the failure arc drops the oldest word and pays what the prior leaves for unseen
    words. The root has an arc for every word and one for the unknown. A word's share after a
    context seen c times is (times seen there + prior * share after the shorter context) /
    (c + prior), so the probabilities in every state sum to 1 over the vocabulary and the unknown.
    """

    def __init__(self, seen: list[np.ndarray], after: list[np.ndarray], tokens: int, vocabulary: int, prior: float = PRIOR):
        """seen[n]: how often the n+1 words that end at a place were seen; after[n]: how often the n words before it were."""
        self.seen, self.after = seen, after
        share = (seen[0] + 1.0) / (tokens + vocabulary + 1.0)
        self.arcs, self.failures = [np.log10(share)], [np.zeros(len(share))]
        for c, context in zip(seen[1:], after[1:], strict=True):
            share = np.where(context > 0, (c + prior * share) / (context + prior), share)
            self.arcs.append(np.log10(share))
            self.failures.append(np.log10(prior / (context + prior)))

    def walk(self) -> np.ndarray:
        """Log10 weight paid at each place.

        The state before a place is the longest seen context there, whatever was paid
        before, so all places take their arcs in step: where the state has no arc for the
        word, its failure arc is paid and the shorter state asked.
        """
        paid = np.zeros(len(self.arcs[0]))
        left = np.ones(len(paid), bool)
        for n in range(len(self.arcs) - 1, 0, -1):
            state = left & (self.after[n] > 0)
            taken = state & (self.seen[n] > 0)
            paid[taken] += self.arcs[n][taken]
            left &= ~taken
            failed = state & ~taken
            paid[failed] += self.failures[n][failed]
        paid[left] += self.arcs[0][left]
        return paid


def totals_at(keys: np.ndarray, starts: np.ndarray, order: int, totals: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """seen and after of Automaton at every place, from the totals of the distinct n-grams in key order."""
    grams = ngrams(keys, starts, order)
    seen, used = [], 0
    for group in (grams[:1], grams[1:2], grams[2:]):  # as the keys' first bits order them
        flat = np.concatenate([k[v] for k, v in group] or [keys[:0]])
        by = np.argsort(flat)
        sizes = np.diff(np.append(runs(flat[by]), len(flat)))
        of = np.empty(len(flat))
        of[by] = np.repeat(totals[used : used + len(sizes)].astype(np.float64), sizes)
        used += len(sizes)
        at = 0
        for _, valid in group:
            c = np.zeros(len(keys))
            n = int(np.count_nonzero(valid))
            c[valid] = of[at : at + n]
            at += n
            seen.append(c)
    return seen, [np.zeros(len(keys)), *[np.concatenate(([0.0], c[:-1])) for c in seen[:-1]]]


SCORES = "n_tokens bigint, n_known bigint, base_score double, score double"


def walked(answers: DataFrame, chunks: int, order: int, tokens: int, vocabulary: int, prior: float, id_col: str, id_type: str) -> DataFrame:
    """id and SCORES of every text, a chunk at a time."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = WordKeys()
        for rows in grouped(batches, "chunk"):
            place, name = fs.FileSystem.from_uri(rows[0]["path"])
            with place.open_input_file(name) as file:
                file.seek(rows[0]["at"])
                texts = pa.ipc.open_stream(file.read(rows[0]["size"])).read_all()
            keys, starts = words.sequences(texts.column(1).to_pylist())
            seen, after = totals_at(keys, starts, order, np.concatenate([unpacked(r["totals"]) for r in rows]))
            automaton = Automaton(seen, after, tokens, vocabulary, prior)
            word = np.ones(len(keys))
            word[starts[:-1]] = 0
            cuts = starts[:-1]
            sums = [np.add.reduceat(x * word, cuts) for x in (word, seen[0] > 0, automaton.arcs[0], automaton.walk())]
            kinds = [pa.int64(), pa.int64(), pa.float64(), pa.float64()]
            cols = [pa.array(x.astype(np.int64) if k == pa.int64() else x, k) for x, k in zip(sums, kinds, strict=True)]
            yield pa.RecordBatch.from_arrays([texts.column(0).combine_chunks(), *cols], [id_col, *[c.split()[0] for c in SCORES.split(", ")]])

    rows = answers.select("chunk", "bucket", "path", "at", "size", "totals").repartition(chunks, "chunk").sortWithinPartitions("chunk", "bucket")
    return rows.mapInArrow(kernel, f"`{id_col}` {id_type}, {SCORES}")


def scored(
    docs: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, prior: float = PRIOR, chunk_bytes: int = CHUNK_BYTES, bucket_bytes: int = BUCKET_BYTES
) -> DataFrame:
    """Per document: id, n_tokens, n_known, train_tokens, base_score, score (log10) of the whole text under the n-grams of the rows where ``learn`` is true.

    A null text is its end alone; null, equal and repeated ids are rows like others; a null
    ``learn`` learns nothing; an empty table gives no rows; a corpus to learn from that is
    empty leaves the unknown word alone, at weight 0. Exact but for collisions of hashes: of
    10^9 distinct words one pair in nine runs, of 10^9 n-grams 28 pairs. docs should be a stored table: if a lost
    task reads it again, it must find the same rows.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.coalesce(learn, F.lit(False)).alias("_learn"))
    size = rows.agg(F.coalesce(F.sum(F.octet_length("_text")), F.lit(0)) + F.count("*")).first()[0]
    bits = min(30, int(-(-size // bucket_bytes)).bit_length() + 1)  # a quarter of the key space is START's
    parts = asked(rows, work_path(spark, "chunks"), order, bits, chunk_bytes)
    answers = materialize(answered(parts, 1 << bits), "answers")
    tokens, vocabulary, chunks = answers.agg(F.coalesce(F.sum("tokens"), F.lit(0)), F.coalesce(F.sum("vocabulary"), F.lit(0)), F.count_distinct("chunk")).first()
    out = walked(answers, max(1, chunks), order, tokens, vocabulary, prior, id_col, rows.dtypes[0][1])
    return out.withColumn("train_tokens", F.lit(tokens).cast("long"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = scored(docs, ~held_out(F.col("doc_id")))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
