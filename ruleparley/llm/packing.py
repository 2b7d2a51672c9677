"""Packing documents into token windows by the sum-of-squares rule."""

from __future__ import annotations

import os
import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterator
from itertools import count

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import table, utf8_column

WINDOW = 2048
END_ID = 1
VOCABULARY = "word_bpe_49k.json"
#: Open windows of a task before the least filled are cut up to fill the others; at 8 kB each they take 16 MB at most.
MAX_OPEN = 2048
#: Entries of a worker's two caches, about 200 bytes each; each is emptied when full.
CACHE_WORDS = 300_000
#: Bytes of ids that a task gathers before it passes pieces on.
OUT_BYTES = 8 << 20
PIECES = "start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"


def tokenizer_path() -> str:
    from ruleparley import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


def byte_alphabet() -> dict[int, str]:
    """The byte-level alphabet: printable bytes stand for themselves, the rest follow from 256 on."""
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
    rest = count(256)
    return {b: chr(b if b in own else next(rest)) for b in range(256)}


class WordEncoder:
    """Ids of white-space separated words, as UTF-8 little-endian bytes, remembered by word.

    The tokenizer drops white space and never joins across it, so a text's ids are its
    words' ids in order. Plain Latin words are lower-cased and split here, as the
    tokenizer's own rules would, and go straight to its merge model; any other word goes
    through the whole tokenizer. A trial at the start compares both ways.
    """

    plain = re.compile(r"[\x21-\x7eÀ-įı-ɏ]+")
    parts = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\w\s]|_)+")
    trial = "Don't STOP!! a1b22_c é$$$ Straße,x it's&&& ÉÇ*** ×y 'll==:d"

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.alphabet = byte_alphabet()
        self.words: dict[bytes, bytes] = {}
        self.pieces: dict[str, bytes] = {}
        self.direct = False
        slow = [self.ids(w) for w in self.trial.split()]
        self.direct = True
        self.direct = slow == [self.ids(w) for w in self.trial.split()]
        self.pieces.clear()

    def ids(self, word: str) -> bytes:
        if not self.direct or "<|" in word or not self.plain.fullmatch(word):
            return self.packed(self.whole.encode(word, add_special_tokens=False).ids)
        pieces, out = self.pieces, []
        for part in self.parts.findall(word.lower()):
            found = pieces.get(part)
            if found is None:
                if len(pieces) >= CACHE_WORDS:
                    pieces.clear()
                text = part if part.isascii() else part.encode().decode("latin-1").translate(self.alphabet)
                found = pieces[part] = self.packed([t.id for t in self.whole.model.tokenize(text)])
            out.append(found)
        return b"".join(out)

    @staticmethod
    def packed(ids: list[int]) -> bytes:
        return b"".join(i.to_bytes(4, "little") for i in ids)

    def encode(self, text: bytes) -> bytes:
        words, out = self.words, []
        for w in text.split():
            found = words.get(w)
            if found is None:
                if len(words) >= CACHE_WORDS:
                    words.clear()
                found = words[w] = self.ids(w.decode())
            out.append(found)
        return b"".join(out)


class Packer:
    """Sum-of-squares packing of a stream into windows of ``size`` tokens.

    counts[h] is the number of open windows filled to level h. A remainder goes to the level
    (0: a new window) where the sum of squared counts of partially filled windows ends
    smallest. Whole windows of long documents are full at once. An open window keeps its
    pieces' ids until it is closed: if too many are open, and at the end, the least filled
    are cut up to fill the gaps of the fullest, so one partial window is left at most; that
    is cut into windows of power-of-two lengths, which need no padding.
    """

    def __init__(self, emit: Callable[[tuple, int, bytes, int, int, int], None], first: int, size: int = WINDOW, max_open: int = MAX_OPEN):
        self.emit, self.size, self.max_open = emit, size, max_open
        self.names = count(first)
        self.counts = [0] * size
        self.open: list[list[list]] = [[] for _ in range(size)]
        self.levels: set[int] = set()
        self.n_open = 0

    def close(self, pieces: list) -> None:
        name, offset = next(self.names), 0
        for doc, start, ids in pieces:
            self.emit(doc, start, ids, name, offset, len(ids) // 4)
            offset += len(ids) // 4

    def add(self, doc: tuple, ids: bytes) -> None:
        n, size = len(ids) // 4, self.size
        at = 0
        while n - at >= size:
            self.close([(doc, at, ids[4 * at : 4 * (at + size)])])
            at += size
        if at < n:
            self.place(doc, at, ids[4 * at :])

    def place(self, doc: tuple, start: int, ids: bytes) -> None:
        n, size, counts = len(ids) // 4, self.size, self.counts
        best, least = 0, 2 * counts[n] + 1
        for h in self.levels:
            if h + n <= size:
                change = 1 - 2 * counts[h] + (2 * counts[h + n] + 1 if h + n < size else 0)
                if h + n < size and n == h + n:
                    change += 2
                if change < least or change == least and h > best:
                    best, least = h, change
        pieces = []
        if best:
            pieces = self.open[best].pop()
            counts[best] -= 1
            self.n_open -= 1
            if not counts[best]:
                self.levels.discard(best)
        pieces.append((doc, start, ids))
        if best + n == size:
            self.close(pieces)
            return
        counts[best + n] += 1
        self.levels.add(best + n)
        self.open[best + n].append(pieces)
        self.n_open += 1
        if self.n_open > self.max_open:
            self.settle(self.max_open // 2)

    def settle(self, keep: int) -> None:
        """Fill gaps of the fullest windows with cuts of the least filled until ``keep`` are open, or one."""
        levels = [(h, p) for h in sorted(self.levels) for p in self.open[h]]
        low, high = 0, len(levels) - 1
        source, left = [], 0
        while high - low + 1 > keep and low < high:
            level, target = levels[high]
            while level < self.size and low < high:
                if not source:
                    left, pieces = levels[low]
                    source = list(reversed(pieces))
                doc, start, ids = source.pop()
                take = min(len(ids) // 4, self.size - level)
                target.append((doc, start, ids[: 4 * take]))
                level += take
                left -= take
                if 4 * take < len(ids):
                    source.append((doc, start + take, ids[4 * take :]))
                if not source:
                    low += 1
            if level == self.size:
                self.close(target)
                high -= 1
            else:
                levels[high] = (level, target)
        if source:
            levels[low] = (left, list(reversed(source)))
        self.counts, self.levels = [0] * self.size, set()
        self.open = [[] for _ in range(self.size)]
        for h, pieces in levels[low : high + 1]:
            self.counts[h] += 1
            self.levels.add(h)
            self.open[h].append(pieces)
        self.n_open = high - low + 1

    def finish(self) -> None:
        self.settle(1)
        for h in list(self.levels):
            for pieces in self.open[h]:
                rest = list(reversed(pieces))
                for bit in (b for b in reversed(range(self.size.bit_length())) if h >> b & 1):
                    part, need = [], 1 << bit
                    while need:
                        doc, start, ids = rest.pop()
                        take = min(len(ids) // 4, need)
                        part.append((doc, start, ids[: 4 * take]))
                        need -= take
                        if 4 * take < len(ids):
                            rest.append((doc, start + take, ids[4 * take :]))
                    self.close(part)
        self.open, self.levels, self.counts, self.n_open = [[] for _ in range(self.size)], set(), [0] * self.size, 0


def packed(docs: DataFrame, path: str | None = None, id_col: str = "doc_id", text_col: str = "text", size: int = WINDOW, with_ids: bool = False, max_open: int = MAX_OPEN) -> DataFrame:
    """One row per piece: the id, PIECES and with ``with_ids`` the piece's ids (array<int>).

    ``max_open`` bounds the windows that a task holds open; past it the least filled are cut
    to fill others, which moves pieces but loses none.

    Each task packs its own rows as they stream by; no rows move and a task holds its open
    windows alone. Ids of sequences carry the task's number, so a repeated task names them
    alike. A null text counts as empty: it is its end id alone. Null or equal doc_ids are
    packed like others; an empty table gives no rows.
    """
    path = path or tokenizer_path()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        import tokenizers
        from pyspark import TaskContext

        encoders = tokenizers.__dict__.setdefault("_word_encoders", {})  # outlives the task in a reused worker
        encoder = encoders.get(path) or encoders.setdefault(path, WordEncoder(path))
        rows: list[tuple] = []
        held = 0

        def emit(doc, start, ids, name, offset, n):
            nonlocal held
            held += 64 + len(ids) * with_ids
            rows.append((doc[0], start, n, zlib.crc32(ids), doc[1], name, offset, ids if with_ids else None))

        def out():
            nonlocal held
            cols = list(zip(*rows, strict=True))
            rows.clear()
            held = 0
            arrays = [pa.array(cols[0], id_type), *(pa.array(c, pa.int64()) for c in cols[1:7])]
            if with_ids:
                ends = np.cumsum([0, *map(len, cols[7])], dtype=np.int32) // 4
                arrays.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(b"".join(cols[7]), "<i4"))))
            return pa.RecordBatch.from_arrays(arrays, names)

        id_type, names = None, [id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", *["ids"] * with_ids]
        packer = Packer(emit, TaskContext.get().partitionId() << 40, size, max_open)
        for batch in batches:
            id_type = batch.schema.field(0).type
            for doc, text in zip(batch.column(0).to_pylist(), utf8_column(batch, "_text"), strict=True):
                ids = encoder.encode(text) + END_ID.to_bytes(4, "little")
                packer.add((doc, len(ids) // 4), ids)
                if held > OUT_BYTES:
                    yield out()
        packer.finish()
        if rows:
            yield out()

    rows = docs.select(id_col, F.col(text_col).alias("_text"))
    return rows.mapInArrow(kernel, f"`{id_col}` {rows.dtypes[0][1]}, {PIECES}{', ids array<int>' * with_ids}")


def padding(pieces: DataFrame, size: int = WINDOW) -> DataFrame:
    """tokens, sequences and padded (ids of padding; a sequence of power-of-two length has none) of a packing."""
    used = pieces.groupBy("sequence_id").agg(F.sum("length").alias("used"))
    gap = F.when(F.bit_count("used") == 1, F.lit(0)).otherwise(F.lit(size) - F.col("used"))
    return used.agg(F.sum("used").alias("tokens"), F.count("*").alias("sequences"), F.sum(gap).alias("padded"))


def level_counts(pieces: DataFrame, size: int = WINDOW) -> Counter:
    return Counter({r["used"]: r["n"] for r in pieces.groupBy("sequence_id").agg(F.sum("length").alias("used")).groupBy("used").agg(F.count("*").alias("n")).collect()})


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the pieces of all documents with their ids."""
    return packed(docs, with_ids=True)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(table(spark, sf_dir, "documents"))
