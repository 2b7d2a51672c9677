"""The pipeline on a given table: each stage, and run(), against rows made in plain Python and SQL."""

import hashlib
import math
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest

import corpus_pipeline
from ruleparley.llm import packing, quality_rules
from ruleparley.llm.common import materialize, table
from test_dedup_mix_pack import slow_targets
from test_shingle_groups import brute

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def expected():
    """Kept ids after quality rules, exact and near dedup, and copies of the mix."""
    con = duckdb.connect()
    for name in ("documents", "labels"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{SF}/{name}.parquet')")
    rows = {i: (t, s) for i, t, s in con.execute("SELECT doc_id, text, source FROM documents").fetchall()}
    rules = sorted(i for i, kept in con.execute(f"SELECT doc_id, kept FROM ({quality_rules.SQL})").fetchall() if kept)
    largest = {}
    for i in rules:
        largest[(rows[i][0] or "").encode().lower()] = i
    exact = sorted(largest.values())
    near = sorted(i for i, root in brute({i: rows[i][0] for i in exact}).items() if i == root)
    sizes = Counter()
    for i in near:
        sizes[rows[i][1]] += len((rows[i][0] or "").encode().split())
    target = slow_targets(sizes)
    copies = {}
    for i in near:
        rate = target[rows[i][1]] / sizes[rows[i][1]]
        drawn = int(hashlib.md5(f"mix-1:{i}".encode()).hexdigest()[:13], 16) / 16**13
        copies[i] = math.floor(rate + 1e-12) + (drawn < rate - math.floor(rate + 1e-12))
    return rows, [rules, exact, near], {i: k for i, k in copies.items() if k}


def test_stages_and_run(spark, expected):
    rows, kept, copies = expected
    docs = table(spark, SF, "documents")
    columns = docs.columns
    for (name, stage), want in zip(corpus_pipeline.STAGES[:-1], [*kept, sorted(Counter(copies).elements())], strict=True):
        docs = materialize(stage(spark, docs, SF), name)
        assert docs.columns == columns
        assert sorted(r["doc_id"] for r in docs.collect()) == want, name
    assert len(set(map(len, kept))) == 3 and max(copies.values()) == 2

    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(packing.tokenizer_path())
    ids = {i: [*whole.encode(rows[i][0] or "", add_special_tokens=False).ids, 1] for i in copies}
    pieces = corpus_pipeline.run(spark, SF).collect()
    covered, windows = defaultdict(Counter), defaultdict(list)
    for p in pieces:
        mine = ids[p["doc_id"]][p["start"] : p["start"] + p["length"]]
        assert p["ids"] == mine and p["doc_tokens"] == len(ids[p["doc_id"]]) and p["ids_crc32"] == zlib.crc32(np.array(mine, "<u4").tobytes())
        covered[p["doc_id"]].update(range(p["start"], p["start"] + p["length"]))
        windows[p["sequence_id"]].append((p["offset"], p["length"]))
    assert covered == {i: Counter(dict.fromkeys(range(len(ids[i])), k)) for i, k in copies.items()}
    for parts in windows.values():
        used = 0
        for offset, length in sorted(parts):
            assert offset == used
            used += length
        assert used == packing.WINDOW or used.bit_count() == 1
