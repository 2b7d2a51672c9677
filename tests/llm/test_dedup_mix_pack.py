"""Deduplication, mixing, packing and rules against brute force on small tables."""

import hashlib
import math
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from ruleparley.llm import common, exact_dedup, packing, quality_rules, shingle_groups, simhash_near_dedup, source_mixing
from ruleparley.llm.components import component_roots

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, keeper string"


def docs_of(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, len(t or ""), "x") for i, t, s in rows], DOCS)


@pytest.fixture(scope="module")
def docs(spark):
    rng = np.random.default_rng(3)
    vocab = [f"w{i}" for i in range(400)]
    rows = []
    for i in range(120):
        words = list(rng.choice(vocab, int(rng.integers(1, 200))))
        rows.append((i, " ".join(words), f"s{i % 5}"))
    long = " ".join(rng.choice(vocab, 3000))
    for i in range(120, 160):
        words = long.split()
        words[int(rng.integers(0, 3000))] = f"edit{i}"
        rows.append((i, " ".join(words), "s0"))
    rows += [(200 + i, rows[i % 7][1].upper(), None) for i in range(30)]
    rows += [(300, None, "s1"), (301, "", "s1"), (302, " \n\t", None), (303, "é x", "é")]
    return docs_of(spark, rows)


def az(text):
    return (text or "").encode().lower()


def test_exact_dedup_is_brute_force(spark, docs):
    groups = defaultdict(list)
    for r in docs.collect():
        groups[hashlib.sha256(az(r["text"])).digest()].append(r["doc_id"])
    got = exact_dedup.exact_dedup(docs, exact_dedup.new_index(spark)).collect()
    assert len(got) == docs.count()
    for r in got:
        mine = groups[bytes(r["digest"])]
        assert (r["keeper"]["doc_id"], r["group_size"], r["kept"]) == (max(mine), len(mine), r["doc_id"] == max(mine))


def test_index_remembers_earlier_batches(spark):
    index = exact_dedup.new_index(spark)
    first = exact_dedup.exact_dedup(docs_of(spark, [(1, "a", "s"), (2, "b", "s")]), index)
    assert all(r["kept"] for r in first.collect())
    second = {r["doc_id"]: r["kept"] for r in exact_dedup.exact_dedup(docs_of(spark, [(3, "A", "s"), (4, "c", "s")]), index).collect()}
    assert second == {3: False, 4: True} and index.rows().count() == 3
    index.drop()


def test_texts_hot_in_a_later_batch(spark):
    """A text that was rare before and is a third of a new batch; sizes count all batches."""
    index = exact_dedup.new_index(spark)
    exact_dedup.exact_dedup(docs_of(spark, [(1, "a", "s"), (2, "b", "s")]), index).collect()
    new = [(10 + i, "A" if i % 3 == 0 else f"t{i}", "s") for i in range(3000)]
    got = {r["doc_id"]: r for r in exact_dedup.exact_dedup(docs_of(spark, new), index).collect()}
    for i, t, _ in new:
        hot = t == "A"
        assert (got[i]["kept"], got[i]["group_size"], got[i]["keeper"]["doc_id"]) == (not hot, 1001 if hot else 1, 1 if hot else i)
    third = exact_dedup.exact_dedup(docs_of(spark, [(9000, "a", "s")]), index).first()
    assert (third["kept"], third["group_size"]) == (False, 1002)
    index.drop()
    assert not index.exists()


def test_components_with_a_hot_root(spark):
    links = spark.createDataFrame([(0, i) for i in range(1, 6000)] + [(7000, 7001)], "a bigint, b bigint")
    roots = component_roots(links).groupBy("root").agg(F.count("*").alias("n")).collect()
    assert sorted(r["n"] for r in roots) == [2, 6000]


def test_stages_handle_repeated_and_null_ids(spark):
    rows = docs_of(spark, [(1, "same words here", "s"), (1, "same words here", "s"), (None, "same words here", "s"), (2, None, None)])
    assert exact_dedup.stage(spark, rows, "").count() == 2
    assert shingle_groups.stage(spark, rows, "").columns == rows.columns
    empty = rows.limit(0)
    for stage in (exact_dedup.stage, shingle_groups.stage, source_mixing.stage):
        assert stage(spark, empty, "").count() == 0
    assert packing.packed(empty).count() == 0


def test_stages_keep_clashing_columns(spark):
    rows = docs_of(spark, [(i, f"some {i} words of a text that is long enough to be kept here", "s") for i in range(30)])
    names = ["size", "copies", "kept", "n_words", "stratum", "digest", "fp", "_row", "_text", "_key", "component", "base_failed"]
    rows = rows.withColumns({n: F.lit(n) for n in names})
    for stage in (quality_rules.stage, exact_dedup.stage, shingle_groups.stage, source_mixing.stage):
        out = stage(spark, rows, "/root/testdata/sf0.001")
        assert out.columns == rows.columns and all(r[n] == n for r in out.collect() for n in names)
    assert packing.packed(rows).select("doc_id").distinct().count() == 30


def slow_fingerprint(text):
    words = az(text).split()
    grams = [words[i : i + 4] for i in range(max(1, len(words) - 3))] if words else []
    ones = [0] * 64
    for g in grams:
        h = xxhash.xxh64_intdigest(b" ".join(g), 42)
        for b in range(64):
            ones[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(grams))


def slow_components(fps):
    ids = sorted(fps)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in ids:
        for b in ids:
            if a < b and (fps[a] ^ fps[b]).bit_count() <= 4:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


@pytest.mark.parametrize("bands,cell_rows", [(None, 4096), (7, 4096), (6, 4)])
def test_near_groups_are_brute_force(docs, bands, cell_rows):
    fps = {r["doc_id"]: slow_fingerprint(r["text"]) for r in docs.collect()}
    want = slow_components(fps)
    got = simhash_near_dedup.near_groups(docs, bands=bands, cell_rows=cell_rows).collect()
    assert len(got) == len(want)
    for r in got:
        assert r["fp"] % (1 << 64) == fps[r["doc_id"]] and r["component"]["doc_id"] == want[r["doc_id"]]


def test_forest_connects_what_pairs_connect():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 2**63, 5, dtype=np.uint64)
    fps = np.unique(np.array([b ^ np.uint64(sum(1 << int(k) for k in rng.choice(64, 3, False))) for b in base for _ in range(60)], np.uint64))
    a, b = simhash_near_dedup.forest(np.zeros(len(fps), np.int64), fps)
    fps = [int(f) for f in fps]
    want = slow_components(dict(zip(fps, fps, strict=True)))
    groups = slow = defaultdict(set)
    root = {f: f for f in fps}
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        root[x] = y
    find = lambda f: f if root[f] == f else find(root[f])
    for f in fps:
        groups[find(f)].add(want[f])
    assert all(len(g) == 1 for g in slow.values()) and len(groups) == len(set(want.values()))


def test_manhattan_is_a_lower_bound():
    rng = np.random.default_rng(2)
    f = rng.integers(0, 2**63, (2, 1000), dtype=np.uint64)
    low = np.uint64(simhash_near_dedup.LOW)
    e = (f & low) + ((f >> np.uint64(1)) & low)
    dist = simhash_near_dedup.manhattan(e[0] ^ e[1])
    slow = [sum(abs((int(a) >> 2 * s & 3).bit_count() - (int(b) >> 2 * s & 3).bit_count()) for s in range(32)) for a, b in zip(*f, strict=True)]
    assert dist.tolist() == slow and (dist <= np.bitwise_count(f[0] ^ f[1])).all()


def test_components_of_chains_and_stars(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 30)] + [(7, 7)]
    roots = {r["node"]: r["root"] for r in component_roots(spark.createDataFrame(links, "a bigint, b bigint")).collect()}
    assert len({roots[i] for i in range(41)}) == 1 and len({roots[100 + i] for i in range(30)}) == 1 and roots[0] != roots[100]


def test_lookup_join_keeps_every_row(spark):
    left = spark.createDataFrame([(i, f"k{min(i % 9, 3)}") for i in range(500)] + [(999, "none")], "i bigint, k string")
    right = left.where("k <> 'none'").groupBy("k").agg(F.count("*").alias("n"), F.max("i").alias("m"))
    got = {r["i"]: (r["n"], r["m"]) for r in common.lookup_join(left, right, "k", "n", heavy=1).collect()}
    want = {r["k"]: (r["n"], r["m"]) for r in right.collect()}
    assert len(got) == 501 and all(got[r["i"]] == want.get(r["k"], (None, None)) for r in left.collect())


def slow_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(names)}
    target, free, left = {}, set(names), 1.5 * sum(sizes.values())
    while free:
        share = left / sum(weight[s] for s in free)
        over = {s for s in free if share * weight[s] > 2 * sizes[s]}
        if not over:
            target |= {s: share * weight[s] for s in free}
            break
        target |= {s: 2.0 * sizes[s] for s in over}
        left -= sum(2 * sizes[s] for s in over)
        free -= over
    return target


def test_mix_targets_and_copies(spark, docs):
    rows = source_mixing.mixed(docs).collect()
    sizes = Counter()
    for r in docs.collect():
        sizes[r["source"]] += len(az(r["text"]).split())
    target = slow_targets(sizes)
    assert len(rows) == docs.count()
    for r in rows:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(target[r["source"]])
        rate = target[r["source"]] / sizes[r["source"]] if sizes[r["source"]] else 0
        drawn = int(hashlib.md5(f"mix-1:{r['doc_id']}".encode()).hexdigest()[:13], 16) / 16**13
        assert r["copies"] == math.floor(rate + 1e-12) + (drawn < rate - math.floor(rate + 1e-12))


def test_mix_comes_near_targets_on_many_documents(spark):
    rows = spark.range(20_000).select(F.col("id").alias("doc_id"), F.repeat(F.lit("w "), (F.col("id") % 50 + 1).cast("int")).alias("text"), F.concat(F.lit("s"), F.col("id") % 4).alias("source"))
    got = source_mixing.mixed(rows).groupBy("source").agg(F.sum(F.col("size") * F.col("copies")).alias("taken"), F.first("target").alias("target")).collect()
    assert all(abs(r["taken"] / r["target"] - 1) < 0.03 for r in got)


def test_packing_is_a_whole_tiling(spark, docs):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(packing.tokenizer_path())
    ids = {r["doc_id"]: [*whole.encode(r["text"] or "", add_special_tokens=False).ids, 1] for r in docs.collect()}
    pieces = packing.packed(docs, with_ids=True).collect()
    at, windows = defaultdict(list), defaultdict(list)
    for p in pieces:
        at[p["doc_id"]].append(p)
        windows[p["sequence_id"]].append(p)
    for doc, mine in at.items():
        mine.sort(key=lambda p: p["start"])
        assert [i for p in mine for i in p["ids"]] == ids[doc]
        for p in mine:
            assert p["doc_tokens"] == len(ids[doc]) and p["length"] == len(p["ids"])
            assert p["ids_crc32"] == zlib.crc32(np.array(p["ids"], "<u4").tobytes())
    assert set(at) == set(ids)
    for mine in windows.values():
        used = 0
        for p in sorted(mine, key=lambda p: p["offset"]):
            assert p["offset"] == used
            used += p["length"]
        assert used <= 2048
    row = packing.padding(packing.packed(docs)).first()
    assert row["tokens"] == sum(map(len, ids.values())) and row["padded"] == 0


def test_words_with_odd_characters_are_encoded_alike():
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(packing.tokenizer_path())
    mine = packing.WordEncoder(packing.tokenizer_path())
    assert mine.direct
    for text in ["a b c", "İstanbul ß ŉ ²x½", "<|endoftext|> it's", "é ΑΣ", "日本語 text", "x_y__z 1234 ''", ""]:
        got = np.frombuffer(mine.encode(text.encode()), "<u4").tolist()
        assert got == whole.encode(text, add_special_tokens=False).ids


def test_sum_of_squares_places_and_settles():
    out = []
    packer = packing.Packer(lambda doc, start, ids, name, offset, n: out.append((doc, start, n, name, offset)), 0, size=16, max_open=4)
    rng = np.random.default_rng(0)
    sizes = rng.integers(1, 40, 200).tolist()
    for i, n in enumerate(sizes):
        packer.add((i, n), b"\0" * 4 * n)
    packer.finish()
    used, per = Counter(), Counter()
    for doc, _, n, name, offset in out:
        used[name] += n
        per[doc[0]] += n
    assert per == Counter(dict(enumerate(sizes))) and all(u == 16 or u.bit_count() == 1 for u in used.values())
    assert sum(u < 16 for u in used.values()) <= 4


def test_levels_are_chosen_by_brute_force():
    """Each remainder goes where the squared counts of partly filled windows sum to least: every level tried."""
    packer = packing.Packer(lambda *piece: None, 0, size=24, max_open=1000)
    rng = np.random.default_rng(4)
    for i in range(600):
        n = int(rng.integers(1, 24))
        before = list(packer.counts)
        options = []
        for h in [0, *[h for h in range(1, 24) if before[h]]]:
            if h + n <= 24:
                after = list(before)
                if h:
                    after[h] -= 1
                if h + n < 24:
                    after[h + n] += 1
                options.append(sum(c * c for c in after[1:]))
        packer.add((i, n), b"\0" * 4 * n)
        assert sum(c * c for c in packer.counts[1:]) == min(options)


@pytest.mark.parametrize("max_open", [2, 64])
def test_the_window_bound_loses_nothing(docs, max_open):
    few, many = packing.packed(docs, max_open=max_open), packing.packed(docs)
    total = lambda pieces: {r["doc_id"]: r["n"] for r in pieces.groupBy("doc_id").agg(F.sum("length").alias("n")).collect()}
    assert total(few) == total(many) and packing.padding(few).first()["padded"] == 0


def slow_measures(text):
    words = [w for w in az(text).decode() and (text or "").encode().split()]
    lines = [x for x in (text or "").split("\n") if x.encode().split()]
    seen = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    covered = {i + k for i in range(len(words) - 4) if seen[tuple(words[i : i + 5])] > 1 for k in range(5)}
    return (
        len(words), sum(len(w.decode()) for w in words), sum((text or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered),
    )


def test_measures_are_brute_force(spark, docs):
    odd = docs_of(spark, [(1, "a b c d e a b c d e", "s"), (2, "x\nx\n\nx y", "s"), (3, "a a a a a a a", "s"), (4, "é#* ü$", "s"), (5, "one two three four five", "s")])
    for r in quality_rules.measured(docs.unionByName(odd)).collect():
        assert tuple(r[m] for m in quality_rules.MEASURES[:5]) == slow_measures(r["text"]), r["text"]


def test_binomial_tail_is_exact(spark):
    cases = [(10, 0), (100, 1), (500, 3), (2000, 2)]
    rows = spark.createDataFrame(cases, "n bigint, k bigint")
    got = rows.select("n", "k", quality_rules.log_binomial_tail(F.col("n"), F.col("k"), 0.05).alias("t")).collect()
    for r in got:
        want = sum(math.comb(r["n"], i) * 0.05**i * 0.95 ** (r["n"] - i) for i in range(r["k"] + 1))
        assert r["t"] == pytest.approx(0.0 if r["k"] >= r["n"] * 0.05 else math.log(want), rel=1e-9)


def test_certified_cutoffs_bound_false_rejections(spark):
    zero = {m: 0 for m in quality_rules.MEASURES}
    good = {**zero, "n_words": 100, "word_chars": 500, "n_lines": 5}
    rows = [("a", 1, {**good, "n_symbols": 60 if i < 3 else 0}) for i in range(5000)] + [("a", 0, {**good, "n_symbols": 90}) for i in range(300)]
    rows += [("b", 1, good)] * 20 + [("b", 0, {**good, "n_symbols": 90})] * 20
    table = spark.createDataFrame([(s, q, *m.values()) for s, q, m in rows], ["stratum", "quality", *quality_rules.MEASURES])
    cutoffs = quality_rules.certified_cutoffs(table)
    found = {(r["stratum"], r["rule"]): r["cutoff"] for r in cutoffs.collect()}
    assert found == {("a", "symbols_per_word"): 0.75}  # the loosest that catches all bad and no good; too few labels in b
    judged = quality_rules.judged(table, cutoffs).groupBy("stratum", "quality").agg(F.count_if("kept").alias("n")).collect()
    assert {(r["stratum"], r["quality"]): r["n"] for r in judged} == {("a", 1): 5000, ("a", 0): 0, ("b", 1): 20, ("b", 0): 20}
