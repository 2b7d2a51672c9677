"""Classifier, extraction, WARC, language model and URL filter on small tables."""

import base64
import gzip
import hashlib
import io
import math
import random
import re
import time
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from ruleparley.llm import common, html_extract, quality_classifier, url_filter, warc

SF = "/root/testdata/sf0.001"


def test_classifier_learns_without_the_held_out_fold(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    weights = quality_classifier.fit(docs, labels)
    blind = quality_classifier.fit(docs, labels.withColumn("quality", F.when(quality_classifier.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality"))))
    assert (weights == blind).all()
    unseen = quality_classifier.scored(docs, weights, ["doc_id"]).join(labels, "doc_id").where(quality_classifier.held_out(F.col("doc_id"))).collect()
    good, bad = ([r["score"] for r in unseen if r["quality"] == q] for q in (1, 0))
    assert good and bad and sum(g > b for g in good for b in bad) > 0.9 * len(good) * len(bad)


def test_leader_is_the_slow_one():
    """One coordinate at a time, from the definition: w minimises what was lost so far plus its penalties."""
    rng = random.Random(5)
    leader = quality_classifier.Leader(6, 0.5, 1.0, 0.1, 0.2)
    z, n = [0.0] * 7, [0.0] * 7
    for _ in range(60):
        at = sorted(rng.sample(range(6), 3))
        x, y = [rng.random() for _ in at], rng.randrange(2)
        w = [0.0 if abs(z[i]) <= 0.1 else -(z[i] - math.copysign(0.1, z[i])) / ((1.0 + math.sqrt(n[i])) / 0.5 + 0.2) for i in at]
        p = 1 / (1 + math.exp(-sum(a * b for a, b in zip(w, x, strict=True))))
        leader.learn(np.array(at), np.array(x), y)
        for i, xi, wi in zip(at, x, w, strict=True):
            g = (p - y) * xi
            z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / 0.5 * wi
            n[i] += g * g
    assert leader.z[:6] == pytest.approx(z[:6]) and leader.n[:6] == pytest.approx(n[:6])


def test_scores_are_dot_products_and_names_may_clash(spark):
    rows = [(1, "a b a!", "x", 0.5), (1, "a b a!", "x", 0.5), (2, "long " * 100_000, "x", 0.5), (3, "", None, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, _text string, score double")
    weights = np.random.default_rng(1).normal(size=quality_classifier.DIMENSIONS + 1).astype(np.float32)
    got = quality_classifier.scored(docs, weights, ["doc_id", "_text", "score"])
    assert got.columns == ["doc_id", "_text", "score"]
    for r, row in zip(sorted(got.collect(), key=lambda r: r["doc_id"]), rows, strict=True):
        at, times = np.unique(quality_classifier.features(row[1], {}), return_counts=True)
        z = 0.3 * float(weights[-1]) + (float(quality_classifier.norm(times) @ weights[at].astype(float)) if len(at) else 0.0)
        assert r["score"] == pytest.approx(1 / (1 + math.exp(-z)))
    assert quality_classifier.scored(docs.limit(0), weights, ["doc_id"]).count() == 0


def test_repeated_ids_teach_once(spark):
    docs = spark.createDataFrame([(i % 30, f"text {i % 3}") for i in range(90)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i % 30, i % 2) for i in range(60)], "doc_id bigint, quality int")
    once = docs.groupBy("doc_id").agg(F.min("text").alias("text"))
    assert (quality_classifier.fit(docs, labels) == quality_classifier.fit(once, labels)).all()


def test_classifier_edges(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (None, "a b")], "doc_id bigint, text string")
    none = spark.createDataFrame([], "doc_id bigint, quality int")
    weights = quality_classifier.fit(docs, none)
    assert not weights.any()
    assert [r["score"] for r in quality_classifier.scored(docs, weights, ["doc_id"]).collect()] == [0.5] * 3


PAGE = """<html><head><title>T</title><style>x</style></head><body><header><h1>Site</h1><nav><a>Home</a></nav></header>
<div id="cookie-notice">We use cookies a lot and more</div><div class="content"><h1>Title &eacute;</h1><p>First   para<br>graph with&nbsp;words and <a href=x>a link</a>.</p>
<script>var a="<p>";</script><aside class="sidebar"><p>Side text with many words</p></aside><blockquote>Quoted words &lt;here&gt;</blockquote><form><label>Name</label></form>
<ul><li>One item here</li><li>Two items there</li></ul></div><section class="comments"><p>Great post that I love every day</p></section><footer>(c)</footer></body></html>"""


WEIGHTS = html_extract.learnt_weights()


def test_extraction_of_a_layout():
    want = ["Title é", "First para graph with words and a link.", "Quoted words <here>", "One item here", "Two items there"]
    assert html_extract.main_text(PAGE, WEIGHTS) == "\n\n".join(want)


@pytest.mark.parametrize("page,text", [("", ""), ("just text", "just text"), ("<p>a<p>b", "a\n\nb"), ("<nav>x y z", ""), ("<article><p>cut of", "cut of"), ("<article>a<!-- b --> c &amp d</article>", "a c & d")])
def test_extraction_edges(page, text):
    assert html_extract.main_text(page, WEIGHTS) == text


def test_small_article_does_not_hide_the_text_beside_it():
    body = " ".join(f"word{i}" for i in range(300))
    got = html_extract.main_text(f"<html><body><div><p>{body}</p></div><article><p>See also this card</p></article></body></html>", WEIGHTS)
    assert body in got


@pytest.mark.parametrize("attrs", ['title="the hidden valley"', 'data-x="a" alt="class=nav"', 'class="overflow-hidden"', 'class="with-sidebar wide"'])
def test_text_stays_unless_a_real_attribute_or_whole_name_hides_it(attrs):
    assert html_extract.main_text(f"<article><p {attrs}>kept words</p><p hidden>gone</p><p class='big sidebar'>gone</p></article>", WEIGHTS) == "kept words"


def test_extraction_of_all_pages(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    rows = html_extract.extracted(pages, ["page_id", "html"]).collect()
    assert len(rows) == pages.count()
    for r in rows:
        assert r["n_chars"] == len(r["text"]) > 0 and "<" not in r["text"]


def test_best_run_is_brute_force():
    import random

    rng = random.Random(4)
    for _ in range(200):
        s = [rng.choice([-2.0, -1.0, 1.0, 2.0]) for _ in range(rng.randrange(1, 12))]
        a, b = html_extract.best_run(s)
        best = max([sum(s[i:j]) for i in range(len(s)) for j in range(i + 1, len(s) + 1)] + [0])
        assert sum(s[a:b]) == best


def test_words_score_above_0_and_tags_below():
    assert WEIGHTS["word"] > 0 and all(v < 0 for k, v in WEIGHTS.items() if "tag" in k)
    wrong = 0
    for rows, gold in html_extract.labelled_pages():
        scores = html_extract.scored(rows, WEIGHTS)
        start, stop = html_extract.best_run(scores)
        wrong += [start <= i < stop and rows[i].words > 0 and scores[i] > 0 for i in range(len(rows))] != gold
    assert wrong <= 0.05 * 120


def test_the_run_finds_articles_that_nothing_names(spark):
    """Without article, nav and footer elements and without class names the run alone tells the article; without the run the text is another."""
    rows = spark.read.parquet(f"{SF}/pages.parquet").collect()
    right = 0
    for r in rows:
        told = html_extract.main_text(r["html"], WEIGHTS)
        untold = re.sub(r"<(/?)(article|nav|footer)\b", r"<\1div", r["html"]).replace(' class="ad"', "")
        right += html_extract.main_text(untold, WEIGHTS) == told
        assert html_extract.main_text(untold, WEIGHTS, search=False) != told
        article = re.search(r"(?s)<article>(.*)</article>", r["html"])[1]
        assert html_extract.main_text(article, WEIGHTS, search=False) == told
    assert right >= 0.95 * len(rows)


def test_markup_without_order_costs_its_length():
    began = time.time()
    for n in (20_000, 40_000):
        html_extract.main_text("<b>" * n + "</i>" * n + "<nav>" * n + "words here", WEIGHTS)
    assert time.time() - began < 20


def test_extraction_edges_in_a_table(spark):
    rows = [(1, None, "t"), (1, "", None), (2, "<p>" + "word " * 200_000, "t"), (None, "<p>a</p>", "t"), (None, "<p>a</p>", "t")]
    pages = spark.createDataFrame(rows, "page_id bigint, html string, text string")
    got = html_extract.extracted(pages, ["page_id", "text"])
    assert got.columns == ["page_id", "text", "n_chars"]
    assert sorted(((r["page_id"] or 0, r["n_chars"]) for r in got.collect())) == [(0, 1), (0, 1), (1, 0), (1, 0), (2, 999_999)]
    assert html_extract.extracted(pages.limit(0), ["page_id"]).count() == 0


@pytest.fixture(scope="module")
def pages(spark):
    rows = [(i, f"http://h.example/{i}", f"<p>{'x' * (i * 37 % 501)} {i % 7}</p>") for i in range(300)]
    rows += [(400 + i, None, "<p>copy</p>") for i in range(40)] + [(500, "u", None), (501, "u", "")]
    return spark.createDataFrame(rows, "page_id bigint, url string, html string")


@pytest.mark.parametrize("range_bytes,min_bytes", [(97, 0), (1 << 20, 0), (1000, 12)])
def test_warc_round_trip(spark, pages, range_bytes, min_bytes):
    manifest = warc.written(pages, common.work_path(spark, "warc"), min_bytes)
    got = {r["page_id"]: r for r in warc.read(manifest, range_bytes).collect()}
    html = {r["page_id"]: (r["html"] or "").encode() for r in pages.collect()}
    keeper = {}
    for i, p in html.items():
        keeper[p] = max(i, keeper.get(p, -1))
    assert set(got) == set(html)
    for i, p in html.items():
        r = got[i]
        again = len(p) >= min_bytes and keeper[p] != i
        assert r["record_type"] == ("revisit" if again else "response") and r["refers_to"] == (keeper[p] if again else None)
        assert r["payload_bytes"] == len(p) and r["payload_digest"] == base64.b32encode(hashlib.sha1(p).digest()).decode()
        assert again or bytes(r["payload"]) == p


def test_ranges_are_read_by_tasks_of_their_own(spark, pages):
    manifest = warc.written(pages.repartition(4), common.work_path(spark, "warc"))
    bytes_ = sum(r["bytes"] for r in manifest.collect())
    for step in (1 << 20, 4000, 1000):
        found = warc.read(manifest, step).withColumn("task", F.spark_partition_id())
        tasks = found.select("task").distinct().count()
        assert tasks >= min(4, manifest.count()) / 2 and found.count() == pages.count()
        assert step > 4000 or tasks >= 0.4 * bytes_ / step


def test_warc_of_repeated_and_null_ids_and_long_pages(spark):
    rows = [(7, "u", "same"), (7, "v", "same"), (3, "w", "same"), (None, "x", "same"), (None, "y", "none"), (None, None, "none"), (9, "z", "long " * 500_000)]
    made = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    got = warc.read(warc.written(made, common.work_path(spark, "warc")), payloads=False).collect()
    kinds = sorted((r["page_id"] or 0, r["record_type"], r["refers_to"] or 0) for r in got)
    assert kinds == [(0, "response", 0), (0, "response", 0), (0, "revisit", 7), (3, "revisit", 7), (7, "response", 0), (7, "response", 0), (9, "response", 0)]
    assert warc.read(warc.written(made.limit(0), common.work_path(spark, "warc"))).count() == 0


def test_ranges_own_each_record_once():
    records = [warc.record(i, "u", bytes([65 + i % 26]) * (i * 13 % 300), None, False) for i in range(50)]
    data = b"".join(records) + b"\x1f\x8b\x08 no member"
    whole = [gzip.decompress(r) for r in records]
    for step in (1, 7, 64, 1000, len(data)):
        if step == 1:
            data_, whole_ = b"".join(records[:5]), whole[:5]
        else:
            data_, whole_ = data, whole
        got = [x for at in range(0, len(data_), step) for x in warc.owned(io.BytesIO(data_), len(data_), at, min(len(data_), at + step))]
        assert got == whole_


URLS = [
    ("http://a.example.com/en/1?x=1#f", "a.example.com", "/en/1", "example.com/en/", "block"),
    ("https://WWW.Example.com/en/2", "www.example.com", "/en/2", "www.example.com/en/", "allow"),
    ("http://x.net/es/3", "x.net", "/es/3", "net/es/", "block"),
    ("http://x.net/de/3", "x.net", "/de/3", None, None),
    ("http://notexample.com/en/", "notexample.com", "/en/", "com/", "allow"),
    ("http://b.com", "b.com", "", None, None),
    ("no scheme", "", "", None, "allow"),
    (None, "", "", None, "allow"),
]


def test_url_parts_and_list(spark):
    pages = spark.createDataFrame([(i, u[0]) for i, u in enumerate(URLS)], "page_id bigint, url string")
    for r in url_filter.judged(pages, ["page_id"]).collect():
        _, host, path, rule, verdict = URLS[r["page_id"]]
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule)
        assert r["verdict"] == verdict if verdict else r["verdict"] in ("allow", "block")
    assert url_filter.judged(pages.limit(0), ["page_id"]).count() == 0


def brute_rules(rows, support, confidence):
    """Rules by counting every token set; of each, parts that say the same with no less confidence remove it."""
    tokens = sorted({t for r, _ in rows for t in r})
    on = {t: frozenset(i for i, (r, _) in enumerate(rows) if t in r) for t in tokens}
    first = {}
    for t in tokens:
        first.setdefault(on[t], t)
    found = {}
    for k in range(1, 5):
        for c in combinations(sorted(first.values()), k):
            held = frozenset.intersection(*(on[t] for t in c))
            for label in ("allow", "block"):
                n = sum(rows[i][1] == label for i in held)
                if held and n >= support * len(rows) and n >= confidence * len(held):
                    found[frozenset(c), label] = n / len(held)
    return {(c, v) for (c, v), p in found.items() if not any(w == v and b < c and q >= p for (b, w), q in found.items())}


def test_mined_rules_are_brute_force(spark):
    rows = [(["h:a", "p:x"], "block")] * 30 + [(["h:a", "p:y"], "allow")] * 30 + [(["h:b", "p:x"], "allow")] * 40
    model = url_filter.mined(spark.createDataFrame(rows, "tokens array<string>, label string"), 0.05, 0.9)
    assert {(frozenset(r["tokens"]), r["label"]) for r in model.collect()} == {(frozenset(["h:a", "p:x"]), "block"), (frozenset(["p:y"]), "allow"), (frozenset(["h:b"]), "allow")}
    asked = spark.createDataFrame([(0, ["h:a", "p:x", "q:1"]), (1, ["p:y"]), (2, ["z"]), (3, [])], "key int, tokens array<string>")
    assert {r["key"]: r["verdict"] for r in url_filter.verdicts(asked, model).collect()} == {0: "block", 1: "allow"}
    rng = random.Random(3)
    rows = [(sorted({f"t{rng.randrange(7)}" for _ in range(rng.randrange(1, 5))}), rng.choice(["allow", "block"])) for _ in range(80)]
    model = url_filter.mined(spark.createDataFrame(rows, "tokens array<string>, label string"), 0.05, 0.6)
    assert {(frozenset(r["tokens"]), r["label"]) for r in model.collect()} == brute_rules(rows, 0.05, 0.6)


def test_tokens_that_always_stand_together_are_one(spark):
    """Twenty constant tokens of a host have a million combinations and say one thing."""
    rows = [([f"h:{i}" for i in range(20)], "block")] * 50 + [(["h:a"], "allow")] * 50
    model = url_filter.mined(spark.createDataFrame(rows, "tokens array<string>, label string"), 0.05, 0.9)
    assert {(tuple(r["tokens"]), r["label"]) for r in model.collect()} == {(("h:0",), "block"), (("h:a",), "allow")}


def test_url_edges(spark):
    rows = [(1, None, "h", "v"), (1, None, "h", "v"), (2, "x://" + "a" * 100_000 + ".com/" + "p/" * 50_000, "h", "v"), (None, "x://net/es/", None, None), (3, "", None, None)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, host string, verdict string")
    got = url_filter.judged(pages, ["page_id", "host", "verdict"])
    assert got.columns == ["page_id", "host", "path", "rule", "verdict"]
    assert sorted((r["page_id"] or 0, len(r["host"]), r["rule"] or "", r["verdict"]) for r in got.collect()) == [(0, 3, "net/es/", "block"), (1, 0, "", "allow"), (1, 0, "", "allow"), (2, 100_004, "com/", "allow"), (3, 0, "", "allow")]
