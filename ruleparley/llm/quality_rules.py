"""Quality rules whose cutoffs carry a proven bound on false rejections. DataFrame functions only."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import BLANKS, WORD, materialize, table

WINDOW = 5
MIN_WORDS = 10
#: Largest share of good documents that all rules together may reject in a stratum, and the chance that this fails anywhere.
RISK = 0.02
DELTA = 0.05
#: Strata whose cutoffs are broadcast; more are joined by shuffle.
BROADCAST_STRATA = 4096

#: Rules, each high for bad texts, with cutoffs from loose to tight: a text above a certified cutoff goes.
RULES: dict[str, tuple[float, ...]] = {
    "symbols_per_word": (2.0, 1.5, 1.0, 0.75, 0.5, 0.3, 0.2, 0.1),
    "duplicate_line_share": (0.9, 0.75, 0.6, 0.5, 0.4, 0.3, 0.2, 0.1),
    "repeated_word_share": (0.18, 0.15, 0.12, 0.1, 0.08, 0.06, 0.05, 0.04),
    "upper_case_share": (0.95, 0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3),
    "exclamations_per_word": (2.0, 1.5, 1.0, 0.75, 0.5, 0.3, 0.2, 0.1),
    "mean_word_length": (30.0, 25.0, 20.0, 16.0, 14.0, 12.0, 11.0, 10.0),
}
MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_exclamations"]


def _pairs(left: Column, right: Column, step: int) -> Column:
    """Hashes of left[i] with right[i + step]."""
    n = F.greatest(F.size(right) - step, F.lit(0))
    return F.zip_with(F.slice(left, F.lit(1), n), F.slice(right, F.lit(step + 1), n), lambda a, b: F.xxhash64(a, b))


def measured(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with MEASURES (bigint) added, in place of columns so named; a null text has none of anything.

    A window is known by a 64-bit hash built from its words' hashes, inside one text only: with 10^6
    windows two unequal ones meet with a chance below 10^-7. Nothing is shuffled or exploded.
    """
    docs = docs.drop(*MEASURES)
    text = F.coalesce(F.col(text_col), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(WORD))
    out = docs.withColumn("_words", F.array_remove(F.split(text, BLANKS), "")).withColumn("_lines", lines)
    out = out.withColumn("_hashes", F.transform("_words", lambda w: F.xxhash64(w)))
    out = out.withColumn("_two", _pairs(F.col("_hashes"), F.col("_hashes"), 1))
    out = out.withColumn("_four", _pairs(F.col("_two"), F.col("_two"), 2))
    out = out.withColumn("_windows", _pairs(F.col("_four"), F.col("_hashes"), 4))
    repeats = F.size("_windows") > F.size(F.array_distinct("_windows"))
    keyed = F.sort_array(F.transform("_windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    out = out.withColumn("_keyed", F.when(repeats, keyed))
    next_to = lambda i: F.get("_keyed", i)["h"]
    twice = F.filter("_keyed", lambda s, i: next_to(i + 1).eqNullSafe(s["h"]) | next_to(i - 1).eqNullSafe(s["h"]))
    starts = F.sort_array(F.transform(twice, lambda s: s["i"]))
    covered = F.aggregate(
        starts,
        F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last")),
        lambda a, p: F.struct((a["n"] + F.least(F.lit(WINDOW), p - a["last"])).alias("n"), p.alias("last")),
        lambda a: a["n"],
    )
    measures = {
        "n_words": F.size("_words"),
        "word_chars": F.char_length(F.concat_ws("", "_words")),
        "n_symbols": F.regexp_count(text, F.lit("[#*$%&|<>]")),
        "n_dup_lines": F.size("_lines") - F.size(F.array_distinct("_lines")),
        "n_repeat_words": F.coalesce(F.when(F.col("_keyed").isNotNull(), covered), F.lit(0)),
        "n_lines": F.size("_lines"),
        "n_upper": F.regexp_count(text, F.lit("[A-Z]")),
        "n_exclamations": F.regexp_count(text, F.lit("!")),
    }
    row = F.struct(*[c.cast("long").alias(k) for k, c in measures.items()])
    return out.select(*docs.columns, F.inline(F.array(row)))  # generated, so that a filter on measures doesn't repeat their making


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def rule_values() -> dict[str, Column]:
    def over(a: str, b: str) -> Column:
        return F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)

    return {
        "symbols_per_word": over("n_symbols", "n_words"),
        "duplicate_line_share": over("n_dup_lines", "n_lines"),
        "repeated_word_share": over("n_repeat_words", "n_words"),
        "upper_case_share": over("n_upper", "word_chars"),
        "exclamations_per_word": over("n_exclamations", "n_words"),
        "mean_word_length": over("word_chars", "n_words"),
    }


def log_binomial_tail(n: Column, k: Column, p: float) -> Column:
    """ln P(Bin(n, p) <= k), exact but for rounding, summed in log space; 0 from the mean on, where no test passes."""
    first = n * F.lit(math.log1p(-p))

    def add(a: Column, i: Column) -> Column:
        term = a["term"] + F.log((n - i + 1) / i) + F.lit(math.log(p) - math.log1p(-p))
        top = F.greatest(term, a["sum"])
        return F.struct(term.alias("term"), (top + F.log1p(F.exp(F.least(term, a["sum"]) - top))).alias("sum"))

    steps = F.when(k > 0, F.sequence(F.lit(1).cast("long"), k)).otherwise(F.array().cast("array<bigint>"))
    tail = F.aggregate(steps, F.struct(first.alias("term"), first.alias("sum")), add, lambda a: a["sum"])
    return F.when(k >= n * F.lit(p), F.lit(0.0)).otherwise(tail)


def certified_cutoffs(labelled: DataFrame, risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """(stratum, rule, cutoff): for each, the tightest certified cutoff that still catches more of the bad.

    ``labelled`` has stratum, quality and MEASURES of the holdout. A rule's share of the risk is
    risk/rules, so the union of all rules stays within ``risk``. Its cutoffs are tested from
    loose to tight by the exact binomial test of "rejects more good documents than that";
    the order is fixed and rejections only grow, so a rule needs no correction within its
    own sequence, and delta is shared by rules and strata (Bonferroni). A stratum with too
    few labels certifies nothing and loses nothing.
    """
    values = rule_values()
    good = F.col("quality") == 1
    counts = [
        F.struct(
            F.lit(rule).alias("rule"), F.lit(cut).alias("cutoff"),
            F.count_if(good & (values[rule] > cut)).alias("good_hit"), F.count_if(~good & (values[rule] > cut)).alias("bad_hit"),
        )
        for rule, cuts in RULES.items() for cut in cuts
    ]
    held = labelled.where(~base_failed() & F.col("quality").isNotNull())
    by = held.groupBy("stratum").agg(F.count_if(good).alias("good"), F.count_if(~good).alias("bad"), F.array(*counts).alias("tests"))
    tests = by.withColumn("strata", F.expr("count(*) over ()")).select("*", F.inline("tests"))
    tail = log_binomial_tail(F.col("good"), F.col("good_hit"), risk / len(RULES))
    passed = tests.where((tail <= F.log(F.lit(delta / len(RULES)) / F.col("strata"))) & (F.col("bad_hit") * F.col("good") > F.col("good_hit") * F.col("bad")))
    best = F.max_by("cutoff", F.struct("bad_hit", -F.col("good_hit"), "cutoff"))
    return passed.groupBy("stratum", "rule").agg(best.alias("cutoff"))


def stratum(docs: DataFrame, col: str = "lang") -> Column:
    """The stratum of a row; null is one of its own, like the empty name."""
    return F.coalesce(F.col(col), F.lit(""))


def judged(rows: DataFrame, cutoffs: DataFrame) -> DataFrame:
    """rows (stratum, MEASURES) with base_failed and kept."""
    cutoffs = materialize(cutoffs, "cutoffs")
    wide = cutoffs.groupBy("stratum").agg(*[F.max(F.when(F.col("rule") == r, F.col("cutoff"))).alias(f"_cut_{r}") for r in RULES])
    few = cutoffs.select("stratum").distinct().count() <= BROADCAST_STRATA
    out = rows.join(F.broadcast(wide) if few else wide, "stratum", "left").withColumn("base_failed", base_failed())
    hit = F.lit(False)
    for rule, value in rule_values().items():
        hit = hit | F.coalesce(value > F.col(f"_cut_{rule}"), F.lit(False))
    return out.withColumn("kept", ~F.col("base_failed") & ~hit).drop(*[f"_cut_{r}" for r in RULES])


def with_labels(rows: DataFrame, labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The labelled rows with quality; an id labelled twice counts by its largest label, null ids are unlabelled."""
    known = labels.groupBy(F.col(id_col).alias("_label_id")).agg(F.max("quality").alias("quality"))
    return rows.join(known, rows[id_col] == known["_label_id"]).drop("_label_id")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: rejected documents go. Documents are measured once and written with their measures; labels meet the measures alone, and no text is shuffled."""
    labels = table(spark, sf_dir, "labels").select("doc_id", "quality")
    named = docs.select(F.struct(*docs.columns).alias("_doc"), "doc_id", "text", stratum(docs).alias("stratum"))
    rows = materialize(measured(named).drop("text"), "measured")
    holdout = with_labels(rows.drop("_doc"), labels)
    return judged(rows, certified_cutoffs(holdout)).where("kept").select("_doc.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rows = materialize(measured(docs.select("doc_id", "text", stratum(docs).alias("stratum"))).drop("text"), "measures")
    holdout = with_labels(rows, table(spark, sf_dir, "labels").select("doc_id", "quality"))
    found = judged(rows, certified_cutoffs(holdout))
    return found.select("doc_id", *MEASURES[:5], "base_failed", "kept")


def _sql() -> str:
    """DuckDB SQL of the query: measures by unnesting windows, the binomial tail by log-gamma."""
    over = lambda a, b: f"CASE WHEN {b} > 0 THEN {a} / {b} ELSE 0 END"
    values = {
        "symbols_per_word": over("n_symbols", "n_words"), "duplicate_line_share": over("n_dup_lines", "n_lines"), "repeated_word_share": over("n_repeat_words", "n_words"),
        "upper_case_share": over("n_upper", "word_chars"), "exclamations_per_word": over("n_exclamations", "n_words"), "mean_word_length": over("word_chars", "n_words"),
    }
    cuts = ", ".join(f"('{rule}', {cut}::DOUBLE)" for rule, all_cuts in RULES.items() for cut in all_cuts)
    long = " UNION ALL ".join(f"SELECT doc_id, stratum, base_failed, '{rule}' AS rule, ({v})::DOUBLE AS v FROM m" for rule, v in values.items())
    p = RISK / len(RULES)
    return f"""
WITH w AS (
  SELECT doc_id, coalesce(lang, '') AS stratum, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{WORD}') AS words,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '{WORD}')) AS lines FROM documents),
windows AS (SELECT doc_id, i, list_slice(words, i, i + {WINDOW - 1}) AS k FROM (SELECT doc_id, words, unnest(range(1, len(words) - {WINDOW - 2})) AS i FROM w)),
twice AS (SELECT doc_id, k FROM windows GROUP BY ALL HAVING count(*) > 1),
covered AS (SELECT doc_id, count(DISTINCT i + o)::BIGINT AS n FROM windows JOIN twice USING (doc_id, k) CROSS JOIN (SELECT unnest(range({WINDOW})) AS o) GROUP BY doc_id),
b AS (
  SELECT w.doc_id, stratum, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars,
         len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
         coalesce(covered.n, 0)::BIGINT AS n_repeat_words, len(lines)::BIGINT AS n_lines,
         len(regexp_extract_all(t, '[A-Z]'))::BIGINT AS n_upper, len(regexp_extract_all(t, '!'))::BIGINT AS n_exclamations
  FROM w LEFT JOIN covered ON covered.doc_id = w.doc_id),
m AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM b),
long AS ({long}),
known AS (SELECT doc_id, max(quality) AS quality FROM labels GROUP BY doc_id),
held AS (SELECT long.*, quality FROM long JOIN known USING (doc_id) WHERE NOT base_failed AND quality IS NOT NULL),
tests AS (
  SELECT stratum, rule, cutoff, count(*) FILTER (quality = 1) AS good, count(*) FILTER (quality <> 1) AS bad,
         count(*) FILTER (quality = 1 AND v > cutoff) AS good_hit, count(*) FILTER (quality <> 1 AND v > cutoff) AS bad_hit
  FROM held JOIN (VALUES {cuts}) c(rule, cutoff) USING (rule) GROUP BY ALL),
tailed AS (
  SELECT *, (SELECT count(DISTINCT stratum) FROM held) AS strata,
         CASE WHEN good_hit >= good * {p!r}::DOUBLE THEN 0 ELSE ln(list_sum(list_transform(range(0, good_hit + 1), lambda i:
           exp(lgamma(good + 1) - lgamma(i + 1) - lgamma(good - i + 1) + i * {math.log(p)!r}::DOUBLE + (good - i) * {math.log1p(-p)!r}::DOUBLE)))) END AS tail
  FROM tests),
cuts AS (
  SELECT stratum, rule, arg_max(cutoff, bad_hit * 1e12 - good_hit * 1e3 + cutoff) AS cutoff FROM tailed
  WHERE tail <= ln({DELTA / len(RULES)!r}::DOUBLE / strata) AND bad_hit * good > good_hit * bad GROUP BY ALL),
hit AS (SELECT DISTINCT doc_id FROM long JOIN cuts USING (stratum, rule) WHERE v > cutoff)
SELECT m.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND hit.doc_id IS NULL AS kept
FROM m LEFT JOIN hit ON hit.doc_id = m.doc_id
"""


SQL = _sql()
