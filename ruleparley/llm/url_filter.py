"""URL filters: a rule list first, then association rules mined by FP-growth. DataFrame functions and Spark's own FP-growth only."""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.llm.common import lookup_join, materialize, table

#: (verdict, host, path) of the contract's list.
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
MIN_SUPPORT = 0.005
MIN_CONFIDENCE = 0.8
#: Labelled rows that a mining run takes in expectation, chosen by a hash of the row.
SAMPLE_ROWS = 1_000_000
#: Tokens of a URL that mining looks at, the most frequent; and tokens that a rule may ask for. They bound the patterns.
MAX_TOKENS = 16
MAX_PATTERN = 6
OUTPUTS = ("host", "path", "rule", "verdict")
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)(.*)$"


def host_of(url: Column) -> Column:
    """After the first :// up to /, ?, # or the end, A-Z lower-cased; empty for null or no ://."""
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), PARTS, 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), PARTS, 2)


def listed(host: Column, path: Column, rules=RULES) -> Column:
    """Struct (rule, verdict) of the longest rule that fits the host or a parent domain and starts the path; null if none."""
    ranked = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
    found = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, h, p in reversed(ranked):
        fits = ((host == h) | F.endswith(host, F.lit("." + h))) & F.startswith(path, F.lit(p))
        found = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(found)
    return found


def url_tokens(url: Column) -> Column:
    """Distinct tokens: host labels, words of path segments, suffix, parameter names, scheme and the number of labels. Digits are one token."""
    host, path = host_of(url), path_of(url)
    rest = F.regexp_extract(F.coalesce(url, F.lit("")), PARTS, 3)
    tag = lambda kind, a: F.transform(a, lambda x: F.concat(F.lit(kind), x))
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    segments = F.filter(F.split(F.regexp_replace(F.lower(path), r"[0-9]+", "0"), r"[/\-_.]+"), lambda x: x != "")
    names = F.regexp_extract_all(rest, F.lit(r"[?&]([^=&#]+)"), F.lit(1))
    scheme = F.array(F.concat(F.lit("s:"), F.lower(F.substring_index(F.coalesce(url, F.lit("")), "://", 1))), F.concat(F.lit("n:"), F.size(labels).cast("string")))
    return F.when(host == "", F.array().cast("array<string>")).otherwise(F.array_distinct(F.concat(tag("h:", labels), tag("p:", segments), tag("q:", names), scheme)))


MINED = "tokens array<string>, label string, confidence double, support double"


def mining_rows(labelled: DataFrame, min_support: float, max_tokens: int) -> DataFrame:
    """items (frequent tokens and the label) of labelled (tokens, label).

    Of tokens that stand on just the same rows the first stands for all: they say the same,
    and their combinations would be as many as their subsets. A row is told by a number that
    is written with it.
    """
    rows = materialize(labelled.select("tokens", "label", F.monotonically_increasing_id().alias("_row")), "labelled")
    least = min_support * rows.count()
    each = rows.select("_row", F.explode("tokens").alias("token"))
    where = [F.bit_xor(F.xxhash64(F.lit(k), "_row")).alias(f"_where_{k}") for k in (1, 2)]
    tokens = each.groupBy("token").agg(F.count("*").alias("n"), *where).where(F.col("n") >= least)
    tokens = materialize(tokens.groupBy("n", "_where_1", "_where_2").agg(F.min("token").alias("token")).select("token", "n"), "frequent_tokens")
    held = each.join(tokens, "token").groupBy("_row").agg(F.sort_array(F.collect_list(F.struct((-F.col("n")).alias("n"), "token"))).alias("held"))
    chosen = F.transform(F.slice("held", 1, max_tokens), lambda t: t["token"])
    return rows.join(held, "_row").select(F.concat(chosen, F.array(F.concat(F.lit("label="), "label"))).alias("items"))


def mined(labelled: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, max_tokens: int = MAX_TOKENS, max_pattern: int = MAX_PATTERN) -> DataFrame:
    """Rules (MINED: token set => label) from labelled (tokens, label), by FP-growth. All that remain are kept.

    Pruned by support and confidence, and where a part of a rule's tokens already says the
    same with no less confidence. No labelled row, or none frequent, gives no rule.
    """
    spark = labelled.sparkSession
    if labelled.isEmpty():
        return spark.createDataFrame([], MINED)
    rows = materialize(mining_rows(labelled, min_support, max_tokens), "mining_rows")
    if rows.isEmpty():
        return spark.createDataFrame([], MINED)
    model = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(rows)
    said = F.get("consequent", F.lit(0))
    found = model.associationRules.where(F.startswith(said, F.lit("label=")) & ~F.exists("antecedent", lambda t: F.startswith(t, F.lit("label="))))
    found = found.where(F.size("antecedent") <= max_pattern).select(F.sort_array("antecedent").alias("tokens"), F.substring(said, 7, 1000).alias("label"), "confidence", "support")
    found = materialize(found, "found_rules")
    parts = F.explode(F.expr("sequence(1, shiftleft(1, size(tokens)) - 2)")).alias("mask")
    part = F.filter("tokens", lambda x, i: F.getbit("mask", i) == 1)
    smaller = found.where(F.size("tokens") > 1).select("tokens", "label", "confidence", parts).select(F.col("tokens").alias("whole"), "label", F.col("confidence").alias("own"), part.alias("tokens"))
    told = smaller.join(found.select("tokens", "label", "confidence"), ["tokens", "label"]).where("confidence >= own")
    return found.join(told.select(F.col("whole").alias("tokens"), "label").distinct(), ["tokens", "label"], "left_anti").select("tokens", "label", "confidence", "support")


def verdicts(asked: DataFrame, rules: DataFrame) -> DataFrame:
    """(key, verdict) of asked (key, tokens): the most confident rule all of whose tokens are there (then the better supported, then block); no row if none.

    Each token looks up the rules that ask for it; a rule holds if it is found as often as it has tokens.
    """
    numbered = materialize(rules.withColumn("id", F.monotonically_increasing_id()), "rules")
    weight = F.struct("confidence", "support", F.col("label").alias("verdict"))
    needs = numbered.select(F.explode("tokens").alias("token"), F.struct("id", F.size("tokens").alias("n"), weight.alias("weight")).alias("r"))
    each = asked.select("key", F.explode("tokens").alias("token"))
    index = needs.groupBy("token").agg(F.collect_list("r").alias("found"))
    index = index.join(each.groupBy("token").agg(F.count("*").alias("rows")), "token")
    hits = lookup_join(each, materialize(index, "postings"), "token", "rows").select("key", F.explode("found").alias("r")).select("key", "r.*")
    held = hits.groupBy("key", "id", "n", "weight").agg(F.count("*").alias("met")).where("met = n")
    return held.groupBy("key").agg(F.max("weight").alias("best")).select("key", F.col("best.verdict").alias("verdict"))


def judged(pages: DataFrame, keep: list[str], url_col: str = "url", rules=RULES, sample_rows: int = SAMPLE_ROWS, **options) -> DataFrame:
    """keep, host, path, rule and verdict of every URL: the list's, else the mined rules', else allow.

    The list's own decisions label the URLs that the miner learns from. A null URL, or one
    without ://, has an empty host and path and is allowed unless a rule says otherwise.
    Repeated rows come out alike, an empty table gives none, and kept columns with the
    outputs' names give way.
    """
    keep = [c for c in keep if c.lower() not in OUTPUTS]
    url = F.col("_ruleparley_url")
    rows = pages.select(*keep, F.col(url_col).alias("_ruleparley_url")).withColumns({"host": host_of(url), "path": path_of(url)})
    rows = rows.withColumn("_listed", listed(F.col("host"), F.col("path"), rules)).withColumn("_tokens", F.sort_array(url_tokens(url)))
    open_key = F.md5(F.concat_ws("\n", "_tokens").cast("binary"))
    rows = materialize(rows.withColumn("_key", F.when(F.col("_listed").isNull(), open_key).otherwise("")), "urls")
    labelled = rows.where(F.col("_listed").isNotNull())
    share = min(1.0, sample_rows / max(1, labelled.count()))
    chosen = labelled.where(F.pmod(F.xxhash64(F.lit("mine"), *keep, url), F.lit(1 << 20)) < int(share * (1 << 20)))
    model = mined(chosen.select(F.col("_tokens").alias("tokens"), F.col("_listed.verdict").alias("label")), **options)
    asked = materialize(rows.where(F.col("_listed").isNull()).groupBy("_key").agg(F.any_value("_tokens").alias("tokens"), F.count("*").alias("_rows")), "open_urls")
    told = verdicts(asked.select(F.col("_key").alias("key"), "tokens"), model)
    told = told.join(asked.select(F.col("_key").alias("key"), "_rows"), "key").select(F.col("key").alias("_key"), F.col("verdict").alias("_mined"), "_rows")
    out = lookup_join(rows.drop("_tokens"), materialize(told, "verdicts"), "_key", "_rows")
    verdict = F.coalesce("_listed.verdict", "_mined", F.lit("allow"))
    return out.select(*keep, "host", "path", F.col("_listed.rule").alias("rule"), verdict.alias("verdict"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "pages"), ["page_id"])
