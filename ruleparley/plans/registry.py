"""Named queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.operators import baselines, candidates, counting, ledger, negotiate, rules, sites
from ruleparley.operators.confidence import negotiate_flat
from ruleparley.operators.counting import label_of
from ruleparley.plans import experiments, oracles
from ruleparley.plans.durable import durable, small
from ruleparley.plans.runs import ATTRS, BRANDS, DAYS, FEW, LINES, MADE, MAIN, SKEWED, WORDS, Fixture, placed, run, spec_of
from ruleparley.spec import Encoding, Schedule, Threshold

Query = Callable[[SparkSession, str], DataFrame]
SERIAL = Schedule(kind="serial")
STRONGEST = Schedule(kind="strongest_voice")
BUFFERED = Schedule(kind="buffered", buffer_bytes=96)


def priced(rating, site):
    """Ratings of sites whose messages cost more are worth less."""
    return rating / (1 + F.pmod(F.crc32(site.cast("binary")), F.lit(3)))


def baskets_long(f: Fixture) -> Query:
    """tid, number of items, item: the baskets themselves."""
    return lambda spark, sf_dir: placed(spark, sf_dir, f).select(F.col("tid").cast("string").alias("tid"), "site", F.size("items").cast("long").alias("n_items"), F.explode("items").alias("item"))


def baskets_by_size(f: Fixture) -> Query:
    def query(spark, sf_dir):
        return placed(spark, sf_dir, f).groupBy("site", F.size("items").cast("long").alias("n_items")).agg(F.count("*").alias("baskets"))

    return query


def site_sizes(f: Fixture) -> Query:
    return lambda spark, sf_dir: sites.sizes(placed(spark, sf_dir, f))


def _level(spark, sf_dir, f: Fixture, level: int) -> tuple[DataFrame, DataFrame]:
    """tx and the candidates of a level, from the exact frequent sets below it."""
    tx = placed(spark, sf_dir, f).select("site", "items")
    if level == 1:
        return tx, candidates.first(tx)
    below = run(spark, sf_dir, f, "exact").itemsets.where(F.size("items") == level - 1)
    return tx, candidates.next_candidates(below.select("items"))


def local_support(f: Fixture, level: int, engine: str = "arrow") -> Query:
    def query(spark, sf_dir):
        tx, cands = _level(spark, sf_dir, f, level)
        found = counting.singletons(tx) if level == 1 else counting.local_support(tx, durable(cands), engine)
        return found.select("site", F.col("cand").alias("itemset"), "x")

    return query


def candidate_sets(f: Fixture, level: int) -> Query:
    return lambda spark, sf_dir: _level(spark, sf_dir, f, level)[1].select(F.col("cand").alias("itemset"))


def frequent(f: Fixture, method: str, schedule: Schedule = Schedule(), stage2: str = "flat") -> Query:
    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, method, schedule, stage2).itemsets
        named = label_of(F.col("items")).alias("itemset")
        return found.select(named) if method in ("threshold_only", "combined") else found.select(named, "support")

    return query


def rule_set(f: Fixture, method: str, schedule: Schedule = Schedule(), stage2: str = "flat", confidence: Threshold = Threshold(1, 2), second: Schedule | None = None) -> Query:
    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, method, schedule, stage2, confidence, second).rules
        out = found.select(label_of(F.col("ante")).alias("antecedent"), label_of(F.array_except("whole", "ante")).alias("consequent"), "ante_support", "support")
        return out.drop("ante_support", "support") if method in ("threshold_only", "combined") else out

    return query


def cost(f: Fixture, method: str, schedule: Schedule = Schedule(), stage2: str = "flat") -> Query:
    """Messages, bytes and passes a level (0: the rules)."""

    def query(spark, sf_dir):
        return ledger.totals(run(spark, sf_dir, f, method, schedule, stage2).ledger, Encoding(), "level")

    return query


def spent(f: Fixture, method: str, schedule: Schedule = Schedule()) -> Query:
    """Messages and bytes of a level."""
    return lambda spark, sf_dir: ledger.totals(run(spark, sf_dir, f, method, schedule).ledger, Encoding(), "level").where("messages > 0").drop("passes")


def behaviour(f: Fixture, method: str, schedule: Schedule = Schedule()) -> Query:
    return lambda spark, sf_dir: ledger.behaviour(run(spark, sf_dir, f, method, schedule).ledger)


def level_facts(f: Fixture) -> Query:
    """Candidates, those that some site finds frequent, and frequent ones of each level."""

    def query(spark, sf_dir):
        rows = [(x["level"], x["candidates"], x["polled"], x["frequent"]) for x in run(spark, sf_dir, f, "polling_site").levels]
        return spark.createDataFrame(rows, "level int, candidates long, polled long, frequent long")

    return query


def cost_all_counts(f: Fixture) -> Query:
    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, "all_counts")
        sums = ledger.totals(found.ledger, Encoding(), "level").drop("passes")
        return sums.join(_facts(spark, found, "candidates"), "level").select("level", "candidates", "messages", "bytes")

    return query


def cost_polling(f: Fixture) -> Query:
    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, "polling_site")
        sums = ledger.totals(found.ledger, Encoding(), "level").drop("passes")
        return sums.join(_facts(spark, found, "polled"), "level").select("level", "polled", "messages", "bytes")

    return query


def _facts(spark, found, name: str) -> DataFrame:
    return spark.createDataFrame([(x["level"], x[name]) for x in found.levels], f"level int, {name} long")


def _said(spark, sf_dir, f: Fixture, method: str = "negotiated", schedule: Schedule = Schedule()) -> DataFrame:
    found = run(spark, sf_dir, f, method, schedule)
    return ledger.named(found.ledger.where("kind = 'count'"), found.names).withColumn("itemset", label_of(F.col("items")))


def ledger_in_rounds(f: Fixture, schedule: Schedule = Schedule()) -> Query:
    return lambda spark, sf_dir: _said(spark, sf_dir, f, "negotiated", schedule).select("round", "level", "site", "itemset", "x", F.round("rating", 6).alias("rating"))


def ledger_of(f: Fixture, method: str, schedule: Schedule) -> Query:
    return lambda spark, sf_dir: _said(spark, sf_dir, f, method, schedule).select("level", "round", "seq", "site", "itemset", "kind", "x", "rating")


def first_guess(f: Fixture) -> Query:
    return lambda spark, sf_dir: _said(spark, sf_dir, f).where("round = 1").select("level", "site", "itemset", "x")


def second_board(f: Fixture) -> Query:
    def query(spark, sf_dir):
        t = spec_of(f).min_support
        first = _said(spark, sf_dir, f).where("round = 1")
        return negotiate.fold(first.withColumn("cand", F.struct("level", "itemset")), t).select("cand.level", "cand.itemset", "s", "d_g", "n_g")

    return query


def audit(f: Fixture, method: str, schedule: Schedule = Schedule()) -> Query:
    """Messages of a ledger that were not due: the counts of all candidates are made anew."""

    def query(spark, sf_dir):
        spec = spec_of(f, schedule)
        found = run(spark, sf_dir, f, method, schedule)
        tx = placed(spark, sf_dir, f).select("site", "items")
        counts = counting.local_support(tx, found.names.select("cand", "items"), "sql")
        total = sites.sizes(tx).agg(F.sum("d")).first()[0]
        return ledger.audit(found.ledger, counts, spec.min_support, total)

    return query


def probabilities(f: Fixture, level: int) -> Query:
    def query(spark, sf_dir):
        tx, cands = _level(spark, sf_dir, f, level)
        where, cands = durable(sites.sizes(tx)), durable(cands)
        counts = counting.singletons(tx) if level == 1 else counting.local_support(tx, cands)
        return ledger.pr_above_potential(counts.join(small(where), "site"), cands, where.count(), spec_of(f).min_support)

    return query


def influences(f: Fixture, level: int) -> Query:
    def query(spark, sf_dir):
        tx, cands = _level(spark, sf_dir, f, level)
        counts = counting.local_support(tx, durable(cands)).join(small(sites.sizes(tx)), "site")
        return ledger.influence(counts).select(F.col("cand").alias("itemset"), "site", F.round("influence", 4).alias("influence"))

    return query


def wasted(f: Fixture, schedule: Schedule = Schedule()) -> Query:
    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, "negotiated", schedule)
        rows = ledger.wasted(found.ledger, _frequent_keys(found), spec_of(f).min_support)
        return rows.withColumns({c: F.round(c, 9) for c in ("strong_distance", "weak_distance")})

    return query


def wasted_bound(f: Fixture) -> Query:
    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, "negotiated", SERIAL)
        return ledger.wasted_bound(found.ledger, _frequent_keys(found), spec_of(f).min_support)

    return query


def _frequent_keys(found) -> DataFrame:
    return found.names.join(found.itemsets.select("items"), "items", "left_semi").select("cand")


def utilisation(f: Fixture, method: str = "negotiated", size: int | None = 96) -> Query:
    return lambda spark, sf_dir: ledger.utilisation(run(spark, sf_dir, f, method).ledger, Encoding(), size).withColumn("utilisation", F.round("utilisation", 9))


def accuracy(f: Fixture, method: str, schedule: Schedule = Schedule()) -> Query:
    """Itemsets and rules of a method against those of FP-growth over the baskets."""

    def query(spark, sf_dir):
        def answer(itemsets, found):
            sets = itemsets.select(F.lit("set").alias("what"), F.to_json(F.struct("items")).alias("value"))
            return sets.unionByName(found.select(F.lit("rule").alias("what"), F.to_json(F.struct("ante", "whole")).alias("value")))

        mined = run(spark, sf_dir, f, method, schedule)
        spec = spec_of(f)
        truth = durable(baselines.fpgrowth_check(placed(spark, sf_dir, f).select("items"), spec))
        return ledger.disagreements(answer(mined.itemsets, mined.rules), answer(truth, rules.from_counts(truth, spec.min_confidence)))

    return query


def polled_rules(f: Fixture) -> Query:
    """Rules that the polling style would count: some site finds them confident."""

    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, "exact")
        tx = placed(spark, sf_dir, f).select("site", "items")
        sets = durable(found.itemsets.select(label_of(F.col("items")).alias("cand"), "items"))
        counts = counting.local_support(tx, sets, spec_of(f).engine).join(small(sites.sizes(tx)), "site")
        asked = rules.enumerate_rules(found.itemsets.select("items")).select(label_of(F.col("ante")).alias("ante"), label_of(F.col("whole")).alias("whole"))
        polled = baselines.polled_rules(asked, durable(counts), sites.sizes(tx), spec_of(f).min_confidence)
        return polled.select(F.col("ante").alias("antecedent"), "whole")

    return query


def measured_rules(f: Fixture) -> Query:
    """The ten most confident rules with confidence, lift and leverage (top-k is the feature)."""

    def query(spark, sf_dir):
        found = run(spark, sf_dir, f, "exact")
        total = placed(spark, sf_dir, f).count()
        out = rules.top_rules(rules.measures(found.rules, found.itemsets, total), 10)
        return out.select(label_of(F.col("ante")).alias("antecedent"), label_of(F.col("consequent")).alias("consequent"), "support", F.round("confidence", 6).alias("confidence"), F.round("lift", 6).alias("lift"), F.round("leverage", 9).alias("leverage"))

    return query


def worked_example(spark: SparkSession, sf_dir: str, word: str = "as") -> DataFrame:
    """One itemset, a word, at the sites that the documents' languages are, support 1/2, strongest voice first."""
    t = Threshold(1, 2)
    per = durable(placed(spark, sf_dir, WORDS).groupBy("site").agg(F.count("*").alias("d"), F.count_if(F.array_contains("items", word)).alias("x")))
    n, total = per.agg(F.count("*"), F.coalesce(F.sum("d"), F.lit(0))).first()
    local = per.where("x > 0").select("site", F.lit("0").alias("cand"), "x", "d")
    talk = negotiate.settle(negotiate.Support(local, per.select("site", "d"), t, total, STRONGEST), STRONGEST, Encoding(), n)
    said = talk.ledger()
    if said is None:
        return spark.createDataFrame([], "round int, site string, x long")
    return said.select("round", "site", "x")


def confidence_examples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Messages that a rule costs if no site finds it confident, and if all do; confidence 1/2, serial ring."""
    cases = {"below everywhere": ((10, 1), (10, 2), (9, 1)), "above everywhere": ((10, 8), (10, 9), (9, 7))}
    where = spark.createDataFrame([(str(i), 20) for i in range(3)], "site string, d long")
    asked = spark.createDataFrame([("0", "0|1")], "ante string, whole string")
    rows = []
    for name, counts in cases.items():
        cells = [(str(i), key, x, 20) for i, pair in enumerate(counts) for key, x in zip(("0", "0|1"), pair, strict=True)]
        local = spark.createDataFrame(cells, "site string, cand string, x long, d long")
        yes, said, _ = negotiate_flat(asked, local, where, local.limit(0), Threshold(1, 2), SERIAL, Encoding())
        rows.append((name, said.where("kind like 'rule%'").count(), yes.count()))
    return spark.createDataFrame(rows, "case string, messages long, confident long")


def registry() -> tuple[dict[str, Query], dict[str, str]]:
    """All queries, and the SQL of those that have one."""
    queries: dict[str, Query] = {}
    sql: dict[str, str] = {}

    def add(name: str, query: Query, text: str | None = None) -> None:
        queries[name] = query
        if text:
            sql[name] = text

    placements = [MAIN, BRANDS, LINES, DAYS, WORDS, SKEWED, ATTRS]
    placements += [Fixture("customer_brand", "one", 50), Fixture("embed_sign", "label", 20), Fixture("page_tags", "hash8", 30), Fixture("conv_words", "hash8", 40), Fixture("kv_events", "hash8", 3)]
    placements += [Fixture("order_ptype", "region", 12), Fixture("order_ptype", "customer", 12), Fixture("doc_words", "source", 40, 3)]
    for f in placements:
        add(f"baskets_{f.label}", baskets_by_size(f), oracles.baskets_by_size(f))
    for f in (MAIN, BRANDS, DAYS, ATTRS, SKEWED, WORDS):
        add(f"basket_items_{f.label}", baskets_long(f), oracles.baskets_long(f))
    for f in (MAIN, SKEWED, Fixture("doc_words", "lang", 40, 3)):
        add(f"site_sizes_{f.label}", site_sizes(f), oracles.site_sizes(f))
    for f in (MAIN, BRANDS):
        for level in (1, 2):
            add(f"local_support_l{level}_{f.label}", local_support(f, level), oracles.local_support(f, level))
        add(f"candidates_l2_{f.label}", candidate_sets(f, 2), oracles.candidates(f, 2))
    add(f"local_support_sql_l2_{MAIN.label}", local_support(MAIN, 2, "sql"), oracles.local_support(MAIN, 2))
    add(f"candidates_l3_{MAIN.label}", candidate_sets(MAIN, 3), oracles.candidates(MAIN, 3))
    for f in (MAIN, BRANDS, LINES, DAYS, WORDS, SKEWED):
        # The SQL ends at four levels; WORDS has seven, which tests compare with FP-growth.
        text = lambda sql, f=f: None if f == WORDS else sql(f)
        add(f"frequent_exact_{f.label}", frequent(f, "exact"), text(oracles.frequent))
        add(f"frequent_negotiated_{f.label}", frequent(f, "negotiated"), text(oracles.frequent))
        add(f"rules_exact_{f.label}", rule_set(f, "exact"), text(oracles.rules))
        add(f"rules_negotiated_{f.label}", rule_set(f, "negotiated"), text(oracles.rules))
        add(f"cost_all_counts_{f.label}", cost_all_counts(f), text(oracles.cost_all_counts))
        add(f"cost_polling_{f.label}", cost_polling(f), text(oracles.cost_polling))
        add(f"ledger_unlimited_{f.label}", ledger_in_rounds(f), text(oracles.ledger_in_rounds))
        add(f"cost_negotiated_unlimited_{f.label}", spent(f, "negotiated"), text(oracles.cost_in_rounds))
        add(f"levels_{f.label}", level_facts(f), text(oracles.level_facts))
        add(f"wasted_{f.label}", wasted(f), text(oracles.wasted))
        add(f"utilisation_{f.label}", utilisation(f), text(oracles.utilisation))
    for f in (MAIN, BRANDS, SKEWED):
        add(f"frequent_gated_{f.label}", frequent(f, "leader_gated"), oracles.frequent(f))
        add(f"frequent_threshold_only_{f.label}", frequent(f, "threshold_only"), oracles.frequent(f, False))
        add(f"frequent_combined_{f.label}", frequent(f, "combined"), oracles.frequent(f, False))
        add(f"rules_flat_conf_{f.label}", rule_set(f, "threshold_only"), oracles.rules(f, support=False))
        add(f"rules_combined_{f.label}", rule_set(f, "combined"), oracles.rules(f, support=False))
        add(f"audit_ledger_{f.label}", audit(f, "negotiated"), oracles.NO_VIOLATIONS)
        add(f"cost_gated_unlimited_{f.label}", cost(f, "leader_gated"))
        add(f"cost_threshold_only_unlimited_{f.label}", cost(f, "threshold_only"))
    strongest = FEW.label + "_s12"
    add(f"ledger_negotiated_strongest_{strongest}", ledger_in_rounds(FEW, STRONGEST), oracles.ledger_in_rounds(FEW, 10, "strongest"))
    add(f"cost_negotiated_strongest_{strongest}", spent(FEW, "negotiated", STRONGEST), oracles.cost_in_rounds(FEW, 10, "strongest"))
    for order in ("cand", "random"):
        schedule = Schedule(kind="buffered", buffer_bytes=96, order=order)
        add(f"frequent_negotiated_by_{order}_{MAIN.label}", frequent(MAIN, "negotiated", schedule), oracles.frequent(MAIN))
        add(f"audit_negotiated_by_{order}_{MAIN.label}", audit(MAIN, "negotiated", schedule), oracles.NO_VIOLATIONS)
    for name, schedule in (("rounds", Schedule(kind="buffered", buffer_bytes=96, rating=priced)), ("serial", Schedule(kind="serial", rating=priced))):
        add(f"frequent_gated_priced_{name}_{MAIN.label}", frequent(MAIN, "leader_gated", schedule), oracles.frequent(MAIN))
        add(f"audit_gated_priced_{name}_{MAIN.label}", audit(MAIN, "leader_gated", schedule), oracles.NO_VIOLATIONS)
        add(f"cost_gated_priced_{name}_{MAIN.label}", cost(MAIN, "leader_gated", schedule))
    for name, walk, second in (("gated", "flat", Schedule(gate=True)), ("ordered", "flat", Schedule(kind="buffered", buffer_bytes=96)), ("gated_serial", "flat", Schedule(kind="serial", gate=True)), ("gated_pruned", "pruned", Schedule(gate=True))):
        add(f"rules_combined_second_{name}_{MAIN.label}", rule_set(MAIN, "combined", Schedule(), walk, Threshold(1, 2), second), oracles.rules(MAIN, support=False))
    add(f"rules_pruned_strict_{MAIN.label}", rule_set(MAIN, "threshold_only", stage2="pruned", confidence=Threshold(9, 10)), oracles.rules(MAIN, 9, 10, support=False))
    add(f"rules_pruned_conf_{MAIN.label}", rule_set(MAIN, "threshold_only", stage2="pruned"), oracles.rules(MAIN, support=False))
    add(f"rules_pruned_conf_{BRANDS.label}", rule_set(BRANDS, "threshold_only", stage2="pruned"), oracles.rules(BRANDS, support=False))
    for name, method, schedule, f in (
        ("negotiated_serial", "negotiated", SERIAL, MAIN), ("gated_serial", "leader_gated", SERIAL, MAIN), ("negotiated_strongest", "negotiated", STRONGEST, MAIN),
        ("negotiated_buffered96", "negotiated", BUFFERED, MAIN), ("gated_serial", "leader_gated", SERIAL, SKEWED),
    ):
        add(f"frequent_{name}_{f.label}", frequent(f, method, schedule), oracles.frequent(f))
        add(f"cost_{name}_{f.label}", cost(f, method, schedule))
        add(f"ledger_{name}_{f.label}", ledger_of(f, method, schedule))
        add(f"audit_{name}_{f.label}", audit(f, method, schedule), oracles.NO_VIOLATIONS)
        add(f"behaviour_{name}_{f.label}", behaviour(f, method, schedule))
    add(f"rules_flat_conf_serial_{MAIN.label}", rule_set(MAIN, "threshold_only", SERIAL), oracles.rules(MAIN, support=False))
    add(f"cost_threshold_only_serial_{MAIN.label}", cost(MAIN, "threshold_only", SERIAL))
    add(f"cost_combined_serial_{MAIN.label}", cost(MAIN, "combined", SERIAL))
    for method in ("negotiated", "leader_gated", "threshold_only", "combined", "all_counts", "polling_site"):
        add(f"accuracy_{method}_{MAIN.label}", accuracy(MAIN, method), oracles.NO_DIFFERENCE)
    add(f"rules_polled_{MAIN.label}", polled_rules(MAIN), oracles.polled_rules(MAIN))
    for f in (MAIN, BRANDS):
        add(f"first_guess_{f.label}", first_guess(f), oracles.first_guess(f))
        add(f"round2_board_{f.label}", second_board(f), oracles.second_board(f))
        add(f"prob_above_potential_{f.label}", probabilities(f, 2), oracles.probabilities(f, 2))
        add(f"wasted_bound_{f.label}", wasted_bound(f), oracles.NO_VIOLATIONS)
    add(f"influence_l2_{MAIN.label}", influences(MAIN, 2), oracles.influences(MAIN, 2))
    for method, size in (("leader_gated", 96), ("all_counts", 1500), ("polling_site", 96), ("threshold_only", 1500), ("negotiated", None)):
        add(f"utilisation_{method}_{size or 'unbuffered'}_{MAIN.label}", utilisation(MAIN, method, size))
    add(f"top_rules_{MAIN.label}", measured_rules(MAIN), oracles.top_rules(MAIN))
    add("worked_example_one_itemset", worked_example, oracles.worked_example())
    add("worked_example_confidence", confidence_examples, oracles.CONFIDENCE_EXAMPLES)
    add("experiment_unskewed", experiments.unskewed)
    add("experiment_second_database", experiments.second_database)
    add("experiment_third_database", experiments.third_database)
    add("experiment_generated", experiments.generated_cuts)
    add("experiment_directions", experiments.directions)
    for name, made, cuts in (("second", experiments.second_database, ("line_attr", (16, 52), (12, 30))), ("third", experiments.third_database, ("order_attr", (8, 56), (6, 30)))):
        baseline = lambda s, d, made=made: made(s, d).where("method in ('all_counts', 'polling_site')").select("n_sites", "support", "method", "candidates", "frequent", "messages", "bytes")
        add(f"baselines_{name}_database", baseline, oracles.baseline_cuts(*cuts))
        add(f"report_{name}_database", lambda s, d, made=made: experiments.report(made(s, d)))
    add("subtotals_second_database", lambda s, d: experiments.subtotals(experiments.second_database(s, d)))
    add("experiment_buffers", experiments.buffer_sizes)
    add("experiment_utilisation", experiments.utilisation_by_sites)
    add("experiment_skew", experiments.skewed)
    add("experiment_peers_order_ptype", experiments.peer_scale)
    add("experiment_ablation_order_ptype", lambda s, d: experiments.ablate(s, d, MAIN))
    add("experiment_pruning_order_ptype", lambda s, d: experiments.pruning(s, d, MAIN))
    add("experiment_spark_cost_order_ptype", lambda s, d: experiments.spark_cost(s, d, MAIN))
    add(f"encodings_{MAIN.label}", lambda s, d: experiments.encodings(run(s, d, MAIN, "leader_gated").ledger))
    for name, method in (("negotiated", "negotiated"), ("all_counts", "all_counts"), ("polling", "polling_site")):
        add(f"cost_{name}_{MADE.label}", cost(MADE, method))
    return queries, sql
