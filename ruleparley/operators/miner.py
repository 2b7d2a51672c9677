"""The miners: mine(tx, spec, method) with method one of METHODS."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ruleparley.functions.hypothesis import excess_support
from ruleparley.operators import candidates, counting, negotiate, rules, sites
from ruleparley.operators.confidence import negotiate_flat
from ruleparley.operators.counting import key_of, names_of
from ruleparley.operators.lattice import negotiate_pruned
from ruleparley.operators.negotiate import LEDGER, ledger_rows
from ruleparley.plans.durable import counted, durable, small
from ruleparley.spec import MiningResult, MiningSpec

METHODS = ("negotiated", "leader_gated", "threshold_only", "combined", "all_counts", "polling_site", "exact")
ITEMSETS = "items array<string>, support bigint"
RULES = "ante array<string>, whole array<string>, ante_support bigint, support bigint"
NAMES = "level int, cand string, items array<string>"


def all_messages(local: DataFrame, n_cands: int, where: DataFrame) -> DataFrame:
    """All-counts: every site sends every candidate's count in the agreed order; a site's counts of 0 are one row of so many times."""
    per = local.groupBy("site").agg(F.count("*").alias("n"))
    zeros = where.join(per, "site", "left").withColumn("times", F.lit(n_cands) - F.coalesce("n", F.lit(0))).where("times > 0")
    return ledger_rows(local, round=1, kind="bare", x2=F.col("d")).unionByName(ledger_rows(zeros, round=1, kind="bare", x=0, x2=F.col("d")))


def pollers(polled: DataFrame, where: DataFrame, n: int) -> DataFrame:
    """(cand, site): the site that polls each candidate, chosen by a hash of its key. Sites are numbered by name."""
    turn = where.select("site", (F.row_number().over(W.orderBy("site")) - 1).alias("_turn"))
    chosen = polled.withColumn("_turn", F.pmod(F.crc32(F.col("cand").cast("binary")), F.lit(n)).cast("int"))
    return chosen.join(small(turn, n), "_turn").select("cand", "site")


def poll_messages(local: DataFrame, asked: DataFrame, n_polled: int, where: DataFrame, n: int) -> DataFrame:
    """Polling: the poller of each candidate asks all other sites, and each answers; a site's answers of 0 are one row of so many times."""
    poller = small(asked.select("cand", F.col("site").alias("_poller")), n_polled)
    requests = ledger_rows(asked, round=1, kind="request", times=n - 1)
    told = local.join(poller, "cand").where(F.col("site") != F.col("_poller"))
    mine = told.select("site", "cand").union(asked.select("site", "cand"))
    per = mine.groupBy("site").agg(F.count("*").alias("n"))
    zeros = where.join(per, "site", "left").withColumn("times", F.lit(n_polled) - F.coalesce("n", F.lit(0))).where("times > 0")
    replies = ledger_rows(told, round=1, kind="reply", x2=F.col("d")).unionByName(ledger_rows(zeros, round=1, kind="reply", x=0, x2=F.col("d")))
    return requests.where("times > 0").unionByName(replies)


def mine(tx: DataFrame, spec: MiningSpec, method: str = "negotiated", stage2: str = "flat") -> MiningResult:
    """Mine tx (site, items: sorted distinct strings; empty baskets count).

    negotiated: exact supports after negotiation. leader_gated: the same behind the leader's
    bar. threshold_only: sides of the thresholds only; rules by confidence negotiation,
    ``stage2`` flat or pruned. combined: threshold_only behind the bar. all_counts: the
    answer is made of every site's counts. polling_site: of the counts of candidates that
    some site polls. exact: the same answer without sites or messages. All give the same
    itemsets and rules; an empty tx gives none.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    spark = tx.sparkSession
    t, schedule = spec.min_support, spec.schedule
    if method in ("leader_gated", "combined"):
        schedule = replace(schedule, gate=True)
    talks = method in ("negotiated", "leader_gated", "threshold_only", "combined")
    silent_end = method in ("threshold_only", "combined")
    where, n = counted(sites.drop_empty(sites.sizes(tx.select(F.col("site").cast("string").alias("site")))))
    total = where.agg(F.coalesce(F.sum("d"), F.lit(0))).first()[0]
    empty = lambda schema: spark.createDataFrame([], schema)
    result = MiningResult(empty(ITEMSETS), empty(RULES), empty("level int, " + LEDGER), empty(NAMES))
    if not n:
        return result
    tx = tx.select(F.col("site").cast("string").alias("site"), "items")
    found: list[tuple[DataFrame, DataFrame]] = []
    ledgers: list[DataFrame] = []
    names: list[DataFrame] = []
    locals_: list[DataFrame] = []
    cands: DataFrame | None = None
    n_cands = level = 0
    while True:
        level += 1
        if level == 1:
            single = durable(counting.singletons(tx).withColumnRenamed("cand", "item"))
            numbers = durable(counting.numbered(single))
            coded = numbers.select(F.col("id").cast("string").alias("cand"), F.array(F.struct("id", "item")).alias("items"))
            cands, n_cands = counted(coded)
            raw = single.join(numbers, "item").select("site", F.col("id").cast("string").alias("cand"), "x")
        else:
            raw = counting.local_support(tx, cands.select("cand", names_of(F.col("items")).alias("items")), spec.engine, n_cands)
        counts = durable(raw.join(small(where, n), "site"))
        names.append(cands.select(F.lit(level).alias("level"), "cand", names_of(F.col("items")).alias("items")))
        facts = {"level": level, "candidates": n_cands}
        parts: list[DataFrame] = []
        if talks:
            active = counting.activate(counts, t) if t.num else cands.select("cand")
            local, _ = counted(counts.join(active, "cand", "left_semi"))
            if schedule.kind == "serial":
                replayed = negotiate.in_series(local, where, t, schedule)
                said = replayed.where("kind = 'count'")
                board, rows = negotiate.fold(said, t), None
                parts.append(replayed)
                facts["rounds"] = 1
            else:
                question = negotiate.Support(local, where, t, total, schedule)
                talk = negotiate.settle(question, schedule, spec.encoding, n)
                said, board, rows = talk.ledger(), question.board, question.board_rows
                parts += [talk.passes(spark, n), *([] if said is None else [said])]
                facts["rounds"] = talk.rounds
            frequent, n_frequent = counted(negotiate.decide(cands, board, rows, t))
            if silent_end:
                support = frequent.select(names_of(F.col("items")).alias("items"), F.lit(None).cast("long").alias("support"))
                kept = local.join(small(frequent.select("cand"), n_frequent), "cand", "left_semi").select("site", "cand", "x", "d")
                if said is not None:  # counts of 0 that are public
                    zero = said.where("x = 0").join(small(frequent.select("cand"), n_frequent), "cand", "left_semi")
                    kept = kept.unionByName(zero.select("site", "cand", "x", F.col("x2").alias("d")))
                locals_.append(kept)
            else:
                rest = durable(negotiate.finishing(local, frequent, n_frequent, said, where))
                parts.append(rest)
                heard = rest if said is None else rest.unionByName(said)
                sums = heard.where("cand is not null").groupBy("cand").agg(F.sum("x").alias("support"))
                support = frequent.join(sums, "cand", "left").select(names_of(F.col("items")).alias("items"), F.coalesce("support", F.lit(0)).alias("support"))
        else:
            heard = counts
            if method == "all_counts":
                heard = durable(all_messages(counts, n_cands, where))
                parts.append(heard)
            if method == "polling_site":
                polled, facts["polled"] = counted(counting.activate(counts, t) if t.num else cands.select("cand"))
                asked = durable(pollers(polled, where, n))
                parts.append(durable(poll_messages(counts, asked, facts["polled"], where, n)))
                own = counts.join(small(asked, facts["polled"]), ["site", "cand"], "left_semi")
                heard = parts[0].where("kind = 'reply'").select("cand", "x").unionByName(own.select("cand", "x"))
            sums = heard.where("cand is not null").groupBy("cand").agg(F.sum("x").alias("support"))
            hit = cands.join(sums, "cand").where(excess_support(F.col("support"), F.lit(total), t) >= 0)
            frequent, n_frequent = counted(hit)
            support = frequent.select(names_of(F.col("items")).alias("items"), "support")
        ledgers += [p.select(F.lit(level).alias("level"), *negotiate.COLUMNS) for p in parts]
        result.levels.append(facts | {"frequent": n_frequent})
        found.append((support, frequent.select("cand", "items")))
        if not n_frequent or level == spec.max_len:
            break
        cands, n_cands = counted(candidates.next_candidates(frequent.select("items"), key_of))
        if not n_cands:
            break
    result.names = _union(names)
    result.itemsets = durable(_union([support for support, _ in found]))
    if silent_end:
        _second_stage(result, spec, stage2, where, _union([f for _, f in found]), _union(locals_), ledgers)
    else:
        result.rules = rules.from_counts(result.itemsets, spec.min_confidence)
    if ledgers:
        result.ledger = _union(ledgers)
    return result


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def _second_stage(result: MiningResult, spec: MiningSpec, stage2: str, where: DataFrame, frequent: DataFrame, local: DataFrame, ledgers: list[DataFrame]) -> None:
    """Settle the rules of a threshold-only run: the first stage's messages are the board to start from."""
    spark = where.sparkSession
    local, frequent = durable(local), durable(frequent)
    said = _union([p.where("kind = 'count'").select("site", "cand", "x", F.col("x2").alias("d")) for p in ledgers])
    public = durable(said.join(small(frequent.select("cand")), "cand", "left_semi"))
    schedule = spec.stage2_schedule or replace(spec.schedule, gate=False)
    if stage2 == "pruned":
        sets = [tuple(r["ids"]) for r in frequent.select(F.transform("items", lambda s: s["id"]).alias("ids")).collect()]
        pairs, said, walked = negotiate_pruned(sets, local, where, public, spec.min_confidence, schedule, spec.encoding)
        confident = spark.createDataFrame(pairs, "ante string, whole string")
        result.levels.append({"level": 0, "tested": walked.tested, "inferred": walked.inferred, "silenced": walked.silenced, "steps": walked.steps})
    else:
        coded = rules.enumerate_rules(frequent.select("items"))
        asked, n_asked = counted(coded.select(key_of(F.col("ante")).alias("ante"), key_of(F.col("whole")).alias("whole")))
        confident, said, _ = negotiate_flat(asked, local, where, public, spec.min_confidence, schedule, spec.encoding)
        result.levels.append({"level": 0, "tested": n_asked, "inferred": 0, "silenced": 0, "steps": 1})
    if said is not None:
        ledgers.append(said.select(F.lit(0).alias("level"), *negotiate.COLUMNS))
    known = small(frequent.select("cand", names_of(F.col("items")).alias("items")))
    name: Column = F.col("items")
    unknown = F.lit(None).cast("long")
    out = confident.join(known.select(F.col("cand").alias("ante"), name.alias("_ante")), "ante").join(known.select(F.col("cand").alias("whole"), name.alias("_whole")), "whole")
    result.rules = out.select(F.col("_ante").alias("ante"), F.col("_whole").alias("whole"), unknown.alias("ante_support"), unknown.alias("support"))
