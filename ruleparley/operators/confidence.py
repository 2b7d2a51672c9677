"""Negotiating whether rules are confident, without their counts."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ruleparley.functions import hypothesis as h
from ruleparley.operators.negotiate import COLUMNS, LEDGER, Talk, ledger_rows, settle, site_factors
from ruleparley.operators.serial import rule_ring
from ruleparley.plans.durable import durable, small
from ruleparley.spec import Encoding, Schedule, Threshold

#: The key of the empty itemset; its local counts are the sites' sizes, which are public.
EMPTY = ""
RULE_SEP = "=>"


def rule_name() -> F.Column:
    return F.concat("ante", F.lit(RULE_SEP), "whole")


def rule_rows(rules: DataFrame, local: DataFrame, sites: DataFrame) -> DataFrame:
    """(site, cand, ante, whole, x_ante, x_whole, d) of rules (ante, whole: keys), for sites with a row of the antecedent.

    local: (site, cand, x, d), zeros only where they are public; a missing count is 0.
    """
    empty = sites.select("site", F.lit(EMPTY).alias("cand"), F.col("d").alias("x"), "d")
    counts = local.select("site", "cand", "x", "d").unionByName(empty)
    a = counts.select("site", "d", F.col("cand").alias("ante"), F.col("x").alias("x_ante"))
    w = counts.select("site", F.col("cand").alias("whole"), F.col("x").alias("x_whole"))
    named = small(rules.select("ante", "whole", rule_name().alias("cand")))
    return a.join(named, "ante").join(w, ["site", "whole"], "left").fillna(0, ["x_whole"])


class Confidence:
    """Does a rule reach the threshold? A Question over the sites' rule rows and what is public of each itemset.

    A site speaks where the public confidence and its private one lie on different sides of
    the threshold, and sends the parts not yet public. What became public counts for every
    rule that shares an itemset. A site without the antecedent has no confidence to tell.
    """

    def __init__(self, rows: DataFrame, public: DataFrame, t: Threshold, n: int, schedule: Schedule):
        self.rows, self.public, self.t, self.n, self.schedule = rows, public, t, n, schedule

    def state(self) -> tuple[DataFrame, DataFrame]:
        """Rule rows with what of them is public, and the boards of rules and itemsets."""
        known = small(self.public.select("site", F.col("cand").alias("name"), F.lit(True).alias("out")))
        state = self.rows.join(known.withColumnsRenamed({"name": "ante", "out": "out_a"}), ["site", "ante"], "left")
        state = state.join(known.withColumnsRenamed({"name": "whole", "out": "out_w"}), ["site", "whole"], "left").fillna(False, ["out_a", "out_w"])
        both = F.col("out_a") & F.col("out_w")
        e = h.excess_rule(F.col("x_whole"), F.col("x_ante"), self.t)
        board = state.groupBy("cand").agg(F.sum(F.when(both, e).otherwise(0)).alias("excess"), F.count_if(both).alias("n_g"))
        return state, board

    def objections(self) -> DataFrame:
        state, board = self.state()
        itemsets = self.public.groupBy("cand").agg((F.sum("x") / F.sum("d")).alias("rate"))
        rates = lambda name, out: small(itemsets.select(F.col("cand").alias(name), F.col("rate").alias(out)))
        state = state.join(small(board), "cand").join(rates("ante", "rate_a"), "ante", "left").join(rates("whole", "rate_w"), "whole", "left").fillna(0.0, ["rate_a", "rate_w"])
        both = F.col("out_a") & F.col("out_w")
        e = h.excess_rule(F.col("x_whole"), F.col("x_ante"), self.t)
        shared = h.shared_side(F.col("excess"), F.col("n_g"))
        private = F.col("excess") + e * (F.lit(self.n) - F.col("n_g")) >= 0
        rating = h.rule_rating(F.col("x_whole"), F.col("rate_w") * F.col("d"), F.col("x_ante"), F.col("rate_a") * F.col("d"))
        if self.schedule.rating:
            rating = self.schedule.rating(rating, F.col("site"))
        kind = F.when(~F.col("out_a") & ~F.col("out_w"), "rule_both").when(F.col("out_a"), "rule_whole").otherwise("rule_ante")
        must = state.where(~both & (F.col("x_ante") > 0) & (shared != private))
        return must.select("site", "cand", kind.alias("kind"), F.col("x_whole").alias("x"), F.col("x_ante").alias("x2"), rating.alias("rating"), "ante", "whole", "d")

    def hear(self, said: DataFrame, rows: int) -> None:
        heard = said.select("site", F.col("ante").alias("cand"), F.col("x2").alias("x"), "d").unionByName(said.select("site", F.col("whole").alias("cand"), "x", "d"))
        self.public = durable(self.public.unionByName(heard).distinct())

    def confident(self, rules: DataFrame) -> DataFrame:
        _, board = self.state()
        return durable(rules.join(small(board.where(h.shared_side(F.col("excess"), F.col("n_g"))).select("cand")), rule_name() == F.col("cand"), "left_semi"))


def negotiate_flat(
    rules: DataFrame, local: DataFrame, sites: DataFrame, public: DataFrame, t: Threshold, schedule: Schedule, encoding: Encoding
) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Settle rules (ante, whole) given what is public: (site, cand, x, d) of earlier messages.

    Returns (confident rules, messages with passes, public afterwards).
    """
    n = sites.count()
    public = public.select("site", "cand", "x", "d").unionByName(sites.select("site", F.lit(EMPTY).alias("cand"), F.col("d").alias("x"), "d")).distinct()
    rows = durable(rule_rows(rules, local, sites))
    if schedule.kind == "serial":
        return _in_series(rules, rows, sites, public, t, schedule)
    question = Confidence(rows, public, t, n, schedule)
    talk: Talk = settle(question, schedule, encoding, n)
    said, quiet = talk.ledger(), talk.passes(rows.sparkSession, n)
    return question.confident(rules), quiet if said is None else said.unionByName(quiet), question.public


def _in_series(rules: DataFrame, rows: DataFrame, sites: DataFrame, public: DataFrame, t: Threshold, schedule: Schedule) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The same by a serial ring, replayed in one task."""
    num, den, gate, order, seed = t.num, t.den, schedule.gate, schedule.order, schedule.seed
    state = rows.join(public.select("site", F.col("cand").alias("ante"), F.lit(True).alias("out_a")), ["site", "ante"], "left")
    state = state.join(public.select("site", F.col("cand").alias("whole"), F.lit(True).alias("out_w")), ["site", "whole"], "left").fillna(False, ["out_a", "out_w"])

    def replay(frame: pd.DataFrame, places: pd.DataFrame) -> pd.DataFrame:
        places = places.sort_values("site", key=lambda s: s.map(lambda v: (len(v), v))).reset_index(drop=True)
        names = sorted(set(frame["ante"]) | set(frame["whole"]))
        at = {v: i for i, v in enumerate(names)}
        row = {v: i for i, v in enumerate(places["site"])}
        x, out = np.zeros((len(places), len(names)), np.int64), np.zeros((len(places), len(names)), bool)
        s = frame["site"].map(row).to_numpy(np.int64)
        for name, count, known in (("ante", "x_ante", "out_a"), ("whole", "x_whole", "out_w")):
            x[s, frame[name].map(at).to_numpy(np.int64)] = frame[count].to_numpy()
            out[s, frame[name].map(at).to_numpy(np.int64)] = frame[known].to_numpy()
        pairs = sorted(set(zip(frame["ante"], frame["whole"], strict=True)))
        index = [(at[a], at[w]) for a, w in pairs]
        side, messages, ring = rule_ring(x, out, index, num, den, gate, order, seed, places["d"].to_numpy(np.int64), places["factor"].to_numpy(np.float64))
        result = [(1, q, places["site"][k], RULE_SEP.join(pairs[r]), kind, int(x[k, index[r][1]]), int(x[k, index[r][0]]), float(rate), 1) for q, (k, r, kind, rate) in enumerate(messages)]
        result += [(0, None, None, RULE_SEP.join(pairs[r]), "confident", None, None, None, 1) for r in np.flatnonzero(side)]
        result += [(1, None, None, None, k, None, None, None, v) for k, v in (("pass", ring.passes), ("flush", ring.falls), ("leader", ring.leaders))]
        return pd.DataFrame(result, columns=COLUMNS).astype({"seq": "Int64", "x": "Int64", "x2": "Int64", "round": "int32"})

    one = F.lit(0).alias("_one")
    both = state.select("*", one).groupBy("_one").cogroup(site_factors(sites, schedule).select("*", one).groupBy("_one"))
    found = durable(both.applyInPandas(lambda frame, places: replay(frame, places), LEDGER))
    confident = durable(rules.join(small(found.where("kind = 'confident'").select("cand")), rule_name() == F.col("cand"), "left_semi"))
    said = found.where("kind like 'rule%'")
    ends = F.split("cand", RULE_SEP)
    heard = said.select("site", F.get(ends, 0).alias("cand"), F.col("x2").alias("x")).unionByName(said.select("site", F.get(ends, 1).alias("cand"), "x"))
    heard = heard.join(small(sites.select("site", "d")), "site").select("site", "cand", "x", "d")
    return confident, ledger_rows(found.where("kind <> 'confident'")), durable(public.unionByName(heard).distinct())
