"""Negotiation: one loop for every question of the kind "do the sites' excesses sum to at least 0?".

A question (Question) tells who objects to what is public and takes in what was said. The
loop decides who of them speaks, holds back by the leader's bar, and ends when all are
quiet. Support is one question (Support), confidence another (confidence.Confidence).
"""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Protocol

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ruleparley.functions import hypothesis as h
from ruleparley.operators.counting import zero_objectors
from ruleparley.operators.serial import support_ring
from ruleparley.plans.durable import counted, durable, small
from ruleparley.spec import Encoding, Schedule, Threshold, wide_enough

#: times: how many such messages the row stands for. Kinds pass (turns with nothing to say), flush (buffers that a
#: passing leader sends) and leader (changes of the leader) are no messages.
LEDGER = "round int, seq bigint, site string, cand string, kind string, x bigint, x2 bigint, rating double, times bigint"
COLUMNS = [c.split()[0] for c in LEDGER.split(", ")]
QUIET = ("pass", "flush", "leader")
#: Tables of what was said that are kept apart before they are written as one.
PARTS = 8


def ledger_rows(df: DataFrame, **values: Column | str | int | None) -> DataFrame:
    """df as ledger rows: columns from ``values``, from df where named there, else null (times: 1)."""
    out = []
    for c in LEDGER.split(", "):
        name, kind = c.split()
        v = values[name] if name in values else F.col(name) if name in df.columns else 1 if name == "times" else None
        out.append((v if isinstance(v, Column) else F.lit(v)).cast(kind).alias(name))
    return df.select(*out)


def select(must: DataFrame, schedule: Schedule, pairs: int) -> DataFrame:
    """Which of the disagreeing (site, cand, rating) rows are said this round."""
    own: list[Column] = {
        "rating": [F.desc("rating"), F.asc("cand")],
        "cand": [F.asc("cand")],
        "random": [F.xxhash64(F.lit(schedule.seed), "site", "cand").asc()],
    }[schedule.order]
    if schedule.kind == "strongest_voice":
        columns = [c for c in must.columns if c != "cand"]
        best = must.groupBy("cand").agg(F.min_by(F.struct(*columns), F.struct(-F.col("rating"), F.col("site"))).alias("b"))
        return best.select("b.*", "cand").select(*must.columns)
    if schedule.kind == "buffered":
        return must.withColumn("_n", F.row_number().over(W.partitionBy("site").orderBy(*own))).where(F.col("_n") <= pairs).drop("_n")
    return must


class Gate:
    """The leader and the bar below which all others keep silent."""

    def __init__(self, on: bool):
        self.on, self.leader, self.bar, self.leaders = on, None, 0.0, 0

    def admit(self, must: DataFrame) -> DataFrame:
        if not self.on or self.bar == 0:
            return must
        return must.where((F.col("rating") > self.bar) | (F.col("site") == self.leader))

    def hear(self, said: DataFrame) -> None:
        """After a round: a louder site leads; otherwise the leader's last rating is the bar."""
        if not self.on:
            return
        top = said.agg(F.max_by("site", F.struct("rating", "site")), F.max("rating"), F.min(F.when(F.col("site") == self.leader, F.col("rating")))).first()
        if top[1] is None:
            return
        if top[1] > self.bar or self.leader is None:
            self.leaders += top[0] != self.leader
            self.leader, self.bar = top[0], float(top[1]) if top[0] != self.leader or top[2] is None else float(top[2])
        elif top[2] is not None:
            self.bar = float(top[2])

    def fall(self) -> str | None:
        """The leader has nothing to say: the bar falls. Who led, if the bar stood."""
        stood = self.on and self.bar > 0
        self.bar = 0.0
        return self.leader if stood else None


class Question(Protocol):
    def objections(self) -> DataFrame:
        """(site, cand, kind, x, x2, rating) of those whose private answer differs from the public one, and what else hear() needs."""

    def hear(self, said: DataFrame, rows: int) -> None: ...


@dataclass
class Talk:
    """What was said (written tables of LEDGER rows), rounds, and rows on passes, flushes and leaders."""

    said: list[DataFrame] = field(default_factory=list)
    rounds: int = 0
    quiet: list[tuple] = field(default_factory=list)

    def ledger(self) -> DataFrame | None:
        out = None
        for part in self.said:
            out = part if out is None else out.unionByName(part)
        return out

    def passes(self, spark, n_sites: int) -> DataFrame:
        """Turns of sites with nothing to say: those silent in a round, and all in a quiet one."""
        rows = spark.createDataFrame([(r, None, s, None, k, None, None, None, t) for r, s, k, t in self.quiet], LEDGER)
        said = self.ledger()
        if said is None:
            return rows
        silent = said.groupBy("round").agg((F.lit(n_sites) - F.count_distinct("site")).alias("times")).where("times > 0")
        return rows.unionByName(ledger_rows(silent, kind="pass"))


def settle(question: Question, schedule: Schedule, encoding: Encoding, n_sites: int) -> Talk:
    """Rounds until nobody objects. Each round is a written table; an objection held back by the bar is heard when it falls."""
    talk, gate = Talk(), Gate(schedule.gate)
    number = 0
    while True:
        must = question.objections()
        chosen = select(gate.admit(must), schedule, schedule.pairs(encoding))
        number += 1
        said, rows = counted(chosen.withColumn("round", F.lit(number)))
        if not rows:
            talk.quiet.append((number, None, "pass", n_sites))
            led = gate.fall()
            if led is not None:
                talk.quiet.append((number, led, "flush", 1))
                continue
            talk.quiet.append((number, None, "leader", gate.leaders))
            return talk
        gate.hear(said)
        talk.rounds += 1
        talk.said.append(ledger_rows(said))
        question.hear(said, rows)


def fold(ledger: DataFrame, t: Threshold) -> DataFrame:
    """The board: sums of what was said, per candidate."""
    e = h.excess_support(F.col("x"), F.col("x2"), t)
    return ledger.groupBy("cand").agg(
        F.sum("x").alias("s"), F.sum("x2").alias("d_g"), F.sum(e).alias("excess"), F.count("*").alias("n_g")
    )


SUMS = ("s", "d_g", "excess", "n_g")


class Support:
    """Is a candidate's support at least t of all? local: (site, cand, x, d) with x > 0, of active candidates.

    The board is kept and added to, not made again from all that was said. A site without
    any occurrence has no row; it gets one only where it objects.
    """

    def __init__(self, local: DataFrame, sites: DataFrame, t: Threshold, total: int, schedule: Schedule):
        self.local, self.sites, self.t, self.total, self.schedule = local, sites, t, total, schedule
        self.board: DataFrame | None = None
        self.board_rows = self.spoken_rows = 0
        self.spoken: list[DataFrame] = []

    def objections(self) -> DataFrame:
        t = self.t
        if self.board is None:
            rows = self.local.withColumns({c: F.lit(0).cast("long") for c in SUMS})
        else:
            rows = self.local.unionByName(zero_objectors(self.board, self.local, self.sites, t, self.total)) if t.num else self.local
            for part in self.spoken:
                rows = rows.join(small(part, self.spoken_rows), ["site", "cand"], "left_anti")
            rows = rows.join(small(self.board, self.board_rows), "cand", "left").fillna(0, list(SUMS))
        x, d = F.col("x"), F.col("d")
        shared = h.shared_side(F.col("excess"), F.col("n_g"), t.num == 0)
        private = h.private_side(F.col("excess"), F.lit(self.total) - F.col("d_g"), h.excess_support(x, d, t), d, not wide_enough(self.total, t.den))
        rating = h.rating(F.col("s"), F.col("d_g"), x, d)
        if self.schedule.rating:
            rating = self.schedule.rating(rating, F.col("site"))
        return rows.where(shared != private).select("site", "cand", F.lit("count").alias("kind"), "x", d.alias("x2"), rating.alias("rating"))

    def hear(self, said: DataFrame, rows: int) -> None:
        new = fold(said, self.t)
        if self.board is not None:
            both = self.board.unionByName(new)
            new = both.groupBy("cand").agg(*[F.sum(c).alias(c) for c in SUMS])
        self.board, self.board_rows = counted(new)
        self.spoken.append(said.select("site", "cand"))
        self.spoken_rows += rows
        if len(self.spoken) > PARTS:
            one = self.spoken[0]
            for part in self.spoken[1:]:
                one = one.unionByName(part)
            self.spoken = [durable(one)]


def site_factors(sites: DataFrame, schedule: Schedule) -> DataFrame:
    """sites with the factor by which a schedule's rating callback changes a site's ratings; it must be proportional."""
    if not schedule.rating:
        return sites.withColumn("factor", F.lit(1.0))
    one, two = (schedule.rating(F.lit(v), F.col("site")).cast("double") for v in (1.0, 2.0))
    odd = sites.where(~(F.abs(two - 2 * one) <= 1e-9 * F.abs(two)))
    if not odd.isEmpty():
        raise ValueError("a serial ring takes only ratings that are proportional to the default one")
    return sites.withColumn("factor", one)


def in_series(local: DataFrame, sites: DataFrame, t: Threshold, schedule: Schedule) -> DataFrame:
    """LEDGER rows of the same by a serial ring over the level's active candidates, replayed in one task."""
    num, den, gate, order, seed = t.num, t.den, schedule.gate, schedule.order, schedule.seed

    def replay(key, rows: pd.DataFrame, places: pd.DataFrame) -> pd.DataFrame:
        places = places.sort_values("site", key=lambda s: s.map(lambda v: (len(v), v))).reset_index(drop=True)
        cands = sorted(set(rows["cand"]))
        x = np.zeros((len(places), len(cands)), np.int64)
        row = {s: i for i, s in enumerate(places["site"])}
        column = {c: i for i, c in enumerate(cands)}
        x[rows["site"].map(row).to_numpy(np.int64), rows["cand"].map(column).to_numpy(np.int64)] = rows["x"]
        d = places["d"].to_numpy(np.int64)
        factor = places["factor"].to_numpy(np.float64)
        _, messages, talk = support_ring(x, d, num, den, gate, order, factor, seed)
        out = [(1, q, places["site"][s], cands[c], "count", int(x[s, c]), int(d[s]), float(r), 1) for q, (s, c, r) in enumerate(messages)]
        out += [(1, None, None, None, k, None, None, None, v) for k, v in (("pass", talk.passes), ("flush", talk.falls), ("leader", talk.leaders))]
        return pd.DataFrame(out, columns=COLUMNS).astype({"seq": "Int64", "x": "Int64", "x2": "Int64", "round": "int32"})

    one = F.lit(0).alias("_one")
    rows = local.select("site", "cand", "x", one).groupBy("_one").cogroup(site_factors(sites, schedule).select("*", one).groupBy("_one"))
    return durable(rows.applyInPandas(lambda key, a, b: replay(key, a, b), LEDGER))


def decide(cands: DataFrame, board: DataFrame | None, rows: int | None, t: Threshold) -> DataFrame:
    """Candidates whose shared guess reaches the threshold when all are quiet."""
    if board is None:
        return cands if t.num == 0 else cands.limit(0)
    sided = board.withColumn("side", h.shared_side(F.col("excess"), F.col("n_g"), t.num == 0)).select("cand", "side")
    return cands.join(small(sided, rows), "cand", "left").where(F.coalesce("side", F.lit(t.num == 0))).drop("side")


def finishing(local: DataFrame, frequent: DataFrame, n_frequent: int, said: DataFrame | None, sites: DataFrame) -> DataFrame:
    """Messages of the sites that were silent on a frequent candidate; a site's counts of 0 are one row of so many times."""
    wanted = small(frequent.select("cand"), n_frequent)
    rows = local.join(wanted, "cand", "left_semi")
    there = rows.select("site", "cand")
    if said is not None:
        told = said.join(wanted, "cand", "left_semi").select("site", "cand")
        rows = rows.join(told, ["site", "cand"], "left_anti")
        there = there.union(told).distinct()
    per = there.groupBy("site").agg(F.count("*").alias("n"))
    zeros = sites.join(per, "site", "left").withColumn("times", F.lit(n_frequent) - F.coalesce("n", F.lit(0))).where("times > 0")
    return ledger_rows(rows, kind="final", x2=F.col("d")).unionByName(ledger_rows(zeros, kind="final", x=0, x2=F.col("d")))


def sides(x: np.ndarray, d: np.ndarray, t: Threshold) -> np.ndarray:
    """The truth of x[site, cand], for tests."""
    return t.den * x.sum(axis=0) >= t.num * d.sum()
