"""What the messages of a run cost, and whether each was due."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ruleparley.functions import hypothesis as h
from ruleparley.functions.hypothesis import excess_support
from ruleparley.operators.negotiate import QUIET
from ruleparley.plans.durable import small
from ruleparley.spec import Encoding, Threshold


def bytes_of(kind: Column, encoding: Encoding) -> Column:
    """Bytes of one message of a kind."""
    sizes = encoding.sizes()
    out = F.lit(0)
    for name, size in sizes.items():
        out = F.when(kind == name, F.lit(size)).otherwise(out)
    return out


def is_message() -> Column:
    return ~F.col("kind").isin(*QUIET)


def named(ledger: DataFrame, names: DataFrame) -> DataFrame:
    """Ledger rows on one candidate with its items."""
    return ledger.join(small(names.select("cand", "items")), "cand")


def totals(ledger: DataFrame, encoding: Encoding, *dims: str) -> DataFrame:
    """messages, bytes and passes per dims, from partial sums. Passes are no messages."""
    many = lambda which: F.coalesce(F.sum(F.when(which, F.col("times"))), F.lit(0)).cast("long")
    spent = F.sum(bytes_of(F.col("kind"), encoding) * F.col("times"))
    return ledger.groupBy(*dims).agg(
        many(is_message()).alias("messages"), F.coalesce(spent, F.lit(0)).cast("long").alias("bytes"), many(F.col("kind") == "pass").alias("passes")
    )


def behaviour(ledger: DataFrame) -> DataFrame:
    """Per level: passes, buffers flushed by passing leaders, and changes of the leader; the same in rounds and in a ring."""
    many = lambda kind: F.coalesce(F.sum(F.when(F.col("kind") == kind, F.col("times"))), F.lit(0)).cast("long")
    return ledger.groupBy("level").agg(many("pass").alias("passes"), many("flush").alias("flushes"), many("leader").alias("leaders"))


def buffers(ledger: DataFrame, encoding: Encoding, size: int | None) -> DataFrame:
    """(level, round, site, used, buffers, duplicates): what each site sends in a round, in buffers of ``size`` bytes (None: one a message).

    A buffer goes when it is full and, partly filled, at the end of a round, as what was said
    must be heard before the next; finishing counts are a round of their own; a passing
    leader flushes one buffer, with nothing in it where the round before sent all.
    duplicates: statements on candidates on which others spoke in the same round.
    """
    rows = ledger.where("kind not in ('pass', 'leader')").withColumn("_one", F.when(F.col("kind") == "count", 1))
    talked = rows.withColumn("_same", F.count("_one").over(W.partitionBy("level", "round", "cand")))
    message, flushed = F.col("kind") != "flush", F.sum(F.when(F.col("kind") == "flush", F.col("times")).otherwise(0))
    used = F.sum(bytes_of(F.col("kind"), encoding) * F.col("times"))
    by = talked.groupBy("level", "round", "site").agg(
        used.alias("used"), F.sum(F.when(message, F.col("times")).otherwise(0)).alias("_messages"), flushed.alias("_flushed"),
        F.count_if((F.col("_same") > 1) & (F.col("kind") == "count")).alias("duplicates"),
    )
    full = F.col("_messages") if size is None else F.ceil(F.col("used") / F.lit(size)).cast("long")
    return by.withColumn("buffers", full + F.col("_flushed")).drop("_messages", "_flushed")


def utilisation(ledger: DataFrame, encoding: Encoding, size: int | None) -> DataFrame:
    """buffers sent, used bytes, duplicates and the mean used share of a buffer (1 without buffers)."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c)
    sums = buffers(ledger, encoding, size).agg(total("buffers"), total("used"), total("duplicates"))
    room = F.col("used") if size is None else F.col("buffers") * F.lit(size)
    return sums.withColumn("utilisation", F.try_divide(F.col("used").cast("double"), room))


def wasted(ledger: DataFrame, frequent: DataFrame, t: Threshold) -> DataFrame:
    """Per level: messages on candidates that turned out infrequent, split by what they said (strengthening: own share at the threshold or above), and mean distances."""
    said = ledger.where("kind = 'count'").join(small(frequent.select("cand")), "cand", "left_anti")
    up = excess_support(F.col("x"), F.col("x2"), t) >= 0
    away = F.abs(F.col("x") / F.col("x2") - F.lit(t.num / t.den))
    return said.groupBy("level").agg(
        F.count("*").alias("wasted"), F.count_if(up).alias("strengthening"), F.count_if(~up).alias("weakening"),
        F.avg(F.when(up, away)).alias("strong_distance"), F.avg(F.when(~up, away)).alias("weak_distance"),
    )


def wasted_bound(ledger: DataFrame, frequent: DataFrame, t: Threshold) -> DataFrame:
    """violations of the bound on wasted messages, in a serial ledger: infrequent candidates whose strengthening evidence is outweighed even without the last weakening message.

    Whoever weakens does so while the board says frequent, so before the last of them the
    public excess was at least 0. With equal sites and mean distances that is
    w - 1 <= s * strong / weak for s strengthening and w weakening messages.
    """
    said = ledger.where("kind = 'count'").join(small(frequent.select("cand")), "cand", "left_anti")
    e = excess_support(F.col("x"), F.col("x2"), t)
    by = said.groupBy("level", "cand").agg(F.sum(e).alias("_sum"), F.max_by(-e, F.when(e < 0, F.col("seq"))).alias("_last"))
    return by.agg(F.count_if(F.col("_sum") + F.coalesce("_last", F.lit(0)) < 0).alias("violations"))


def pr_above_potential(local: DataFrame, cands: DataFrame, n_sites: int, t: Threshold) -> DataFrame:
    """pairs above, all pairs, candidates above somewhere, all candidates: integer counts over all candidates (cand), of local (site, cand, x, d) with x > 0."""
    above = h.locally_frequent(F.col("x"), F.col("d"), t)
    per = cands.select("cand").join(local.groupBy("cand").agg(F.count_if(above).alias("a")), "cand", "left").fillna(0, ["a"])
    return per.agg(
        F.coalesce(F.sum("a"), F.lit(0)).alias("pairs_above"), (F.count("*") * F.lit(n_sites)).alias("pairs"),
        F.count_if(F.col("a") > 0).alias("potential"), F.count("*").alias("candidates"),
    )


def influence(local: DataFrame) -> DataFrame:
    """(cand, site, influence): how far a site's count would move the private guesses of all other sites with a count, summed. What the rating estimates."""
    mine = local.select("cand", "site", F.col("x").alias("_x"), F.col("d").alias("_d"))
    pairs = mine.join(local.select("cand", F.col("site").alias("_other"), "x", "d"), "cand").where(F.col("site") != F.col("_other"))
    return pairs.groupBy("cand", "site").agg(F.sum(h.true_influence(F.col("_x"), F.col("_d"), F.col("x"), F.col("d"))).alias("influence"))


def audit(ledger: DataFrame, local: DataFrame, t: Threshold, total: int) -> DataFrame:
    """violations of a support ledger: messages that were no disagreement against the board just before them, or said twice, or not the site's count.

    The board before a message is a running sum over the earlier rounds (or turns) of its candidate.
    """
    said = ledger.where("kind = 'count'").withColumn("_at", F.coalesce(F.col("seq"), F.col("round").cast("long")))
    before = W.partitionBy("level", "cand").orderBy("_at").rangeBetween(W.unboundedPreceding, -1)
    e = excess_support(F.col("x"), F.col("x2"), t)
    rows = said.withColumns(
        {
            "_excess": F.coalesce(F.sum(e).over(before), F.lit(0)),
            "_heard": F.coalesce(F.sum("x2").over(before), F.lit(0)),
            "_n": F.count("*").over(before),
            "_own": F.count("*").over(W.partitionBy("level", "cand", "site")),
        }
    )
    rows = rows.join(local.select("site", "cand", F.col("x").alias("_x")), ["site", "cand"], "left")
    shared = h.shared_side(F.col("_excess"), F.col("_n"), t.num == 0)
    private = h.private_side(F.col("_excess"), F.lit(total) - F.col("_heard"), e, F.col("x2"))
    bad = (shared == private) | (F.col("_own") > 1) | (F.coalesce("_x", F.lit(0)) != F.col("x"))
    return rows.agg(F.count_if(bad).alias("violations"))


def bar_audit(ledger: DataFrame) -> DataFrame:
    """Steps of the ratings along a ledger: how often one was above all before it, and how often it rose after a fall."""
    order = W.partitionBy("level").orderBy(F.coalesce("seq", F.col("round").cast("long")), F.desc("rating"), "site", "cand")
    rows = ledger.where("kind = 'count'").withColumns(
        {"_top": F.max("rating").over(order.rowsBetween(W.unboundedPreceding, -1)), "_last": F.lag("rating").over(order)}
    )
    return rows.groupBy("level").agg(
        F.count_if(F.col("_top").isNull() | (F.col("rating") > F.col("_top"))).alias("new_leaders"),
        F.count_if(F.col("rating") > F.col("_last")).alias("rises"), F.count("*").alias("messages"),
    )


def disagreements(found: DataFrame, truth: DataFrame) -> DataFrame:
    """missing and extra rows of found against truth, repeats counted; both are 0 for every method, as all are exact."""
    missing = truth.exceptAll(found).agg(F.count("*").alias("missing"))
    extra = found.exceptAll(truth).agg(F.count("*").alias("extra"))
    return missing.withColumn("_k", F.lit(0)).join(extra.withColumn("_k", F.lit(0)), "_k").select("missing", "extra")
