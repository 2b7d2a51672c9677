"""Guesses, decisions and ratings as Columns.

Both questions of the method are linear: a site's excess e and weight w are
(den*x - num*d, d) for support and (den*x_whole - num*x_ante, 1) for confidence, and the
answer is whether the excesses of all sites sum to at least 0. Of the silent sites, the one
of greatest e/w overestimates what is missing and the one of least underestimates it, so
one silent site at least is on the true side; if none disagrees with the shared side, the
shared side is true.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ruleparley.spec import Threshold


def shared_guess(s: Column, d_g: Column, d: Column) -> Column:
    """What everybody expects the total to be: the public counts scaled up; 0 before anyone spoke."""
    return F.when(d_g == 0, F.lit(0.0)).otherwise(s * d / d_g)


def private_guess(s: Column, d_g: Column, d: Column, x: Column, own: Column) -> Column:
    """The public counts plus one's own rate for everybody silent."""
    return s + x * (d - d_g) / own


def excess_support(x: Column, d: Column, t: Threshold) -> Column:
    return F.lit(t.den) * x - F.lit(t.num) * d


def excess_rule(whole: Column, ante: Column, t: Threshold) -> Column:
    return F.lit(t.den) * whole - F.lit(t.num) * ante


def shared_side(excess: Column, spoken: Column, at_zero: bool = False) -> Column:
    """Whether the shared guess reaches the threshold; before anyone spoke only a threshold of 0 is reached."""
    return F.when(spoken == 0, F.lit(at_zero)).otherwise(excess >= 0)


def private_side(excess: Column, silent_weight: Column, e: Column, w: Column, wide: bool = False) -> Column:
    """Whether the private guess reaches the threshold: excess + e * silent_weight / w >= 0, in integers."""
    if wide:
        excess, silent_weight, e, w = (c.cast("decimal(18,0)") for c in (excess, silent_weight, e, w))
    return excess * w + e * silent_weight >= 0


def locally_frequent(x: Column, d: Column, t: Threshold) -> Column:
    return excess_support(x, d, t) >= 0


def rating(s: Column, d_g: Column, x: Column, d: Column) -> Column:
    """How far one's own count is from what the shared guess says of it."""
    return F.abs(x - F.when(d_g == 0, F.lit(0.0)).otherwise(s * d / d_g))


def true_influence(x_k: Column, d_k: Column, x_l: Column, d_l: Column) -> Column:
    """How far a count of site k would move the private guess of site l."""
    return F.abs(x_k - x_l * d_k / d_l)


def rule_shared(whole: Column, ante: Column) -> Column:
    """Public confidence; null where there is no public antecedent support."""
    return F.when(ante == 0, F.lit(None)).otherwise(whole / ante)


def rule_private(whole: Column, ante: Column, n_g: Column, n: Column, x_whole: Column, x_ante: Column) -> Column:
    """Public sums plus one's own counts for every silent site."""
    below = ante + (n - n_g) * x_ante
    return F.when(below == 0, F.lit(None)).otherwise((whole + (n - n_g) * x_whole) / below)


def rule_rating(x_whole: Column, guess_whole: Column, x_ante: Column, guess_ante: Column) -> Column:
    """Ratio of the two deviations; 0/0 is 0 and x/0 the greatest."""
    up, down = F.abs(x_whole - guess_whole), F.abs(x_ante - guess_ante)
    return F.when(up == 0, F.lit(0.0)).when(down == 0, F.lit(float("inf"))).otherwise(F.try_divide(up, down))
