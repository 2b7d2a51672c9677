"""Walking the rule lattice, so that most rules are inferred or dropped without a word.

A confident rule makes every rule between it and its whole confident: a larger antecedent,
a smaller whole. A rule that is not makes every smaller antecedent and larger whole fail.
The walk starts at the empty rule; a confident pair grows its whole by one item, a refuted
one its antecedent. Pairs with whole = antecedent are confident at no cost and are needed
to reach the rest; they are never reported. State on the driver is the frequent itemsets'
names and rules, the method's own output.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ruleparley.operators.confidence import RULE_SEP, negotiate_flat
from ruleparley.operators.counting import SEP
from ruleparley.spec import Encoding, Schedule, Threshold

Rule = tuple[frozenset, frozenset]


def covers(frequent: Iterable[frozenset]) -> dict[frozenset, list[frozenset]]:
    """For every frequent set and the empty one, the frequent sets one item larger."""
    known = {frozenset()} | set(frequent)
    out: dict[frozenset, list[frozenset]] = {x: [] for x in known}
    for y in known:
        for item in y:
            if (x := y - {item}) in known:
                out[x].append(y)
    return out


def infer_confident(rule: Rule, whole_cap: Iterable[frozenset] | None = None) -> set[Rule]:
    """Rules that a confident rule makes confident: X inside X' inside Y' inside Y, X' smaller than Y'."""
    x, y = rule
    extra = sorted(y - x)
    subsets = [frozenset(e for i, e in enumerate(extra) if m >> i & 1) for m in range(1 << len(extra))]
    return {(x | a, x | b) for b in subsets for a in subsets if a < b}


class Refuted:
    """Rules known to fail, by an item of their whole, so that few are looked at."""

    def __init__(self, rules: Iterable[Rule] = ()):
        self.by_item: dict[object, list[Rule]] = {}
        for rule in rules:
            self.add(rule)

    def add(self, rule: Rule) -> None:
        self.by_item.setdefault(max(rule[1], default=None), []).append(rule)

    def cover(self, rule: Rule) -> bool:
        """Whether one has a larger (or the same) antecedent and a smaller (or the same) whole."""
        x, y = rule
        return any(x <= a and b <= y for item in (None, *y) for a, b in self.by_item.get(item, ()))


def is_refuted(rule: Rule, refuted: Iterable[Rule]) -> bool:
    return Refuted(refuted).cover(rule)


def expand_frontier(rule: Rule, confident: bool, above: dict[frozenset, list[frozenset]]) -> list[Rule]:
    x, y = rule
    if confident:
        return [(x, z) for z in above[y]]
    return [(x | {item}, y) for item in sorted(y - x)]


@dataclass
class Walk:
    confident: set[Rule] = field(default_factory=set)
    refuted: set[Rule] = field(default_factory=set)
    tested: int = 0
    inferred: int = 0
    silenced: int = 0
    steps: int = 0


def walk(frequent: Iterable[frozenset], settle: Callable[[list[Rule]], set[Rule]], keep_trivial: bool = True) -> Walk:
    """Walk the lattice of ``frequent``; ``settle`` tells the confident of the rules it is given."""
    above = covers(frequent)
    out, seen, failed = Walk(), set(), Refuted()
    frontier: list[Rule] = [(frozenset(), frozenset())]
    while frontier:
        out.steps += 1
        fresh = sorted(set(frontier) - seen, key=lambda r: (len(r[1]), sorted(r[1]), sorted(r[0])))
        seen |= set(fresh)
        ask, verdict = [], {}
        for rule in fresh:
            if rule[0] == rule[1]:
                verdict[rule] = True
            elif rule in out.confident:
                verdict[rule] = True
                out.inferred += 1
            elif failed.cover(rule):
                verdict[rule] = False
                out.silenced += 1
            else:
                ask.append(rule)
        yes = settle(ask) if ask else set()
        out.tested += len(ask)
        frontier = []
        for rule in fresh:
            sure = verdict.get(rule, rule in yes)
            if rule not in verdict:
                if sure:
                    out.confident |= infer_confident(rule)
                else:
                    out.refuted.add(rule)
                    failed.add(rule)
            frontier += [r for r in expand_frontier(rule, sure, above) if keep_trivial or r[0] != r[1]]
    return out


def negotiate_pruned(
    frequent: list[tuple[int, ...]], local: DataFrame, sites: DataFrame, public: DataFrame, t: Threshold, schedule: Schedule, encoding: Encoding, include_empty_antecedent: bool = False
) -> tuple[list[tuple[str, str]], DataFrame | None, Walk]:
    """Confident rules (keys of antecedent and whole), messages, and the walk's counts. frequent: the numbers of each set's items."""
    spark = local.sparkSession
    name = lambda s: SEP.join(map(str, sorted(s)))
    state: dict[str, DataFrame | None] = {"public": public, "ledger": None}

    def settle(rules: list[Rule]) -> set[Rule]:
        by_name = {(name(x), name(y)): (x, y) for x, y in rules}
        asked = spark.createDataFrame(list(by_name), "ante string, whole string")
        confident, said, state["public"] = negotiate_flat(asked, local, sites, state["public"], t, schedule, encoding)
        if said is not None:
            state["ledger"] = said if state["ledger"] is None else state["ledger"].unionByName(said)
        return {by_name[r["ante"], r["whole"]] for r in confident.collect()}

    found = walk([frozenset(f) for f in frequent], settle)
    rules = sorted((name(x), name(y)) for x, y in found.confident if x or include_empty_antecedent)
    return rules, state["ledger"], found


__all__ = ["RULE_SEP", "Refuted", "Walk", "covers", "expand_frontier", "infer_confident", "is_refuted", "negotiate_pruned", "walk"]
