"""Parameters and results of mining."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import Column, DataFrame


@dataclass(frozen=True)
class Threshold:
    """A rational threshold num/den; every comparison with it is one of integers."""

    num: int
    den: int = 1

    @classmethod
    def of(cls, value: Threshold | Fraction | str | int) -> Threshold:
        if isinstance(value, Threshold):
            return value
        f = Fraction(value)
        return cls(f.numerator, f.denominator)


@dataclass(frozen=True)
class Encoding:
    """Bytes of a message: counts, itemset or rule numbers, passes, and whether finishing counts carry a number."""

    count_bytes: int = 4
    id_bytes: int = 2
    pass_bytes: int = 0
    final_with_id: bool = True

    def sizes(self) -> dict[str, int]:
        one = self.count_bytes + self.id_bytes
        return {
            "count": one,
            "final": one if self.final_with_id else self.count_bytes,
            "rule_both": one + self.count_bytes,
            "rule_ante": one,
            "rule_whole": one,
            "bare": self.count_bytes,
            "request": self.id_bytes,
            "reply": one,
            "pass": self.pass_bytes,
            "flush": 0,
            "leader": 0,
        }

    def overflows(self, candidates: int) -> bool:
        """Whether so many candidates need a longer number."""
        return candidates > 256**self.id_bytes


@dataclass(frozen=True)
class Schedule:
    """Who speaks when.

    unlimited: every disagreeing site speaks on everything each round. buffered: a site
    fills one buffer a round, best first. strongest_voice: per candidate only the site of
    the largest rating. serial: a ring, one message a turn. ``order`` is a site's own
    order: rating, cand or random. ``gate`` holds back all but the leader below the bar.
    ``rating`` maps the rating column and the site column to another rating; a serial ring
    takes what it makes of 1 as the site's factor, so there it must be proportional.
    """

    kind: str = "unlimited"
    buffer_bytes: int | None = None
    order: str = "rating"
    gate: bool = False
    rating: Callable[[Column, Column], Column] | None = None
    seed: int = 0

    def __post_init__(self):
        if self.kind not in ("unlimited", "buffered", "strongest_voice", "serial"):
            raise ValueError(f"unknown schedule {self.kind}")
        if self.order not in ("rating", "cand", "random"):
            raise ValueError(f"unknown order {self.order}")

    def pairs(self, encoding: Encoding) -> int:
        """Messages that a buffer holds."""
        return max(1, (self.buffer_bytes or 0) // encoding.sizes()["count"])


@dataclass(frozen=True)
class MiningSpec:
    min_support: Threshold
    min_confidence: Threshold = Threshold(1, 2)
    max_len: int | None = None
    schedule: Schedule = Schedule()
    stage2_schedule: Schedule | None = None
    encoding: Encoding = Encoding()
    engine: str = "arrow"

    def with_schedule(self, **changes) -> MiningSpec:
        from dataclasses import replace

        return replace(self, schedule=replace(self.schedule, **changes))


@dataclass
class MiningResult:
    """itemsets (items, support or null), rules (ante, whole[, supports]), ledger of messages, levels (level, candidates, frequent, ...).

    The ledger knows a candidate by its items' numbers; ``names`` (cand, items) tells which they are.
    """

    itemsets: DataFrame
    rules: DataFrame
    ledger: DataFrame
    names: DataFrame
    levels: list[dict] = field(default_factory=list)


def wide_enough(total: int, den: int) -> bool:
    """Whether bigint holds every product of the comparisons."""
    return den * total * total < 2**62


def ceil_share(t: Threshold, total: int) -> int:
    return math.ceil(Fraction(t.num, t.den) * total)
