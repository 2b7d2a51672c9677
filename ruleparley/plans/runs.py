"""Named fixtures, placements and runs; a run is mined once a session and shared by the queries about it."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.operators import sites
from ruleparley.operators.miner import mine
from ruleparley.sources import baskets
from ruleparley.spec import Encoding, MiningResult, MiningSpec, Schedule, Threshold


@dataclass(frozen=True)
class Fixture:
    """Baskets (a function of sources.baskets), a placement and thresholds as num/100."""

    name: str
    placement: str
    support: int
    max_len: int | None = None

    @property
    def label(self) -> str:
        return f"{self.name}_{self.placement}"


MAIN = Fixture("order_ptype", "nation", 12)
BRANDS = Fixture("order_brand", "hash16", 3)
LINES = Fixture("line_attr", "hash16", 12)
DAYS = Fixture("user_day", "hash8", 12)
WORDS = Fixture("doc_words", "lang", 40)
SKEWED = Fixture("order_ptype", "skew65", 12)
ATTRS = Fixture("order_attr", "hash8", 6)
FEW = Fixture("order_brand", "hash16", 12)
MADE = Fixture("generated", "hash16", 3)


def placed(spark: SparkSession, sf_dir: str, fixture: Fixture) -> DataFrame:
    """(tid, site, items) of a fixture. Placements: nation, region, customer, lang, source, label, skew65, one, hash<n>."""
    name, where = fixture.name, fixture.placement
    if name == "generated":
        tx = _keyed(sampled(baskets.generated(spark)), where)
    elif name == "order_ptype" and where in ("nation", "region", "customer"):
        tx = sites.by_column(getattr(baskets, f"order_ptype_{where}")(spark, sf_dir))
    elif name == "doc_words":
        tx = sites.by_column(baskets.doc_words(spark, sf_dir, where)) if where in ("lang", "source") else None
        if tx is None:
            tx = _keyed(baskets.doc_words(spark, sf_dir), where)
    else:
        tx = _keyed(getattr(baskets, name)(spark, sf_dir), where)
    return tx.select("tid", "site", "items")


def sampled(tx: DataFrame, share: float = 0.09, seed: int = 0) -> DataFrame:
    """A sample of baskets below a tenth, which makes experiments on one database less dependent on one another."""
    return tx.where(F.pmod(F.xxhash64(F.lit(seed), "tid"), F.lit(10_000)) < int(share * 10_000))


def _keyed(rows: DataFrame, where: str) -> DataFrame:
    if where == "skew65":
        return sites.skewed(rows, 64)
    if where == "one":
        return sites.single(rows)
    return sites.by_column(rows) if where == "label" else sites.by_mod(rows, int(where.removeprefix("hash")))


def spec_of(fixture: Fixture, schedule: Schedule = Schedule(), confidence: Threshold = Threshold(1, 2), stage2: Schedule | None = None) -> MiningSpec:
    return MiningSpec(Threshold(fixture.support, 100), confidence, fixture.max_len, schedule, stage2, Encoding())


@lru_cache(maxsize=128)
def _run(session: str, spark: SparkSession, sf_dir: str, fixture: Fixture, method: str, schedule: Schedule, stage2: str, confidence: Threshold, second: Schedule | None) -> MiningResult:
    return mine(placed(spark, sf_dir, fixture), spec_of(fixture, schedule, confidence, second), method, stage2)


def run(
    spark: SparkSession, sf_dir: str, fixture: Fixture, method: str, schedule: Schedule = Schedule(), stage2: str = "flat", confidence: Threshold = Threshold(1, 2), second: Schedule | None = None
) -> MiningResult:
    return _run(spark.sparkContext.applicationId, spark, sf_dir, fixture, method, schedule, stage2, confidence, second)


def forget() -> None:
    """Forget the runs of this session, so that the next query mines anew."""
    _run.cache_clear()
