"""The experiments: bytes, messages and utilisation against sites, thresholds, buffers and skew; ablations; printed tables.

Sweeps replay a serial ring on counts (operators.replay); runs of the round forms go
through mine(). The answer does not depend on how a run is scheduled, the price does.
"""

from __future__ import annotations

import math
import time
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import partial

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.operators import counting, ledger
from ruleparley.operators.miner import mine
from ruleparley.operators.replay import MEASURES, frames
from ruleparley.operators.replay import replay as replayed
from ruleparley.plans.durable import counted, durable
from ruleparley.plans.runs import MADE, Fixture, placed, spec_of
from ruleparley.spec import Encoding, MiningSpec, Schedule, Threshold

FIVE = ("all_counts", "polling_site", "negotiated", "leader_gated", "threshold_only")
SIX = (*FIVE, "combined")
SITES = (8, 16, 32, 52, 56, 64)
SUPPORTS = (3, 6, 12, 30)
COST = "method string, fixture string, n_sites int, support int, schedule string, candidates long, frequent long, messages long, bytes long, passes long, rounds long"
SWEEP = "fixture string, n_sites int, support int, buffer_bytes int, method string, " + ", ".join(f"{m} long" for m in MEASURES) + ", utilisation double"
SERIAL = Schedule(kind="serial")
#: Baskets that are nearly as large as the column they are made of, by a scan alone: a sweep makes them again and stores none.
AS_READ = ("doc_words", "page_tags")
#: Independent runs that are in flight at once: rounds are many small jobs, and each waits for the one before.
AT_ONCE = 4


def at_once(calls: list[Callable[[], object]]) -> list:
    """Results of independent runs, in order."""
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return list(pool.map(lambda call: call(), calls))


def site_of(placement: int | str, cell: Column) -> Column:
    """The site of a cell: its remainder, or 64 equal sites and one as large as all of them."""
    if placement == "skew65":
        at = F.pmod(cell, F.lit(128))
        return F.when(at < 64, at).otherwise(F.lit(64)).cast("int")
    return F.pmod(cell, F.lit(int(placement))).cast("int")


def cells_of(placements: tuple) -> int:
    """The fewest remainders of keys by which baskets can be counted: every placement is made of whole cells."""
    return math.lcm(*[128 if p == "skew65" else int(p) for p in placements])


def at_sites(cells: DataFrame, placements: tuple) -> DataFrame:
    """(placement, site, cand, x) of counts (cell, cand, x)."""
    rows = None
    for p in placements:
        one = cells.select(F.lit(str(p)).alias("placement"), site_of(p, F.col("cell")).alias("site"), "cand", "x")
        rows = one if rows is None else rows.unionByName(one)
    return rows.groupBy("placement", "site", "cand").agg(F.sum("x").alias("x"))


def cell_counts(tx: DataFrame, placements: tuple, lowest: Fixture) -> tuple[DataFrame, int]:
    """Counts (cell, cand, x) of tx (cell, items) that decide anything at the lowest support or above, and the number of single items.

    A cell's size has an empty key. Of the single items, which may be as many as a language
    has words, those too rare to be frequent at the smallest site of any placement are
    counted as items only; the others keep their place among all. Longer candidates are made
    of frequent items, so only these stay in the baskets. tx is read three times: its keys,
    its items, and its items once those that decide anything are known.
    """
    sizes = durable(tx.groupBy("cell").agg(F.count("*").alias("x")).select("cell", F.lit("").alias("cand"), "x"))
    total, at = sizes.agg(F.sum("x"), F.min("cell")).first()
    # an inner explode would first test the items' number, and so make the items twice
    totals, n_items = counted(tx.select(F.explode_outer("items").alias("item")).where(F.col("item").isNotNull()).groupBy("item").agg(F.count("*").alias("n")))
    if not n_items:
        return sizes, 0
    least = at_sites(sizes, placements).agg(F.min("x")).first()[0]
    some = sorted(totals.where(F.col("n") * 100 >= F.lit(lowest.support * least)).collect(), key=lambda r: r["item"].encode())
    places = counting.places(totals, [r["item"] for r in some])
    often = {r["item"]: k for r, k in zip(some, places, strict=True) if r["n"] * 100 >= lowest.support * total}
    kept = [i for i, r in enumerate(some) if r["item"] in often]
    split = durable(counting.split_baskets(tx, [r["item"] for r in some], kept))
    out = sizes.unionByName(counting.add_up(split, [str(k) for k in places]))
    if len(often) > 1:
        name = F.create_map(*[F.lit(v) for i in kept for v in (i, some[i]["item"])])
        few = split.where(F.col("x").isNull()).select(F.col("cell").cast("string").alias("site"), F.transform("ids", lambda i: F.element_at(name, i)).alias("items"))
        found = mine(few.withColumn("site", F.lit("0")), spec_of(lowest), "exact")
        number = F.create_map(*[F.lit(v) for pair in often.items() for v in pair])
        key = F.array_join(F.transform("items", lambda x: F.element_at(number, x).cast("string")), counting.SEP)
        cands = durable(found.names.where("level > 1").select(key.alias("cand"), "items"))
        held = counting.local_support(few, cands).select(F.col("site").cast("long").alias("cell"), "cand", "x")
        nowhere = cands.select(F.lit(at).alias("cell"), "cand", F.lit(0).cast("long").alias("x"))  # candidates that never occur count too
        out = out.unionByName(held).unionByName(nowhere)
    return durable(out), n_items


def sweep(
    spark: SparkSession, sf_dir: str, name: str, placements: tuple, supports: tuple[int, ...], methods: tuple[str, ...] = FIVE,
    buffers: tuple[int | None, ...] = (None,), confidence: Threshold = Threshold(1, 2), max_len: int | None = None,
) -> DataFrame:
    """SWEEP rows of all methods over placements (numbers of equal sites, or skew65), supports (in %) and buffer sizes.

    Candidates are those of the lowest support, counted once per cell of the key. Each
    (placement, support) is replayed by a task.
    """
    lowest = Fixture(name, f"hash{cells_of(placements)}", min(supports), max_len)
    tx = placed(spark, sf_dir, lowest).select(F.col("site").cast("long").alias("cell"), "items")
    tx = tx if name in AS_READ else durable(tx)
    cells, n_items = cell_counts(tx, placements, lowest)
    rows = at_sites(cells, placements).withColumn("support", F.explode(F.array(*[F.lit(s) for s in supports])))

    def group(part: pd.DataFrame) -> pd.DataFrame:
        counts, d = frames(part)
        support = int(part["support"].iloc[0])
        out = []
        for size in buffers:
            for method in methods:
                m = replayed(counts, d, Threshold(support, 100), confidence, method, size, singles=n_items)
                share = m["used"] / (m["buffers"] * size) if size and m["buffers"] else 1.0
                out.append((name, len(d), support, size, method, *[m[k] for k in MEASURES], share))
        return pd.DataFrame(out, columns=[c.split()[0] for c in SWEEP.split(", ")]).astype({"buffer_bytes": "Int32"})

    return durable(rows.groupBy("placement", "support").applyInPandas(lambda part: group(part), SWEEP))


def many(calls: list[Callable[[], DataFrame]]) -> DataFrame:
    """The rows of several sweeps."""
    out = None
    for one in at_once(calls):
        out = one if out is None else out.unionByName(one)
    return out


def unskewed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of five methods against the number of sites and the support, on three databases of the tables and a generated one."""
    return many([partial(sweep, spark, sf_dir, name, SITES, SUPPORTS) for name in ("order_ptype", "order_attr", "line_attr", "generated")])


def second_database(spark: SparkSession, sf_dir: str, name: str = "line_attr") -> DataFrame:
    """Cuts at 16 and 52 sites, supports 12 and 30 %."""
    return sweep(spark, sf_dir, name, (16, 52), (12, 30))


def third_database(spark: SparkSession, sf_dir: str, name: str = "order_attr") -> DataFrame:
    """Cuts at 8 and 56 sites, supports 6 and 30 %."""
    return sweep(spark, sf_dir, name, (8, 56), (6, 30))


def generated_cuts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both pairs of cuts on a generated database with over a thousand candidates."""
    return sweep(spark, sf_dir, MADE.name, (8, 16, 52, 56), (3, 6, 12, 30))


def directions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the experiments claim of unskewed databases, and in how many of the generated cuts it holds.

    Cuts with under 100 candidates are left to the tables: there is little to save.
    """
    cost = generated_cuts(spark, sf_dir).where("support <= 12").groupBy("n_sites", "support").pivot("method", list(FIVE)).agg(F.first("bytes"))
    claims = {
        "negotiated sends fewer bytes than polling_site": F.col("negotiated") < F.col("polling_site"),
        "polling_site sends fewer bytes than all_counts": F.col("polling_site") < F.col("all_counts"),
        "negotiated sends fewer bytes than all_counts": F.col("negotiated") < F.col("all_counts"),
        "threshold_only sends fewer bytes than negotiated": F.col("threshold_only") < F.col("negotiated"),
        "leader_gated is within a tenth of negotiated": F.abs(F.col("leader_gated") - F.col("negotiated")) <= 0.1 * F.col("negotiated"),
    }
    rows = cost.select(F.explode(F.array(*[F.struct(F.lit(k).alias("claim"), v.alias("holds")) for k, v in claims.items()])).alias("r")).select("r.*")
    return rows.groupBy("claim").agg(F.count_if("holds").alias("held"), F.count("*").alias("cuts"))


def buffer_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes, buffers sent and utilisation without buffers and with 96 and 1500 bytes, with many candidates and with few."""
    sizes = (None, 96, 1500)
    return many([partial(sweep, spark, sf_dir, "doc_words", (16,), (40,), FIVE, sizes), partial(sweep, spark, sf_dir, "user_day", (16,), (12,), FIVE, sizes)])


def utilisation_by_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Buffers sent and their utilisation against the number of sites."""
    return many([partial(sweep, spark, sf_dir, "doc_words", (8, 16, 32, 64), (40,), FIVE, (96, 1500)), partial(sweep, spark, sf_dir, "generated", (8, 16, 32, 64), (6,), FIVE, (96, 1500))])


def skewed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """64 equal sites and one as large as all of them, against the support, on two databases."""
    return many([partial(sweep, spark, sf_dir, "order_ptype", ("skew65",), (6, 12, 30), SIX), partial(sweep, spark, sf_dir, "doc_words", ("skew65",), (40, 50, 60), SIX)])


def cost_of(tx: DataFrame, spec: MiningSpec, method: str, fixture: str, n_sites: int, support: int, stage2: str = "flat") -> tuple:
    """One row of COST, of a run in the form that the schedule names."""
    found = mine(tx, spec, method, stage2)
    said = ledger.totals(found.ledger, spec.encoding).first()
    levels = [x for x in found.levels if x["level"]]
    name = spec.schedule.kind + (f"/{spec.schedule.buffer_bytes}" if spec.schedule.buffer_bytes else "")
    total = lambda k: sum(int(x.get(k) or 0) for x in levels)
    return method, fixture, n_sites, support, name, total("candidates"), total("frequent"), said["messages"], said["bytes"], said["passes"], total("rounds")


def ablate(spark: SparkSession, sf_dir: str, base: Fixture) -> DataFrame:
    """The own order on and off, the gate on and off, finishing counts on and off, lattice pruning on and off."""
    tx = durable(placed(spark, sf_dir, base))
    n = tx.select("site").distinct().count()
    one = lambda label, schedule, method, stage2="flat": (label, *cost_of(tx, spec_of(base, schedule), method, base.name, n, base.support, stage2))
    calls = [partial(one, f"order={order}", replace(SERIAL, order=order), "negotiated") for order in ("rating", "cand", "random")]
    calls += [
        partial(one, "gate", SERIAL, "leader_gated"), partial(one, "no finishing counts", SERIAL, "threshold_only"),
        partial(one, "pruned rules", SERIAL, "threshold_only", "pruned"), partial(one, "gate, no finishing counts", SERIAL, "combined"),
    ]
    rows = at_once(calls)
    return spark.createDataFrame(rows, "variant string, " + COST)


def peer_scale(spark: SparkSession, sf_dir: str, support: int = 12, methods=("all_counts", "polling_site", "negotiated")) -> DataFrame:
    """One site a customer: thousands of tiny peers. Almost any item is frequent at one of them, so polling nears all-counts."""
    base = Fixture("order_ptype", "customer", support)
    tx = durable(placed(spark, sf_dir, base))
    n = tx.select("site").distinct().count()
    return spark.createDataFrame(at_once([partial(cost_of, tx, spec_of(base), m, base.name, n, support) for m in methods]), COST)


def pruning(spark: SparkSession, sf_dir: str, base: Fixture, confidence: Threshold = Threshold(9, 10)) -> DataFrame:
    """Rules tested, inferred and silenced by the flat second stage and by the lattice walk, and their messages."""
    tx = durable(placed(spark, sf_dir, base))

    def row(walk: str) -> tuple:
        found = mine(tx, spec_of(base, confidence=confidence), "threshold_only", walk)
        last = found.levels[-1]
        said = ledger.totals(found.ledger.where("level = 0"), Encoding()).first()
        return walk, last["tested"], last["inferred"], last["silenced"], last["steps"], found.rules.count(), said["messages"], said["bytes"]

    return spark.createDataFrame(at_once([partial(row, w) for w in ("flat", "pruned")]), "walk string, tested long, inferred long, silenced long, steps long, rules long, messages long, bytes long")


def spark_cost(spark: SparkSession, sf_dir: str, base: Fixture, methods=FIVE) -> DataFrame:
    """What Spark itself spends on a method beside the bytes of its messages: rounds, jobs, bytes shuffled, seconds."""
    tx = durable(placed(spark, sf_dir, base))
    context = spark.sparkContext
    store = context._jsc.sc().statusStore()

    def written() -> int:
        every = store.executorList(False)
        return sum(every.apply(i).totalShuffleWrite() for i in range(every.size()))

    rows = []
    for method in methods:
        before, began, group = written(), time.time(), uuid.uuid4().hex
        context.setJobGroup(group, method)
        found = mine(tx, spec_of(base), method)
        said = ledger.totals(found.ledger, Encoding()).first()
        rounds = sum(int(x.get("rounds") or 0) for x in found.levels)
        rows.append((method, rounds, said["bytes"], written() - before, len(context.statusTracker().getJobIdsForGroup(group)), time.time() - began))
        context.setLocalProperty("spark.jobGroup.id", None)
    return spark.createDataFrame(rows, "method string, rounds int, message_bytes long, shuffle_bytes long, jobs int, seconds double")


def encodings(found: DataFrame) -> DataFrame:
    """A ledger's bytes if passes cost a byte, and if finishing counts carry no number."""
    kinds = {"as_is": Encoding(), "passes_cost_1": Encoding(pass_bytes=1), "bare_finishing": Encoding(final_with_id=False)}
    out = None
    for name, e in kinds.items():
        one = ledger.totals(found, e).select(F.lit(name).alias("encoding"), "messages", "bytes", "passes")
        out = one if out is None else out.unionByName(one)
    return out


def report(cost: DataFrame, methods: tuple[str, ...] = FIVE) -> DataFrame:
    """Bytes as a table: a row a support and number of sites, a column a method."""
    return cost.groupBy("fixture", "support", "n_sites").pivot("method", list(methods)).agg(F.first("bytes")).orderBy("fixture", "support", "n_sites")


def subtotals(cost: DataFrame) -> DataFrame:
    """Messages and bytes rolled up from (method, fixture, n_sites) to all."""
    return cost.rollup("method", "fixture", "n_sites").agg(F.sum("messages").alias("messages"), F.sum("bytes").alias("bytes"))
