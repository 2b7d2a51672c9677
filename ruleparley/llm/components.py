"""Connected components of a link table by randomised contraction, distributed throughout."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ruleparley.llm.common import materialize, sized_join


def component_roots(links: DataFrame) -> DataFrame:
    """links (a, b: bigint) -> (node, root): nodes of one component share a root.

    Each round, every node takes the node of least seeded hash among itself and its
    neighbours, and links move to what was taken. The expected number of nodes falls by a
    constant factor a round whatever the shape (chains and stars alike), so rounds grow with
    the logarithm of the nodes. A node that most links share is looked up by broadcast. Every round is a written table in the shared folder; nodes,
    links and components stay on the executors.
    """
    spark = links.sparkSession
    edges = materialize(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links")
    steps: list[DataFrame] = []
    while not edges.isEmpty():
        seed = len(steps)
        rank = lambda c: F.struct(F.xxhash64(F.lit(seed), c).alias("h"), c.alias("v"))
        both = edges.select(F.col("a").alias("node"), F.col("b").alias("next")).union(edges.select(F.col("b"), F.col("a")))
        taken = both.groupBy("node").agg(F.min(rank(F.col("next"))).alias("best"), F.count("*").alias("degree"))
        taken = materialize(taken.select("node", F.least(F.col("best"), rank(F.col("node")))["v"].alias("root"), "degree"), f"taken_{seed}")
        steps.append(taken)
        moved = edges
        for c in "ab":
            moved = sized_join(moved, taken.select(F.col("node").alias(c), F.col("root").alias(f"r{c}"), F.col("degree").alias(f"d{c}")), c, f"d{c}")
        moved = moved.where("ra <> rb")
        edges = materialize(moved.select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct(), f"links_{seed + 1}")
    if not steps:
        return spark.createDataFrame([], "node bigint, root bigint")
    found = steps.pop()
    for step in reversed(steps):
        taken_by = step.groupBy("root").agg(F.count("*").alias("_n"))
        later = taken_by.join(found.select(F.col("node").alias("root"), F.col("root").alias("_root")), "root")
        found = sized_join(step.select("node", "root"), materialize(later, "later"), "root", "_n")
        found = materialize(found.select("node", F.coalesce("_root", "root").alias("root")), "roots")
    return found.select("node", "root")
