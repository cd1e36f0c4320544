"""Connected components of an edge table by alternating large-star and small-star steps.

Every step is a grouped minimum (partial sums before the shuffle) and an equi-join that
AQE can split at a hub; the edge table never grows, and each round is written to the
shared folder. The driver reads two numbers a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.plans.scratch import materialise


def _large_star(e: DataFrame) -> DataFrame:
    both = e.unionByName(e.select(F.col("p").alias("v"), F.col("v").alias("p")))
    least = both.groupBy("v").agg(F.min("p").alias("m")).select("v", F.least("v", "m").alias("m"))
    return both.where("p > v").join(least, "v").select(F.col("p").alias("v"), F.col("m").alias("p")).distinct()


def _small_star(e: DataFrame) -> DataFrame:
    least = e.groupBy("v").agg(F.min("p").alias("m"))
    moved = e.join(least, "v").where("p <> m").select(F.col("p").alias("v"), F.col("m").alias("p"))
    return moved.unionByName(least.select("v", F.col("m").alias("p"))).distinct()


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node that has an edge; component is its smallest node.

    Loops and null ends are no edges; repeated and reversed edges count once; an edge
    table without rows gives no rows.
    """
    e = (
        edges.where(F.col(src) != F.col(dst))
        .select(F.greatest(src, dst).alias("v"), F.least(src, dst).alias("p"))
        .distinct()
    )
    e, before = materialise(e, "edges"), None
    for _ in range(max_rounds):
        e = materialise(_small_star(_large_star(e)), "edges")
        state = tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("v", "p"))).first())
        if state == before or state[0] == 0:
            break
        before = state
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = e.select(F.col("p").alias("node"), F.col("p").alias("component")).distinct()
    return e.select(F.col("v").alias("node"), F.col("p").alias("component")).unionByName(roots)
