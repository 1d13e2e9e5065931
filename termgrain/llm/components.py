"""Connected components of an edge table, by alternating star contractions.

Every round is two aggregations and joins over the edges alone and is written to the shared folder, so
lineage stays short and nothing but two numbers a round reaches the driver.  Hub nodes are met by partial
minima and by joins that Spark can split; no node's neighbours are ever collected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import written


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1_000_003), F.sum(F.hash("v", "u").cast("long"))).first())


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root): for every node that isn't the smallest of its component, the smallest.

    ``edges``: columns u, v (long).  Self loops, repeated and reversed edges are allowed; null ends are
    dropped; no edges give an empty result.  Raises if ``most_rounds`` don't suffice (a path of n nodes
    takes about log2(n))."""
    stars = written(edges.where("u is not null and v is not null and u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    before = _state(stars)
    for _ in range(most_rounds):
        if before[0] == 0:
            break
        # every larger neighbour moves to the smallest neighbour (or the node itself)
        both = stars.unionByName(stars.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # every smaller neighbour, and the node itself, moves to the smallest neighbour
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        moved = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        stars = written(moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "stars")
        after = _state(stars)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return stars.select(F.col("u").alias("node"), F.col("v").alias("root"))
