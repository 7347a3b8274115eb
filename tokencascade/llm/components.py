"""Connected components of an edge table by alternating star contraction.

Large-star ties every neighbour above a node to the node's smallest neighbour, small-star does so below; the rounds
needed grow with the logarithm of a component's size. All state is in tables of the shared folder: no component, and
no list of edges, reaches the driver or a single task. Minima are pre-aggregated, and the joins have plain exchanges
on both sides so that adaptive execution can split a node with very many edges.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import materialize, release


def components(edges: DataFrame, most_rounds: int = 40) -> DataFrame:
    """(a long, b long) edges in any direction to (node, component): the smallest node reachable, for nodes with edges.

    Loops and repeated edges are ignored; nulls on either side are dropped; no edges give no rows.
    """
    e = edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    e = materialize(e, "edges")
    seen = None
    for _ in range(most_rounds):
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = materialize(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), "low")
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        large = materialize(large, "large")
        least = materialize(large.groupBy("u").agg(F.min("v").alias("m")), "least")
        small = large.join(least, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        last, e = e, materialize(small.where("u != v").distinct(), "edges")
        release(last, low, large, least)
        now = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1_000_003), F.sum(F.xxhash64("v", "u") % 999_983)).first())
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
