"""Connected components of an edge table, without gathering it anywhere.

Alternating star contraction: each round points the larger neighbours of a node at the smallest
label the node sees, then does the same for its smaller neighbours. Rounds grow with the logarithm
of the longest path. Minima come from partial aggregates and are joined back, so a hub with
millions of neighbours never sits in one task as a group; the joins are plain equi-joins that
adaptive execution may split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import saved


def _is_star_forest(edges: DataFrame) -> bool:
    """Every child has one parent, and no parent is a child."""
    seen = edges.select(F.col("a").alias("n"), F.lit(1).alias("child"), F.lit(0).alias("parent")).union(
        edges.select(F.col("b"), F.lit(0), F.lit(1))
    )
    wrong = seen.groupBy("n").agg(F.sum("child").alias("c"), F.max("parent").alias("p")).filter("c > 1 or (c > 0 and p > 0)")
    return wrong.isEmpty()


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(edges.select("b", "a"))
    low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(low, "u").filter("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    low = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(low, "a").filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.union(low.select("a", F.col("m").alias("b"))).distinct()


def connected_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """``edges(src, dst)`` -> ``(node, component)``: the smallest node reachable, for every node
    that has an edge. Null ends and loops are ignored; repeated edges are allowed."""
    now = saved(
        edges.select(F.greatest("src", "dst").alias("a"), F.least("src", "dst").alias("b"))
        .filter("src is not null and dst is not null and src <> dst")
        .distinct(),
        "edges",
    )
    for _ in range(rounds):
        if _is_star_forest(now):
            break
        now = saved(_small_star(_large_star(now)), "stars")
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(
        now.select("b", "b").distinct()
    )
