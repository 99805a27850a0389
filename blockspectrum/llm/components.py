"""Connected components of a distributed edge list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HOT_ROWS, materialize, spread_join


def connected(edges: DataFrame, most_rounds: int = 40, hot_rows: int = HOT_ROWS) -> DataFrame:
    """edges: (u, v). Returns (node, root) for every node of an edge; root is the component's least node.

    Each round hangs the larger neighbours of every node on its least neighbour, then the smaller ones: paths halve, so
    the rounds grow with the logarithm of a component's diameter; an error is raised if they run out before nothing
    changes. Every round is a table in the shared folder. Minima are pre-aggregated before the shuffle, and they go back
    to the edges by `spread_join`: the edges of a node with very many neighbours stay where they are.
    """
    e = materialize(edges.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    n, seen = None, None
    for _ in range(most_rounds):
        n = e.count() if n is None else n
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("k")).select("u", F.least("u", "m").alias("m"), "k")
        large = spread_join(both.filter("v > u"), least, "u", "k", 2 * n, hot_rows).filter("v > m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("k"))
        small = spread_join(large, low, "u", "k", 2 * n, hot_rows).filter("v > m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).distinct()
        e = materialize(small)
        state = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        n, seen = state[0], state
    else:
        raise RuntimeError(f"components not settled after {most_rounds} rounds")
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
