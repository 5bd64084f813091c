"""Connected components of an edge table, as joins and aggregations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runtime import Stage


FILE_ROWS = 500_000


def components(edges: DataFrame, stage: Stage, a: str = "a", b: str = "b") -> DataFrame:
    """node, component (the least node reachable) of every node of an edge.

    Alternates two contractions: every neighbour above a node is hung on the node's least neighbour, then
    every neighbour below it is. Minima are pre-aggregated before they are shuffled, each round's edges are written
    to the shared folder, and the edges shrink to stars in a logarithmic number of rounds. So are the minima that a round joins to
    the edges: as both sides of such a join are then shuffled for it alone, Spark splits the edges of a hub. All these tables have
    files in proportion to the number of edges, FILE_ROWS each.
    """
    now = stage.put(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "edges")
    files = max(1, -(-now.count() // FILE_ROWS))

    def put(df: DataFrame, name: str) -> DataFrame:
        return stage.put(df.coalesce(files), name)

    while not _stars(now):
        # Above: each neighbour w > u of u moves to the least of u's neighbourhood.
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = put(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m")), "low")
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # Below: u's lower neighbours, and u itself, move to the least of them.
        large = put(large, "large")
        least = put(large.groupBy("u").agg(F.min("v").alias("m")), "least")
        small = large.join(least, "u")
        moved = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        after = put(moved, "edges")
        for old in (now, low, large, least):
            stage.drop(old)
        now = after
    stars = now.groupBy("u").agg(F.min("v").alias("component"))
    roots = stars.select("component").distinct().select(F.col("component").alias("node"), "component")
    return put(stars.select(F.col("u").alias("node"), "component").unionByName(roots), "components")


def _stars(edges: DataFrame) -> bool:
    """Every node has one edge downwards, and none leads to a node that has one itself."""
    ends = edges.select(F.col("u").alias("x"), F.lit(1).alias("down"), F.lit(0).alias("up")).unionByName(edges.select(F.col("v").alias("x"), F.lit(0).alias("down"), F.lit(1).alias("up")))
    seen = ends.groupBy("x").agg(F.sum("down").alias("down"), F.max("up").alias("up"))
    return seen.where("down > 1 OR (down = 1 AND up = 1)").isEmpty()
