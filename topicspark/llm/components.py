"""Connected components over edge tables: alternating large and small stars, all in DataFrame joins.

Each step replaces a node's edges by edges to the least neighbour, so stars grow and paths halve; the
rounds are logarithmic in the longest path. A node's minimum is a partial aggregate, and the join back
has one row a node on its right side, so a hub with very many links is a skewed left side, which AQE
splits. No link or label ever goes to the driver, only a count and a checksum of each round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

EDGES = "u long, v long"


def _checksum(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return tuple(row)


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return both.where("v > u").join(least, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u != v")
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    return down.join(least, "u").select("v", "m").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame, rounds: int = 64) -> DataFrame:
    """(u, v) links -> (node, component), component the least node reachable; nodes without links are left out."""
    now = materialise(edges.where("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links")
    before = _checksum(now)
    if before[0]:
        for _ in range(rounds):
            now = materialise(_small_star(_large_star(now)), "stars")
            after = _checksum(now)
            if after == before:
                break
            before = after
        else:
            raise RuntimeError("components: no fixed point")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
