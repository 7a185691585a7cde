"""Connected components of an edge table by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def _star(pairs: DataFrame, large: bool) -> DataFrame:
    """``pairs`` (u, v): every node's neighbours hang themselves under its smallest neighbour or itself."""
    both = pairs.select("u", "v").unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
    if not large:
        both = both.where(F.col("v") < F.col("u"))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    hung = both.join(least, "u")
    if large:
        out = hung.where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = hung.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return out.where("u <> v").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(id, component) of every node of ``edges`` (u, v); the component is its smallest node.

    Each round is written to the shared folder; only a count and two sums reach the driver.
    """
    now = materialise(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), "edges")

    def mark(df: DataFrame):
        return tuple(df.agg(F.count("*"), F.sum(F.hash("u", "v").cast("decimal(20,0)")), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first())

    seen = mark(now)
    for _ in range(rounds):
        if not seen[0]:
            break
        now = materialise(_star(_star(now, True), False), "edges")
        found = mark(now)
        if found == seen:
            break
        seen = found
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    leaves = now.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("id"), "component")
    roots = now.select(F.col("v").alias("id")).distinct().join(leaves, "id", "left_anti").select("id", F.col("id").alias("component"))
    return leaves.unionByName(roots)
