"""Joins that Spark lacks: point-in-range by dyadic blocks, and as-of."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.labels import dyadic_blocks


def range_join(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str) -> DataFrame:
    """Pairs with lo <= at <= hi as one equi-join: ranges are cut into aligned blocks, points name theirs at each level in use.

    No pair is tested in vain and none is found twice.  The levels in use are those that blocks of these ranges have: log2 of the widest at most,
    and a point that lies in no block of a level is dropped before the join.
    """
    width = ranges.agg(F.max(F.col(hi) - F.col(lo))).first()[0]
    if width is None:
        return points.crossJoin(ranges.limit(0))
    top = max(1, int(width) + 1).bit_length()
    cut = ranges.where(F.col(lo) <= F.col(hi)).withColumn("_b", F.explode(dyadic_blocks(F.col(lo), F.col(hi), top)))
    levels = sorted(r[0] for r in cut.select("_b.level").distinct().collect())  # log2 of the widest range at most
    if not levels:
        return points.crossJoin(ranges.limit(0))
    named = points.withColumn("_l", F.explode(F.array(*[F.lit(x) for x in levels]))).withColumn("_k", F.expr(f"shiftright({at}, _l)"))
    blocks = cut.select(F.col("_b.level").alias("_l"), F.col("_b.block").alias("_k")).distinct()
    named = named.join(blocks, ["_l", "_k"], "left_semi")
    return named.join(cut, (F.col("_l") == F.col("_b.level")) & (F.col("_k") == F.col("_b.block"))).drop("_l", "_k", "_b")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """``left`` with the latest right value at or before its time, by one union and one window; null if there is none."""
    rows = left.select(by, at, F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_o"))
    seen = right.select(by, at, F.lit(None).cast(rows.schema["_row"].dataType).alias("_row"), F.col(value).alias("_v"), F.lit(0).alias("_o"))
    so_far = Window.partitionBy(by).orderBy(at, "_o").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.unionByName(seen).withColumn("_v", F.last("_v", ignorenulls=True).over(so_far))
    return out.where(F.col("_row").isNotNull()).select("_row.*", F.col("_v").alias(value))
