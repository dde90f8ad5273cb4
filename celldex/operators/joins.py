"""Joins around the index: distances, intervals, as-of, ranges."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from celldex.functions.cells import dist
from celldex.functions.space import Space


def distance_join(points: DataFrame, space: Space, eps: float, metric: str = "euclidean") -> DataFrame:
    """a_id < b_id, dist of all pairs at most eps apart.

    Squares of side eps: each point stands in its own and, as a partner, in the eight around it, so two
    near points meet exactly once in the first one's square.
    """
    cell = points.select("obj_id", "x", "y", F.floor((F.col("x") - space.min_x) / eps).alias("gx"), F.floor((F.col("y") - space.min_y) / eps).alias("gy"))
    near = F.array(F.lit(-1), F.lit(0), F.lit(1))
    far = cell.select(F.col("obj_id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"), "gx", "gy").withColumn("dx", F.explode(near)).withColumn("dy", F.explode(near))
    far = far.select("b_id", "bx", "by", (F.col("gx") + F.col("dx")).alias("gx"), (F.col("gy") + F.col("dy")).alias("gy"))
    d = dist(F.col("x"), F.col("y"), F.col("bx"), F.col("by"), metric)
    return cell.join(far, ["gx", "gy"]).where("obj_id < b_id").select(F.col("obj_id").alias("a_id"), "b_id", d.alias("dist")).where(F.col("dist") <= eps)


def asof_join(left: DataFrame, right: DataFrame, at: str, value: str, by: list[str] | None = None, width: int = 1 << 20) -> DataFrame:
    """left with the value of the last right row at or before it (by group).

    The axis is cut into buckets of a width: rows look back within their bucket, and a table with one row
    for each bucket hands on the last value of the buckets before, so no task holds a whole group.
    """
    keys = [*(by or []), "__bucket"]
    bucket = F.floor(F.col(at) / width)
    a = left.withColumns({"__side": F.lit(1), "__v": F.lit(None).cast(right.schema[value].dataType), "__bucket": bucket})
    b = right.select(*(by or []), at, F.lit(0).alias("__side"), F.col(value).alias("__v"), bucket.alias("__bucket"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(*keys).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    last = both.groupBy(*keys).agg(F.max_by("__v", F.when(F.col("__side") == 0, F.col(at))).alias("__end"))
    before = Window.partitionBy(*(by or [])).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    carried = last.select(*keys, F.last("__end", ignorenulls=True).over(before).alias("__carried"))
    held = both.withColumn("__own", F.last("__v", ignorenulls=True).over(w)).where("__side = 1").join(carried, keys)
    return held.withColumn(value, F.coalesce("__own", "__carried")).drop("__side", "__v", "__bucket", "__own", "__carried")


def interval_join(points: DataFrame, intervals: DataFrame, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """points with the intervals (integers, closed) that hold them: buckets of a width, then the bounds."""
    held = intervals.withColumn("__b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return points.withColumn("__b", F.floor(F.col(at) / width)).join(held, "__b").where(F.col(at).between(F.col(lo), F.col(hi))).drop("__b")
