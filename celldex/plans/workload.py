"""The experiment workloads: probes, ranges, moves and churn on the point sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from celldex.functions.ordering import hash_order
from celldex.functions.space import Space
from celldex.sources.points import micros, table

#: The measured settings: (levels, capacity).
SMOKE, ORACLE, FAITHFUL, DEEP = (6, 4), (10, 8), (12, 100), (12, 8)
SIZES = (1, 2, 4, 8, 16, 32, 64)
KS = (1, 2, 4, 8, 16, 32, 64)
#: Probes are whole table rows in number, never more than this: it is the published size of the set.
MAX_PROBES = 1000


def probes(points: DataFrame, space: Space, n: int = MAX_PROBES) -> DataFrame:
    """q_id, src_id, qx, qy: the first n points in a fixed shuffled order, moved a little on both axes."""
    if n > MAX_PROBES:
        raise ValueError(f"at most {MAX_PROBES} probes")
    few = points.select("obj_id", "x", "y").orderBy(hash_order(F.col("obj_id")), "obj_id").limit(n)
    q = F.row_number().over(Window.orderBy(hash_order(F.col("obj_id")), "obj_id"))

    def moved(v: str, mul: int, share: float, low: float, high: float):
        u = ((F.col("obj_id") * mul) % 1000003) / 1000003.0
        return F.least(F.greatest(F.col(v) + (u * 2.0 - 1.0) * F.lit(share * (high - low)), F.lit(low)), F.lit(high))

    return few.select(
        q.cast("long").alias("q_id"), F.col("obj_id").alias("src_id"),
        moved("x", 69621, 0.25 / 360, space.min_x, space.max_x).alias("qx"), moved("y", 40692, 0.25 / 180, space.min_y, space.max_y).alias("qy"),
    )


def ranges(probe_rows: DataFrame, space: Space, sizes: tuple[int, ...] = SIZES) -> DataFrame:
    """q_id (100 * probe + place of the size), d, qx, qy, qw, qh: squares of d cells from each probe."""
    d = F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.lit(d).alias("d")) for i, d in enumerate(sizes)))).alias("s")
    return probe_rows.select("q_id", "qx", "qy", d).select(
        (F.col("q_id") * 100 + F.col("s.i")).alias("q_id"), F.col("s.d").alias("d"), "qx", "qy", (F.col("s.d") * space.cell_w).alias("qw"), (F.col("s.d") * space.cell_h).alias("qh")
    )


def moves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """move_id, user_id, ox, oy, nx, ny: consecutive places of a user."""
    e = table(spark, sf_dir, "events", "event_id", "user_id", "value")
    w = "OVER (PARTITION BY user_id ORDER BY event_id)"
    return e.select(F.col("event_id").alias("move_id"), "user_id", F.col("value").alias("ox"), F.expr(f"lead(value, 1) {w}").alias("oy"), F.expr(f"lead(value, 1) {w}").alias("nx"), F.expr(f"lead(value, 2) {w}").alias("ny")).where("ny IS NOT NULL")


def event_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """obj_id, x, y, day (from 0) of the events, for churn."""
    from celldex.sources.points import EPOCH_2024

    x = (micros("ts") - EPOCH_2024) / 1000000.0
    e = table(spark, sf_dir, "events", "event_id", "ts", "value").where("value IS NOT NULL AND ts IS NOT NULL")
    return e.select(F.col("event_id").alias("obj_id"), x.alias("x"), F.col("value").alias("y"), F.floor(x / 86400.0).cast("int").alias("day"))
