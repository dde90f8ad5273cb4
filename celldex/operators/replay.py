"""What building a tree by single inserts does and costs, without iterating over the inserts.

A node divides at the arrival of its (capacity + 1)-th point (over rule). So the moments of division
follow from the first arrivals of each node; they are merged upward level by level, at most
capacity + 1 of them for each child, and no level needs all points of a node in one task. The depth a
point meets is the number of nodes above its cell that divided before it came.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from celldex.functions.cells import prefix_at, shift_down, shift_up
from celldex.functions.space import Space, with_cells
from celldex.operators.kept import kept


def split_times(ordered: DataFrame, levels: int, capacity: int, split_rule: str = "over") -> DataFrame:
    """depth, prefix, split_seq of every node that divides; ordered: z, seq."""
    need = capacity + 1 if split_rule == "over" else capacity
    kept = ordered.select(F.col("z").alias("prefix"), "seq")
    out = None
    for depth in range(levels, -1, -1):
        if depth < levels:
            kept = kept.select(shift_down(F.col("prefix"), 2).alias("prefix"), "seq")
        nth = F.row_number().over(Window.partitionBy("prefix").orderBy("seq"))
        ranked = kept.withColumn("nth", nth).where(F.col("nth") <= need)
        if depth < levels:
            here = ranked.where(F.col("nth") == need).select(F.lit(depth).alias("depth"), "prefix", F.col("seq").alias("split_seq"))
            out = here if out is None else out.unionByName(here)
        kept = ranked.drop("nth")
    return out


def replay(points: DataFrame, space: Space, capacity: int, split_rule: str = "over", order: str = "obj_id") -> DataFrame:
    """seq, obj_id, z, depth_at_access, qt_visits, dql_repair, dql_hops, splits_triggered, dqe_writes.

    Arrival is by ``order``. A point reads the pointer before its own divisions; all cells name the root at first.
    """
    levels = space.levels
    seq = kept(with_cells(points, space).select("obj_id", "z", F.col(order).alias("seq")))
    splits = kept(split_times(seq, levels, capacity, split_rule))
    cells = seq.select("z").distinct()
    chain = cells.select("z", F.explode(F.sequence(F.lit(0), F.lit(levels - 1))).alias("depth")).withColumn("prefix", prefix_at(F.col("z"), F.col("depth"), levels))
    times = chain.join(splits, ["depth", "prefix"]).groupBy("z").agg(F.collect_list("split_seq").alias("times"))  # at most one for each level
    met = seq.join(times, "z", "left").withColumn("depth_at_access", F.coalesce(F.size(F.filter("times", lambda t: t < F.col("seq"))), F.lit(0)))
    met = met.withColumn("depth_at_access", F.when(F.col("times").isNull(), 0).otherwise(F.col("depth_at_access")))
    last = F.coalesce(F.lag("depth_at_access").over(Window.partitionBy("z").orderBy("seq")), F.lit(0))
    made = splits.groupBy(F.col("split_seq").alias("seq")).agg(F.count("*").cast("int").alias("splits_triggered"), F.sum(shift_up(F.lit(1).cast("long"), ((F.lit(levels) - F.col("depth")) * 2).cast("int"))).alias("dqe_writes"))
    out = met.withColumn("dql_hops", (F.col("depth_at_access") - last).cast("int")).join(made, "seq", "left")
    return out.select(
        "seq", "obj_id", "z", "depth_at_access", (F.col("depth_at_access") + 1).alias("qt_visits"), (F.col("dql_hops") != 0).alias("dql_repair"), "dql_hops",
        F.coalesce("splits_triggered", F.lit(0)).alias("splits_triggered"), F.coalesce("dqe_writes", F.lit(0).cast("long")).alias("dqe_writes"),
    )


def build_costs(played: DataFrame, space: Space) -> DataFrame:
    """A row for each structure: inserts, node visits, look-ups, pointer writes, initial writes, repairs, hops."""
    one = played.agg(F.count("*").alias("n"), F.sum("qt_visits").alias("visits"), F.sum("dqe_writes").alias("writes"), F.sum(F.col("dql_repair").cast("long")).alias("repairs"), F.sum("dql_hops").cast("long").alias("hops"))
    return one.selectExpr(
        "stack(4, 'grid', n, 0L, n, 0L, 0L, 0L, 0L, 'tree', n, visits, 0L, 0L, 0L, 0L, 0L, "
        f"'eager', n, 0L, n, writes, {space.cells}L, 0L, 0L, 'lazy', n, 0L, n, 0L, {space.cells}L, repairs, hops) "
        "AS (structure, inserts, node_visits, lookups, pointer_writes, initial_writes, repairs, hops)"
    )
