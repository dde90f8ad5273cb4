"""k nearest neighbours as joins: a bound from counts first, then exact distances inside it.

For each probe the finest square of 3 x 3 equal nodes around it that holds k points bounds the k-th
distance by the square's farthest corner. Only leaves within that bound are opened. All steps are
equi-joins on node numbers; neither leaves nor points are paired with probes they are not near.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from celldex.functions.cells import dist, maxdist, mindist, node_id, shift_down, shift_up, zcode
from celldex.functions.space import with_cells
from celldex.operators.kept import kept
from celldex.operators.quadtree import Tree, ancestors, assign, level_counts


def _around(df: DataFrame, reach: int, side: Column) -> DataFrame:
    """A row for each node within ``reach`` of node (nx, ny) of a square of ``side`` nodes: ax, ay."""
    steps = F.sequence(F.lit(-reach), F.lit(reach))
    out = df.withColumn("ax", F.explode(F.transform(steps, lambda s: F.col("nx") + s))).withColumn("ay", F.explode(F.transform(steps, lambda s: F.col("ny") + s)))
    return out.where((F.col("ax") >= 0) & (F.col("ay") >= 0) & (F.col("ax") < side) & (F.col("ay") < side))


def _node(levels: int) -> dict[str, Column]:
    """Place, among the nodes of ``depth``, of the one that holds cell (ix, iy)."""
    up = (F.lit(levels) - F.col("depth")).cast("int")
    return {"nx": shift_down(F.col("ix"), up), "ny": shift_down(F.col("iy"), up)}


def bounds(probes: DataFrame, tree: Tree, k: int, metric: str = "euclidean") -> DataFrame:
    """q_id, qx, qy, z, ix, iy, depth, bound: the k-th distance is at most bound (null: fewer than k points)."""
    s, levels = tree.space, tree.space.levels
    src = with_cells(probes.select("q_id", "qx", "qy", F.col("qx").alias("x"), F.col("qy").alias("y")), s, "clamp")
    # a probe's own columns ride along: joining them on again would plan the probes twice
    place = ["q_id", "qx", "qy", "z", "ix", "iy"]
    nodes = src.select(*place, F.explode(F.sequence(F.lit(0), F.lit(levels))).alias("depth")).withColumns(_node(levels))
    counts = level_counts(tree.cells, levels) if tree.counts is None else tree.counts
    square = _around(nodes, 1, shift_up(F.lit(1), F.col("depth"))).withColumn("prefix", zcode(F.col("ax"), F.col("ay")))
    held = square.hint("merge").join(counts, ["depth", "prefix"], "left").groupBy(*place, "depth", "nx", "ny").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    best = held.groupBy(*place).agg(F.max_by(F.struct("depth", "nx", "ny"), F.when(F.col("n") >= k, F.col("depth"))).alias("b"))
    up = (F.lit(levels) - F.col("b.depth")).cast("int")
    low_x, low_y = shift_up(F.greatest(F.col("b.nx") - 1, F.lit(0)), up), shift_up(F.greatest(F.col("b.ny") - 1, F.lit(0)), up)
    high_x, high_y = (F.least(shift_up(F.col(c) + 2, up), F.lit(s.side)) for c in ("b.nx", "b.ny"))
    far = maxdist(F.col("qx"), F.col("qy"), F.lit(s.min_x) + low_x * s.cell_w, F.lit(s.min_y) + low_y * s.cell_h, F.lit(s.min_x) + high_x * s.cell_w, F.lit(s.min_y) + high_y * s.cell_h, metric)
    return best.select(*place, F.coalesce("b.depth", F.lit(0)).alias("depth"), F.when(F.col("b").isNotNull(), far).alias("bound"))


def near_leaves(bounded: DataFrame, tree: Tree, metric: str = "euclidean") -> DataFrame:
    """q_id, qx, qy, bound, leaf_id of the leaves within the bound (all leaves, where it is null).

    The bound is at most the diagonal of 3 nodes of ``depth``, so it reaches no farther than 5 nodes; a leaf near
    the probe is one of these nodes, lies below one or above one.
    """
    s, levels = tree.space, tree.space.levels
    reach_x = F.ceil(F.col("bound") / (F.lit(s.cell_w) * shift_up(F.lit(1), (F.lit(levels) - F.col("depth")).cast("int"))))
    reach_y = F.ceil(F.col("bound") / (F.lit(s.cell_h) * shift_up(F.lit(1), (F.lit(levels) - F.col("depth")).cast("int"))))
    side = shift_up(F.lit(1), F.col("depth"))
    spot = bounded.withColumns(_node(levels) | {"rx": F.coalesce(reach_x, F.lit(0)).cast("int"), "ry": F.coalesce(reach_y, F.lit(0)).cast("int")})
    spot = spot.withColumn("ax", F.explode(F.sequence(F.greatest(F.col("nx") - F.col("rx"), F.lit(0)), F.least(F.col("nx") + F.col("rx"), side - 1))))
    spot = spot.withColumn("ay", F.explode(F.sequence(F.greatest(F.col("ny") - F.col("ry"), F.lit(0)), F.least(F.col("ny") + F.col("ry"), side - 1))))
    spot = spot.select("q_id", "qx", "qy", "bound", "depth", zcode(F.col("ax"), F.col("ay")).alias("prefix"))
    above = spot.select("q_id", "qx", "qy", "bound", "depth", "prefix", F.explode(F.sequence(F.lit(0), F.col("depth"))).alias("d"))
    above = above.select("q_id", "qx", "qy", "bound", node_id(F.col("d"), shift_down(F.col("prefix"), ((F.col("depth") - F.col("d")) * 2).cast("int"))).alias("leaf_id")).distinct()
    rect = tree.leaves.select("leaf_id", "depth", "z_lo", "x0", "y0", "x1", "y1")
    # Spark takes the nodes around a few probes for a few rows, and would collect and broadcast a thousand times as many
    one = above.hint("merge").join(rect.drop("depth", "z_lo"), "leaf_id")
    chain = ancestors(rect.withColumnRenamed("depth", "own").withColumnRenamed("z_lo", "z"), levels).where("depth < own").drop("own", "z", "depth")
    two = spot.select("q_id", "qx", "qy", "bound", node_id(F.col("depth"), F.col("prefix")).alias("node_id")).hint("merge").join(chain, "node_id").drop("node_id")
    every = one.unionByName(two)
    gap = mindist(F.col("qx"), F.col("qy"), F.lit(s.min_x) + F.col("x0") * s.cell_w, F.lit(s.min_y) + F.col("y0") * s.cell_h, F.lit(s.min_x) + (F.col("x1") + 1) * s.cell_w, F.lit(s.min_y) + (F.col("y1") + 1) * s.cell_h, metric)
    return every.where(F.col("bound").isNull() | (gap <= F.col("bound"))).select("q_id", "qx", "qy", "bound", "leaf_id")


def top(df: DataFrame, k: int | Column) -> DataFrame:
    """The k nearest rows of each probe; equal distances in order of obj_id."""
    w = Window.partitionBy("q_id").orderBy("dist", "obj_id")
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def refine(probes: DataFrame, tree: Tree, points: DataFrame, k: int, metric: str = "euclidean", within: float | None = None) -> DataFrame:
    """q_id, rank, obj_id, dist of the k nearest points, all if there are fewer; ``within`` limits the distance."""
    near = kept(near_leaves(kept(bounds(probes, tree, k, metric)), tree, metric))
    held = assign(points, tree, near).select("leaf_id", "obj_id", "x", "y")
    d = near.join(held, "leaf_id").withColumn("dist", dist(F.col("qx"), F.col("qy"), F.col("x"), F.col("y"), metric))
    if within is not None:
        d = d.where(F.col("dist") <= within)
    return top(d, k).select("q_id", "rank", "obj_id", "dist")


def where(probes: DataFrame, tree_space, points: DataFrame, k: int, capacity: int, condition: Column) -> DataFrame:
    """k nearest points that meet a condition: the tree of the points that do."""
    from celldex.operators.quadtree import build

    some = points.where(condition)
    return refine(probes, build(some, tree_space, capacity), some, k)


def rounds(probes: DataFrame, tree: Tree, points: DataFrame, k: int, stale: DataFrame | None = None) -> DataFrame:
    """As refine(), growing leaf by leaf: a round opens the neighbours, within the distance known so far,
    of the leaves opened last; it ends when none is left. The bound comes from the probe's own surroundings.
    Leaves are found in the directory, or in a stale one."""
    from celldex.operators.directory import adjacency, find
    from celldex.operators.rangeq import _fresh

    s = tree.space
    rect = tree.leaves.select("leaf_id", "x0", "y0", "x1", "y1")
    limit = bounds(probes, tree, k).select("q_id", "qx", "qy", "z", "bound")
    now = _fresh(find(limit, tree, stale=stale).select("q_id", "qx", "qy", "bound", "leaf_id"))
    found = now
    while not now.isEmpty():
        fresh = now.select("leaf_id").distinct().join(rect, "leaf_id")
        step = now.join(adjacency(tree, fresh, stale=stale).select("leaf_id", "nbr_id"), "leaf_id").select("q_id", "qx", "qy", "bound", F.col("nbr_id").alias("leaf_id")).distinct()
        gap = mindist(F.col("qx"), F.col("qy"), F.lit(s.min_x) + F.col("x0") * s.cell_w, F.lit(s.min_y) + F.col("y0") * s.cell_h, F.lit(s.min_x) + (F.col("x1") + 1) * s.cell_w, F.lit(s.min_y) + (F.col("y1") + 1) * s.cell_h)
        step = step.join(rect, "leaf_id").where(F.col("bound").isNull() | (gap <= F.col("bound"))).select("q_id", "qx", "qy", "bound", "leaf_id")
        now = _fresh(step.join(found.select("q_id", "leaf_id"), ["q_id", "leaf_id"], "left_anti").select("q_id", "qx", "qy", "bound", "leaf_id"))
        found = _fresh(found.unionByName(now))
    held = assign(points, tree).select("leaf_id", "obj_id", "x", "y")
    d = found.join(held, "leaf_id").withColumn("dist", dist(F.col("qx"), F.col("qy"), F.col("x"), F.col("y")))
    return top(d, k).select("q_id", "rank", "obj_id", "dist")
