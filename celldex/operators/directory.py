"""The cell directory: every cell names the leaf that holds it, eagerly or repaired on access."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from celldex.functions.cells import DIRECTIONS, depth_of, prefix_at, shift_down, unzcode, zcode
from celldex.functions.space import Space
from celldex.operators.quadtree import Tree, ancestors, common_depth, leaf_of, probe_cells


def initial(space: Space, spark) -> DataFrame:
    """Before any data every cell names the root."""
    ix, iy = unzcode(F.col("id"))
    return spark.range(space.cells).select(F.col("id").alias("z"), ix.alias("ix"), iy.alias("iy"), F.lit(0).cast("long").alias("node_id"), F.lit(0).cast("long").alias("epoch"))


def eager(tree: Tree, epoch: int = 0) -> DataFrame:
    """Every cell names its leaf: one row for each cell of the space."""
    rows = tree.leaves.select(F.col("leaf_id").alias("node_id"), F.explode(F.sequence("z_lo", "z_hi")).alias("z"))
    ix, iy = unzcode(F.col("z"))
    return rows.select("z", ix.alias("ix"), iy.alias("iy"), "node_id", F.lit(epoch).cast("long").alias("epoch"))


def intervals(tree: Tree) -> DataFrame:
    """The same function as eager(), one row for each leaf: the leaf is an interval of codes."""
    return tree.leaves.select("z_lo", "z_hi", "leaf_id", "depth")


#: Depth of the nodes that intervals are dealt to for a look-up; in finer spaces, nodes of 16 cells.
BUCKET_DEPTH = 6


def find(df: DataFrame, tree: Tree, code: str = "z", entries: DataFrame | None = None, stale: DataFrame | None = None) -> DataFrame:
    """df with leaf_id, leaf_depth and visits: the directory's entry of its cell names the leaf.

    One equi-join, so df does not grow: on the cell's code with the entries (z, node_id) of a directory at
    hand, otherwise on the coarse node above the cell, within which one interval of codes holds the cell.
    stale: entries that may be out of date; visits are then 1 and the hops from the named node to the leaf.
    """
    if stale is not None:
        met = df.join(stale.select(F.col("z").alias(code), F.col("node_id").alias("named")), code)
        now = resolve(met.select(F.col(code).alias("z"), F.col("named").alias("node_id")).distinct(), tree)
        now = now.select(F.col("z").alias(code), "leaf_id", depth_of(F.col("leaf_id")).alias("leaf_depth"), (F.col("hops") + 1).alias("visits"))
        return met.drop("named").join(now, code)
    if entries is not None:
        met = df.join(entries.select(F.col("z").alias(code), F.col("node_id").alias("leaf_id")), code)
        return met.withColumn("leaf_depth", depth_of(F.col("leaf_id"))).withColumn("visits", F.lit(1))
    return _in_intervals(df, tree, code, max(BUCKET_DEPTH, tree.space.levels - 2)).withColumn("visits", F.lit(1))


def _in_intervals(df: DataFrame, tree: Tree, code: str, bucket_depth: int) -> DataFrame:
    """df with leaf_id and leaf_depth: leaves are dealt to the nodes of bucket_depth that they meet."""
    levels = tree.space.levels
    d = min(bucket_depth, levels)
    lo, hi = (shift_down(F.col(c), 2 * (levels - d)) for c in ("z_lo", "z_hi"))
    held = intervals(tree).select(F.explode(F.sequence(lo, hi)).alias("bucket"), F.col("z_lo").alias("from_code"), F.col("z_hi").alias("to_code"), "leaf_id", F.col("depth").alias("leaf_depth"))
    src = df.withColumn("bucket", prefix_at(F.col(code), d, levels))
    # df may be an explosion that Spark takes for small: no side is broadcast
    return src.join(held.hint("merge"), "bucket").where(F.col(code).between(F.col("from_code"), F.col("to_code"))).drop("bucket", "from_code", "to_code")


def status(is_leaf: Column, was_merged: Column) -> Column:
    """leaf, merged (into an ancestor) or divided; both flags together are illegal."""
    return F.when(is_leaf & was_merged, "illegal").when(is_leaf, "leaf").when(was_merged, "merged").otherwise("divided")


def resolve(cells: DataFrame, tree: Tree) -> DataFrame:
    """Of (z, node_id) pointers: z, stale_node_id, leaf_id, direction, hops to the cell's present leaf.

    A cell's leaf is the only leaf among the nodes that hold it, so climbing after merges and descending
    after splits are one join; hops is the difference of depths.
    """
    levels = tree.space.levels
    got = leaf_of(cells.select("z", F.col("node_id").alias("stale_node_id")), tree)
    old = depth_of(F.col("stale_node_id"))
    gap = F.col("leaf_depth") - old
    return got.select("z", "stale_node_id", "leaf_id", F.when(gap > 0, "down").when(gap < 0, "up").otherwise("none").alias("direction"), F.abs(gap).cast("int").alias("hops"))


def repair(directory: DataFrame, accessed: DataFrame, tree: Tree, epoch: int) -> tuple[DataFrame, DataFrame]:
    """(directory, log) after the accessed cells (z) were looked up: exactly the stale ones are rewritten.

    In a batch a stale cell is repaired once, however often it is accessed.
    """
    touched = directory.join(accessed.select("z").distinct(), "z", "left_semi")
    log = resolve(touched, tree).where("stale_node_id <> leaf_id")
    fixed = log.select("z", F.col("leaf_id").alias("new_id"))
    out = directory.join(fixed, "z", "left").select("z", "ix", "iy", F.coalesce("new_id", "node_id").alias("node_id"), F.when(F.col("new_id").isNotNull(), F.lit(epoch).cast("long")).otherwise(F.col("epoch")).alias("epoch"))
    return out, log


def locate(probes: DataFrame, directory: DataFrame, space: Space) -> DataFrame:
    """q_id, ix, iy, leaf_id, visits: cell number, then one look-up."""
    src = probe_cells(probes, space)
    return src.join(directory.select("z", F.col("node_id").alias("leaf_id")), "z").select("q_id", "ix", "iy", "leaf_id", F.lit(1).alias("visits"))


def locate_lazy(probes: DataFrame, directory: DataFrame, tree: Tree) -> DataFrame:
    """As locate() over a directory that may be stale; visits is 1 and the hops of the repair."""
    src = probe_cells(probes, tree.space).join(directory.select("z", "node_id"), "z")
    now = resolve(src.select("z", "node_id").distinct(), tree)
    return src.join(now, "z").select("q_id", "ix", "iy", "leaf_id", (F.col("hops") + 1).alias("visits"))


def locate_intervals(probes: DataFrame, tree: Tree, bucket_depth: int = 4) -> DataFrame:
    """As locate() over intervals: leaves are dealt to coarse nodes, then z_lo <= z <= z_hi decides."""
    met = _in_intervals(probe_cells(probes, tree.space), tree, "z", bucket_depth)
    return met.select("q_id", "ix", "iy", "leaf_id", F.lit(1).alias("visits"))


def stats(directory: DataFrame, tree: Tree) -> DataFrame:
    """One row: entries, distinct nodes named, entries that do not name their leaf."""
    now = leaf_of(directory.select("z", F.col("node_id").alias("named")), tree)
    return now.agg(F.count("*").alias("entries"), F.count_distinct("named").alias("named"), F.count_if(F.col("named") != F.col("leaf_id")).alias("stale"))


# ---------------------------------------------------------------- neighbours


def probe_beside(direction: str) -> tuple[Column, Column]:
    """The cell beyond a leaf's rectangle that names its neighbour: beside the bottom for E and W, beside
    the left for N and S, beyond the corner for the others."""
    dx, dy = DIRECTIONS[direction]
    col = F.col("x1") + 1 if dx > 0 else F.col("x0") - 1 if dx < 0 else F.col("x0")
    row = F.col("y1") + 1 if dy > 0 else F.col("y0") - 1 if dy < 0 else F.col("y0")
    return col, row


def neighbor(leaves: DataFrame, direction: str, tree: Tree, keep_border: bool = True, stale: DataFrame | None = None) -> DataFrame:
    """leaf_id, dir, nbr_id, steps (1 look-up, and the hops of a stale directory), tree_steps (edges up
    to the common ancestor and down)."""
    levels, last = tree.space.levels, tree.space.side - 1
    col, row = probe_beside(direction)
    # the explodes of one value keep nested code expressions from being copied into each other
    spot = F.explode(F.array(F.struct("leaf_id", "depth", "z_lo", col.alias("px"), row.alias("py")))).alias("s")
    src = leaves.select(spot).select("s.*").withColumn("inside", F.col("px").between(0, last) & F.col("py").between(0, last))
    probe = src.where("inside").select(F.col("leaf_id").alias("own_id"), F.col("depth").alias("own_depth"), "z_lo", F.explode(F.array(zcode(F.col("px"), F.col("py")))).alias("z"))
    got = find(probe, tree, stale=stale)
    meet = F.least(common_depth(F.col("z_lo"), F.col("z"), levels), F.col("own_depth"))
    got = got.select(F.col("own_id").alias("leaf_id"), F.col("leaf_id").alias("nbr_id"), ((F.col("own_depth") - meet) + (F.col("leaf_depth") - meet)).cast("int").alias("tree_steps"), F.col("visits").alias("steps"))
    out = src.select("leaf_id").join(got, "leaf_id", "left" if keep_border else "inner")
    return out.select("leaf_id", F.lit(direction).alias("dir"), "nbr_id", "steps", "tree_steps")


def adjacency(tree: Tree, of: DataFrame | None = None, entries: DataFrame | None = None, stale: DataFrame | None = None) -> DataFrame:
    """leaf_id, nbr_id, touch: every leaf that meets a leaf (of ``of``, or all) at a side or a corner.

    Each leaf looks up the cells around it in the directory, so the work is the total perimeter.
    """
    last = tree.space.side - 1
    src = (of if of is not None else tree.leaves).select(F.col("leaf_id").alias("own_id"), "x0", "y0", "x1", "y1")

    def row(r: Column) -> Column:
        return F.transform(F.sequence(F.col("x0") - 1, F.col("x1") + 1), lambda c: F.struct(c.alias("ix"), r.alias("iy")))

    def column(c: Column) -> Column:
        return F.transform(F.sequence("y0", "y1"), lambda r: F.struct(c.alias("ix"), r.alias("iy")))

    rows = F.concat(row(F.col("y0") - 1), row(F.col("y1") + 1))
    cols = F.concat(column(F.col("x0") - 1), column(F.col("x1") + 1))
    ring = src.withColumn("cell", F.explode(F.concat(rows, cols))).select("own_id", "x0", "y0", "x1", "y1", "cell.ix", "cell.iy").where(F.col("ix").between(0, last) & F.col("iy").between(0, last))
    corner = ~F.col("ix").between(F.col("x0"), F.col("x1")) & ~F.col("iy").between(F.col("y0"), F.col("y1"))
    ring = ring.select("own_id", zcode(F.col("ix"), F.col("iy")).alias("z"), corner.alias("corner"))
    met = find(ring, tree, entries=entries, stale=stale)
    return met.groupBy(F.col("own_id").alias("leaf_id"), F.col("leaf_id").alias("nbr_id")).agg(F.when(F.min("corner"), "corner").otherwise("side").alias("touch"))


__all__ = ["adjacency", "ancestors", "eager", "find", "initial", "intervals", "locate", "locate_intervals", "locate_lazy", "neighbor", "repair", "resolve", "stats", "status"]
