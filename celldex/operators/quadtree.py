"""The plain bucket quadtree: bulk shape, descent, neighbours by common ancestor, statistics.

The shape depends on the counts of cells only: a node divides if its count passes the capacity and it
is coarser than a cell. One aggregate over (cell, depth) gives all counts; nothing is collected.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from celldex.functions.cells import depth_of, node_id, parent_id, prefix_at, shift_down, shift_up, unzcode, zcode
from celldex.functions.space import Space, with_cells
from celldex.operators.kept import kept


#: Cells of a space whose leaves may be broadcast: two numbers for each occupied cell.
MAX_SENT = 1 << 20


@dataclass(frozen=True)
class Tree:
    """nodes and leaves of a tree over a space; cells holds the counts of occupied cells, counts those of
    occupied nodes of every depth where they are at hand."""

    space: Space
    capacity: int
    nodes: DataFrame
    leaves: DataFrame
    cells: DataFrame
    split_rule: str = "over"
    counts: DataFrame | None = None

    def pinned(self) -> Tree:
        """The same tree with its node and leaf tables kept by the executors."""
        return replace(self, nodes=self.nodes.persist(StorageLevel.MEMORY_AND_DISK), leaves=self.leaves.persist(StorageLevel.MEMORY_AND_DISK))


def cell_counts(points: DataFrame, space: Space, outside: str = "error") -> DataFrame:
    return with_cells(points, space, outside).groupBy("z").agg(F.count("*").alias("n"))


def level_counts(cells: DataFrame, levels: int) -> DataFrame:
    """depth, prefix, n of every node that holds a point, for all depths."""
    return (
        cells.select("n", "z", F.explode(F.sequence(F.lit(0), F.lit(levels))).alias("depth"))
        .select("depth", prefix_at(F.col("z"), F.col("depth"), levels).alias("prefix"), "n")
        .groupBy("depth", "prefix")
        .agg(F.sum("n").alias("n"))
    )


def overfull(n: Column, capacity: int, split_rule: str) -> Column:
    if split_rule not in ("over", "reach"):
        raise ValueError(f"split_rule: {split_rule}")
    return n > capacity if split_rule == "over" else n >= capacity


def build(points: DataFrame, space: Space, capacity: int, split_rule: str = "over", max_depth: int | None = None, outside: str = "error") -> Tree:
    """The quadtree of a set of points; max_depth above the space's levels refines the plain tree."""
    if max_depth is not None:
        space = space.at(max_depth)
    return from_cells(cell_counts(points, space, outside), space, capacity, split_rule)


def from_cells(cells: DataFrame, space: Space, capacity: int, split_rule: str = "over", counts: DataFrame | None = None) -> Tree:
    """The tree of the counts of cells; counts: level_counts(cells), where they are written already."""
    levels, given = space.levels, counts
    counts = level_counts(cells, levels) if given is None else given
    internal = counts.where(overfull(F.col("n"), capacity, split_rule) & (F.col("depth") < levels))
    divided = internal.select("depth", "prefix")
    children = divided.select((F.col("depth") + 1).alias("depth"), F.explode(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda q: F.col("prefix") * 4 + q)).alias("prefix"))
    root = cells.sparkSession.range(1).select(F.lit(0).alias("depth"), F.col("id").alias("prefix"))
    bare = children.unionByName(root).join(divided, ["depth", "prefix"], "left_anti")
    leaf = bare.join(counts, ["depth", "prefix"], "left").select("depth", "prefix", F.coalesce("n", F.lit(0)).alias("n"))
    every = internal.select("depth", "prefix", "n", F.lit(False).alias("is_leaf")).unionByName(leaf.withColumn("is_leaf", F.lit(True)))
    nx, ny = unzcode(F.col("prefix"))
    node = node_id(F.col("depth"), F.col("prefix"))
    nodes = every.select(node.alias("node_id"), parent_id(node).alias("parent_id"), "depth", nx.alias("nx"), ny.alias("ny"), "n", "is_leaf", F.lit(False).alias("was_merged"))
    return Tree(space, capacity, nodes, leaf_table(leaf, levels), cells, split_rule, given)


def leaf_table(leaf: DataFrame, levels: int) -> DataFrame:
    """leaf_id, depth, cell rectangle, code interval and count of (depth, prefix, n)."""
    nx, ny = unzcode(F.col("prefix"))
    up = (F.lit(levels) - F.col("depth")).cast("int")
    size = shift_up(F.lit(1), up)
    lo = shift_up(F.col("prefix"), up * 2)
    leaf, nx, ny = leaf.select("depth", "prefix", "n", nx.alias("nx"), ny.alias("ny")), F.col("nx"), F.col("ny")  # each decoded once
    return leaf.select(
        node_id(F.col("depth"), F.col("prefix")).alias("leaf_id"), "depth",
        shift_up(nx, up).alias("x0"), shift_up(ny, up).alias("y0"), (shift_up(nx + 1, up) - 1).alias("x1"), (shift_up(ny + 1, up) - 1).alias("y1"),
        lo.alias("z_lo"), (lo + size.cast("long") * size - 1).alias("z_hi"), "n",
    )


def ancestors(df: DataFrame, levels: int, code: str = "z") -> DataFrame:
    """df with a row for each depth: depth and node_id of the node that holds the cell."""
    return df.withColumn("depth", F.explode(F.sequence(F.lit(0), F.lit(levels)))).withColumn("node_id", node_id(F.col("depth"), prefix_at(F.col(code), F.col("depth"), levels)))


def leaf_of(df: DataFrame, tree: Tree, code: str = "z") -> DataFrame:
    """df with leaf_id and leaf_depth of its cells: the one leaf among the nodes that hold a cell."""
    chain = ancestors(df.drop("depth", "node_id"), tree.space.levels, code)
    leaf = tree.leaves.select(F.col("leaf_id").alias("node_id"), F.col("depth").alias("leaf_depth"))
    return chain.drop("depth").join(leaf, "node_id").withColumnRenamed("node_id", "leaf_id")


def assign(points: DataFrame, tree: Tree, only: DataFrame | None = None) -> DataFrame:
    """points with their leaf: occupied cells find their leaves first, then points join on the cell.

    only: the leaf_id of the leaves whose points are wanted; their cells are written first, so that few
    of them reach the points without a shuffle of these. In a space of at most MAX_SENT cells these are few
    enough to be sent to every task, whatever Spark thinks of their size.
    """
    cells = leaf_of(tree.cells.select("z"), tree)
    if only is not None:
        cells = kept(cells.join(only.select("leaf_id").distinct(), "leaf_id", "left_semi").select("z", "leaf_id"))
        if tree.space.cells <= MAX_SENT:
            cells = F.broadcast(cells)
    return with_cells(points, tree.space).join(cells, "z")


def locate(probes: DataFrame, tree: Tree, plan: str = "prefix") -> DataFrame:
    """q_id, ix, iy, leaf_id, visits (nodes from the root to the leaf) by descent.

    ``prefix``: one join with the chain of nodes above the probe's cell. ``levels``: a join for each
    level, as a descent goes. Probes outside of the space count as in the nearest cell.
    """
    src = probe_cells(probes, tree.space)
    if plan == "prefix":
        got = leaf_of(src, tree)
        return got.select("q_id", "ix", "iy", "leaf_id", (F.col("leaf_depth") + 1).alias("visits"))
    if plan != "levels":
        raise ValueError(f"plan: {plan}")
    nodes = tree.nodes.select("node_id", "is_leaf")
    now = src.withColumn("node_id", F.lit(0).cast("long"))
    done = None
    for d in range(tree.space.levels + 1):
        met = now.join(nodes, "node_id")
        here = met.where("is_leaf").select("q_id", "ix", "iy", F.col("node_id").alias("leaf_id"), F.lit(d + 1).alias("visits"))
        done = here if done is None else done.unionByName(here)
        if d < tree.space.levels:
            now = met.where("NOT is_leaf").drop("is_leaf").withColumn("node_id", node_id(d + 1, prefix_at(F.col("z"), d + 1, tree.space.levels)))
    return done


def probe_cells(probes: DataFrame, space: Space) -> DataFrame:
    src = probes.select("q_id", F.col("qx").alias("x"), F.col("qy").alias("y"))
    return with_cells(src, space, "clamp").select("q_id", "ix", "iy", "z")


def common_depth(a: Column, b: Column, levels: int) -> Column:
    """Depth of the deepest node that holds two cells, given their codes: from the highest bit in which they differ."""
    bits = F.length(F.bin(a.bitwiseXOR(b)))
    return F.when(a == b, levels).otherwise(F.lit(levels) - F.floor((bits + 1) / 2)).cast("int")


def stats(tree: Tree) -> DataFrame:
    """Leaves, empty ones, counts and overfull ones for each depth, and in total (depth null)."""
    return tree.leaves.groupingSets([["depth"], []], "depth").agg(
        F.count("*").alias("leaves"), F.count_if(F.col("n") == 0).alias("empty"), F.min("n").alias("n_min"), F.avg("n").alias("n_avg"), F.max("n").alias("n_max"), F.count_if(F.col("n") > tree.capacity).alias("overflow"),
    )


def check_partition(nodes: DataFrame, levels: int) -> DataFrame:
    """One row: divided nodes whose children do not fill them, and pairs of overlapping leaves."""
    area = F.expr(f"shiftleft(1L, cast(2 * ({levels} - depth) as int))")
    a = nodes.withColumn("area", area)
    kids = a.groupBy(F.col("parent_id").alias("node_id")).agg(F.sum("area").alias("kids"))
    torn = a.where("NOT is_leaf").select("node_id", "area").join(kids, "node_id", "left").where("kids IS NULL OR kids <> area").agg(F.count("*").alias("torn"))
    doubled = nodes.where("is_leaf").agg((F.count("*") - F.count_distinct("node_id")).alias("doubled"))
    total = a.where("is_leaf").agg((F.sum("area") - F.lit(1 << (2 * levels))).alias("area_excess"))
    return torn.crossJoin(doubled).crossJoin(total)


__all__ = ["Tree", "assign", "build", "cell_counts", "depth_of", "from_cells", "leaf_of", "level_counts", "locate", "stats", "zcode"]
