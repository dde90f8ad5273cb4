"""Inserts, deletes and moves in batches, with divisions, merges and their pointer costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.functions.cells import level_base, shift_up
from celldex.functions.space import with_cells
from celldex.operators.quadtree import Tree, cell_counts, from_cells, leaf_table


def apply(tree: Tree, inserts: DataFrame | None = None, deletes: DataFrame | None = None) -> Tree:
    """The tree after points came and went. Only counts of cells change hands; with merges at the
    capacity the shape depends on the surviving points alone."""
    cells = tree.cells
    for batch, sign in ((inserts, 1), (deletes, -1)):
        if batch is not None:
            cells = cells.unionByName(cell_counts(batch, tree.space).withColumn("n", F.col("n") * sign))
    cells = cells.groupBy("z").agg(F.sum("n").alias("n")).where("n > 0")
    return from_cells(cells, tree.space, tree.capacity, tree.split_rule)


def changes(old: Tree, new: Tree) -> DataFrame:
    """One row: nodes that divided, nodes that merged, and cells that eager pointers rewrite for each."""
    levels = old.space.levels
    a = old.nodes.where("NOT is_leaf").select("node_id", F.col("depth").alias("d0"))
    b = new.nodes.where("NOT is_leaf").select("node_id", F.col("depth").alias("d1"))
    both = a.join(b, "node_id", "full").where("d0 IS NULL OR d1 IS NULL")
    size = shift_up(F.lit(1).cast("long"), ((F.lit(levels) - F.coalesce("d0", "d1")) * 2).cast("int"))
    zero = F.lit(0).cast("long")
    return both.agg(
        F.count("d1").alias("splits"), F.count("d0").alias("merges"),
        F.coalesce(F.sum(F.when(F.col("d1").isNotNull(), size)), zero).alias("split_writes"), F.coalesce(F.sum(F.when(F.col("d0").isNotNull(), size)), zero).alias("merge_writes"),
    )


def merge_pass(leaves: DataFrame, levels: int, merge_at: int) -> DataFrame:
    """(depth, prefix, n) after each four sibling leaves that hold at most merge_at points became one,
    for as long as there are such. Deepest siblings first, so one step for each level is enough."""
    from celldex.operators.rangeq import _fresh

    now = _fresh(leaves)
    for d in range(levels, 0, -1):
        here = now.where(F.col("depth") == d).withColumn("up", F.floor(F.col("prefix") / 4).cast("long"))
        fit = here.groupBy("up").agg(F.count("*").alias("c"), F.sum("n").alias("n")).where((F.col("c") == 4) & (F.col("n") <= merge_at))
        kept = here.join(fit.select("up"), "up", "left_anti").select("depth", "prefix", "n")
        # each level refers to the one below three times, so its lineage is cut
        now = _fresh(now.where(F.col("depth") != d).unionByName(kept).unionByName(fit.select(F.lit(d - 1).alias("depth"), F.col("up").alias("prefix"), "n")))
    return now


def merged_leaves(tree: Tree, counts: DataFrame, merge_at: int) -> DataFrame:
    """The leaf table after the cells' counts fell to ``counts`` (z, n), merging at merge_at or fewer points."""
    from celldex.operators.quadtree import leaf_of

    n = leaf_of(counts, tree).groupBy("leaf_id").agg(F.sum("n").alias("now"))
    have = tree.leaves.join(n, "leaf_id", "left").select("depth", (F.col("leaf_id") - level_base(F.col("depth"))).alias("prefix"), F.coalesce("now", F.lit(0).cast("long")).alias("n"))
    return leaf_table(merge_pass(have, tree.space.levels, merge_at), tree.space.levels)


def move_costs(moves: DataFrame, tree: Tree) -> DataFrame:
    """One row: moves (ox, oy, nx, ny), look-ups (two each), node visits of a descent, moves within a leaf."""
    from celldex.operators.quadtree import leaf_of

    def at(x: str, y: str, name: str) -> DataFrame:
        src = with_cells(moves.select("move_id", F.col(x).alias("x"), F.col(y).alias("y")), tree.space).select("move_id", "z")
        return leaf_of(src, tree).select("move_id", F.col("leaf_id").alias(f"{name}_leaf"), (F.col("leaf_depth") + 1).alias(f"{name}_visits"))

    both = at("ox", "oy", "old").join(at("nx", "ny", "new"), "move_id")
    return both.agg(F.count("*").alias("moves"), (F.count("*") * 2).alias("lookups"), F.sum(F.col("old_visits") + F.col("new_visits")).alias("node_visits"), F.count_if(F.col("old_leaf") == F.col("new_leaf")).alias("same_leaf"))
