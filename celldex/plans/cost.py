"""Machine-independent costs of queries on the compared structures, and the choice among them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from celldex.functions.cells import in_box, mindist, node_id, shift_up, zcode
from celldex.operators.directory import adjacency
from celldex.operators.grid import covered_cells, range_cells
from celldex.operators.quadtree import Tree, assign
from celldex.operators.rangeq import leaves_in_ranges, nodes_in_ranges


def range_costs(ranges: DataFrame, tree: Tree, points: DataFrame) -> DataFrame:
    """q_id, d, leaves, qt_nodes, ug_cells, rows_tested, rows_untested of each range."""
    boxes = range_cells(ranges, tree.space)
    cells = boxes.select("q_id", "d", ((F.col("cx1") - F.col("cx0") + 1).cast("long") * (F.col("cy1") - F.col("cy0") + 1)).alias("ug_cells"))
    nodes = nodes_in_ranges(boxes, tree).groupBy("q_id").agg(F.count("*").alias("qt_nodes"))
    met = leaves_in_ranges(ranges, tree).join(tree.leaves.select("leaf_id", "n"), "leaf_id")
    zero = F.lit(0).cast("long")
    own = met.groupBy("q_id").agg(F.count("*").alias("leaves"), F.sum(F.when(F.col("covered"), zero).otherwise(F.col("n"))).alias("rows_tested"), F.sum(F.when(F.col("covered"), F.col("n")).otherwise(zero)).alias("rows_untested"))
    return cells.join(nodes, "q_id").join(own, "q_id").select("q_id", "d", "leaves", "qt_nodes", "ug_cells", "rows_tested", "rows_untested")


def _gap(tree: Tree) -> Column:
    s = tree.space
    return mindist(F.col("qx"), F.col("qy"), F.lit(s.min_x) + F.col("x0") * s.cell_w, F.lit(s.min_y) + F.col("y0") * s.cell_h, F.lit(s.min_x) + (F.col("x1") + 1) * s.cell_w, F.lit(s.min_y) + (F.col("y1") + 1) * s.cell_h)


def knn_costs(probes: DataFrame, answers: DataFrame, tree: Tree, k: int) -> DataFrame:
    """q_id, k, dq_leaves, qt_nodes, objects_offered, adjacency_probes: what is within the k-th distance.

    probes are at most workload.MAX_PROBES rows and are broadcast to the leaves and nodes.
    """
    s, levels = tree.space, tree.space.levels
    dk = answers.groupBy("q_id").agg(F.max("dist").alias("d_k"), F.count("*").alias("c"))
    lim = F.broadcast(probes.select("q_id", "qx", "qy").join(dk, "q_id").withColumn("d_k", F.when(F.col("c") >= k, F.col("d_k")).otherwise(float("inf"))))
    near = tree.leaves.join(lim, _gap(tree) <= F.col("d_k"))
    leaves = near.groupBy("q_id").agg(F.count("*").alias("dq_leaves"), F.sum("n").alias("objects_offered"))
    opened = near.select("leaf_id", "x0", "y0", "x1", "y1").distinct()
    degree = adjacency(tree, opened).groupBy("leaf_id").agg(F.count("*").alias("deg"))
    probed = near.select("q_id", "leaf_id").join(degree, "leaf_id").groupBy("q_id").agg(F.sum("deg").alias("adjacency_probes"))
    up = (F.lit(levels) - F.col("depth")).cast("int")
    box = tree.nodes.select(shift_up(F.col("nx"), up).alias("x0"), shift_up(F.col("ny"), up).alias("y0"), (shift_up(F.col("nx") + 1, up) - 1).alias("x1"), (shift_up(F.col("ny") + 1, up) - 1).alias("y1"))
    nodes = box.join(lim, _gap(tree) <= F.col("d_k")).groupBy("q_id").agg(F.count("*").alias("qt_nodes"))
    assert s.levels == levels
    return leaves.join(nodes, "q_id").join(probed, "q_id").select("q_id", F.lit(k).alias("k"), "dq_leaves", "qt_nodes", "objects_offered", "adjacency_probes")


def empty_cells(probes: DataFrame, answers: DataFrame, tree: Tree) -> DataFrame:
    """q_id, ug_cells, ug_empty: cells of the plain grid within the k-th distance, and those without a point."""
    s = tree.space
    dk = answers.groupBy("q_id").agg(F.max("dist").alias("d_k"))
    r = probes.select("q_id", "qx", "qy").join(dk, "q_id").select("q_id", "qx", "qy", "d_k", F.col("qx").alias("px"), F.col("qy").alias("py"))
    boxes = range_cells(r.select("q_id", "px", "py", "d_k", (F.col("px") - F.col("d_k")).alias("qx"), (F.col("py") - F.col("d_k")).alias("qy"), (F.col("d_k") * 2).alias("qw"), (F.col("d_k") * 2).alias("qh")), s)
    cells = covered_cells(boxes)
    gap = mindist(F.col("px"), F.col("py"), F.lit(s.min_x) + F.col("ix") * s.cell_w, F.lit(s.min_y) + F.col("iy") * s.cell_h, F.lit(s.min_x) + (F.col("ix") + 1) * s.cell_w, F.lit(s.min_y) + (F.col("iy") + 1) * s.cell_h)
    near = cells.where(gap <= F.col("d_k")).join(tree.cells, "z", "left")
    return near.groupBy("q_id").agg(F.count("*").alias("ug_cells"), F.count_if(F.col("n").isNull()).alias("ug_empty"))


def storage(tree: Tree) -> DataFrame:
    """One row: nodes of the tree, its leaves, entries of the directory, occupied nodes of the pyramid, nodes of the full pyramid."""
    levels = tree.space.levels
    from celldex.operators.quadtree import level_counts

    pyr = level_counts(tree.cells, levels).agg(F.count("*").alias("pyramid_occupied"))
    own = tree.nodes.agg(F.count("*").alias("tree_nodes"), F.count_if("is_leaf").alias("tree_leaves"))
    full = (4 ** (levels + 1) - 1) // 3
    return own.crossJoin(pyr).select("tree_nodes", "tree_leaves", F.lit(tree.space.cells).cast("long").alias("directory_entries"), "pyramid_occupied", F.lit(full).cast("long").alias("pyramid_full"))


def advise(costs: DataFrame, height: Column, skewed: Column) -> DataFrame:
    """costs (q_id, d, leaves, qt_nodes, ug_cells, …) with the predicted plan, why, and the predictions.

    A look-up costs one unit, and so does a node visit. The sweep of the directory makes about two
    look-ups for a leaf after the first; the tree visits its nodes; the grid reads its cells, which
    are of no use on skewed data beyond the leaves.
    """
    directory = (F.lit(2) * F.col("leaves") - 1).cast("double")
    tree_cost = F.col("qt_nodes").cast("double")
    grid = F.when(skewed, F.col("ug_cells") * 1.0 + F.col("leaves")).otherwise(F.col("ug_cells") * 1.0)
    least = F.least(directory, tree_cost, grid)
    plan = F.when(directory == least, "directory").when(tree_cost == least, "tree").otherwise("grid")
    why = F.when(plan == "directory", F.when(height >= 6, "deep tree, few leaves").otherwise("few leaves")).when(plan == "tree", "many leaves").otherwise("few cells")
    return costs.withColumns({"plan": plan, "reason": why, "costs": F.create_map(F.lit("directory"), directory, F.lit("tree"), tree_cost, F.lit("grid"), grid)})


def crossover(costs: DataFrame) -> DataFrame:
    """d, queries, directory_units, tree_units, directory_wins for each range size."""
    two = (F.lit(2) * F.col("leaves") - 1).cast("long")
    return costs.groupBy("d").agg(F.count("*").alias("queries"), F.sum(two).alias("directory_units"), F.sum("qt_nodes").alias("tree_units")).withColumn("directory_wins", F.col("directory_units") < F.col("tree_units"))


__all__ = ["advise", "assign", "crossover", "empty_cells", "in_box", "knn_costs", "node_id", "range_costs", "storage", "zcode"]
