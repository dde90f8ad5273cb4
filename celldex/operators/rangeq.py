"""Range search: which leaves a range meets, and which points it holds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.functions.cells import in_box, node_id, shift_down, shift_up, unzcode, zcode
from celldex.functions.space import Space
from celldex.operators import directory, kernels
from celldex.operators.grid import covered_cells, range_cells
from celldex.operators.kept import kept, shared_dir
from celldex.operators.quadtree import Tree, assign

BOX = ("cx0", "cy0", "cx1", "cy1")


def _fresh(df: DataFrame) -> DataFrame:
    """df with its lineage cut, in the folder that all executors share (a temporary one only on one machine)."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def leaves_in_ranges(ranges: DataFrame, tree: Tree, plan: str = "cells", stale: DataFrame | None = None) -> DataFrame:
    """q_id, leaf_id, covered: every leaf that meets a range, and is it wholly inside?

    ``cells`` enumerates the range's cells and looks them up in the directory (or in a stale one) at once. ``frontier`` walks from the lower
    left corner to the right and up, all ranges together, a round of look-ups at a time. ``kernel`` walks
    each range on its own over a broadcast leaf table. ``tree`` descends from the root.
    """
    boxes = range_cells(ranges, tree.space)
    if plan == "cells":
        got = directory.find(covered_cells(boxes).select("q_id", "z"), tree, stale=stale).select("q_id", "leaf_id").distinct()
    elif plan == "kernel":
        got = kernels.sweep_ranges(boxes, tree).select("q_id", "leaf_id")
    elif plan == "frontier":
        got = _frontier(boxes, tree).select("q_id", "leaf_id")
    elif plan == "tree":
        got = nodes_in_ranges(boxes, tree).where("is_leaf").select("q_id", F.col("node_id").alias("leaf_id"))
    else:
        raise ValueError(f"plan: {plan}")
    return with_covered(got, ranges, tree)


def with_covered(got: DataFrame, ranges: DataFrame, tree: Tree) -> DataFrame:
    s = tree.space
    box = ranges.select("q_id", F.col("qx").alias("rx0"), F.col("qy").alias("ry0"), (F.col("qx") + F.col("qw")).alias("rx1"), (F.col("qy") + F.col("qh")).alias("ry1"))
    rect = tree.leaves.select("leaf_id", "x0", "y0", "x1", "y1")
    inside = (
        (F.lit(s.min_x) + F.col("x0") * s.cell_w >= F.col("rx0")) & (F.lit(s.min_y) + F.col("y0") * s.cell_h >= F.col("ry0"))
        & (F.lit(s.min_x) + (F.col("x1") + 1) * s.cell_w <= F.col("rx1")) & (F.lit(s.min_y) + (F.col("y1") + 1) * s.cell_h <= F.col("ry1"))
    )
    return got.join(rect, "leaf_id").join(box, "q_id").select("q_id", "leaf_id", inside.alias("covered"))


def _frontier(boxes: DataFrame, tree: Tree) -> DataFrame:
    """q_id, leaf_id, cx, cy, round. Each leaf is met once, at its lower left cell within the box."""
    rect = tree.leaves.select("leaf_id", "x0", "y0", "x1", "y1")

    def look(probes: DataFrame) -> DataFrame:
        met = directory.find(probes.withColumn("z", zcode(F.col("px"), F.col("py"))), tree).drop("leaf_depth", "visits", "z").join(rect, "leaf_id")
        return met.withColumns({"cx": F.greatest("x0", "cx0"), "cy": F.greatest("y0", "cy0")}).dropDuplicates(["q_id", "leaf_id"])

    cols = ["q_id", *BOX, "leaf_id", "cx", "cy", "x1", "y1", "round"]
    now = _fresh(look(boxes.select("q_id", *BOX, F.col("cx0").alias("px"), F.col("cy0").alias("py"))).withColumn("round", F.lit(0)).select(cols))
    found, n = now, 0
    while not now.isEmpty():
        n += 1
        side = F.explode(F.array(F.struct((F.col("x1") + 1).alias("px"), F.col("cy").alias("py")), F.struct(F.col("cx").alias("px"), (F.col("y1") + 1).alias("py")))).alias("p")
        probes = now.select("q_id", *BOX, side).select("q_id", *BOX, "p.px", "p.py").where("px <= cx1 AND py <= cy1")
        now = _fresh(look(probes).withColumn("round", F.lit(n)).select(cols).join(found.select("q_id", "leaf_id"), ["q_id", "leaf_id"], "left_anti").select(cols))
        found = _fresh(found.unionByName(now))
    return found.select("q_id", "leaf_id", "cx", "cy", "round")


def nodes_in_ranges(boxes: DataFrame, tree: Tree) -> DataFrame:
    """q_id, node_id, is_leaf of every node that a descent visits: a join for each level."""
    levels = tree.space.levels
    nodes = tree.nodes.select("node_id", "is_leaf")
    now = boxes.select("q_id", *BOX, F.lit(0).cast("long").alias("prefix"), F.lit(0).cast("long").alias("node_id"))
    out = None
    for d in range(levels + 1):
        met = now.join(nodes, "node_id")
        here = met.select("q_id", "node_id", "is_leaf")
        out = here if out is None else out.unionByName(here)
        if d == levels:
            break
        up = levels - d - 1
        kids = met.where("NOT is_leaf").select("q_id", *BOX, F.explode(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda q: F.col("prefix") * 4 + q)).alias("prefix"))
        nx, ny = unzcode(F.col("prefix"))
        kids = kids.withColumns({"nx": nx, "ny": ny}).where(
            (shift_up(F.col("nx"), up) <= F.col("cx1")) & (shift_up(F.col("nx") + 1, up) > F.col("cx0")) & (shift_up(F.col("ny"), up) <= F.col("cy1")) & (shift_up(F.col("ny") + 1, up) > F.col("cy0"))
        )
        now = kids.select("q_id", *BOX, "prefix", node_id(d + 1, F.col("prefix")).alias("node_id"))
    return out


def search(ranges: DataFrame, tree: Tree, points: DataFrame, plan: str = "cells", half_open: bool = False, anchor: str = "lower_left") -> DataFrame:
    """q_id, obj_id, x, y, leaf_id: points of wholly covered leaves untested, those of others tested.

    Edges are closed, or open at the upper ends; ``anchor='center'`` puts (qx, qy) in the middle.
    """
    src = anchored(ranges, anchor)
    met = kept(leaves_in_ranges(src, tree, plan))
    box = src.select("q_id", "qx", "qy", "qw", "qh")
    held = assign(points, tree, met).select("leaf_id", "obj_id", "x", "y")
    joined = met.join(box, "q_id").join(held, "leaf_id")
    test = in_box(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"), F.col("qx") + F.col("qw"), F.col("qy") + F.col("qh"), half_open)
    free = F.lit(False) if half_open else F.col("covered")
    return joined.where(free | test).select("q_id", "obj_id", "x", "y", "leaf_id")


def anchored(ranges: DataFrame, anchor: str) -> DataFrame:
    if anchor == "lower_left":
        return ranges
    if anchor != "center":
        raise ValueError(f"anchor: {anchor}")
    return ranges.withColumns({"qx": F.col("qx") - F.col("qw") / 2, "qy": F.col("qy") - F.col("qh") / 2})


def count(ranges: DataFrame, tree: Tree, points: DataFrame, plan: str = "cells") -> DataFrame:
    """q_id, n, n_untested, n_tested: counts of covered leaves are read, points of others tested."""
    met = kept(leaves_in_ranges(ranges, tree, plan))
    free = met.where("covered").join(tree.leaves.select("leaf_id", "n"), "leaf_id").groupBy("q_id").agg(F.sum("n").alias("n_untested"))
    held = assign(points, tree, met.where("NOT covered")).select("leaf_id", "x", "y")
    tested = met.where("NOT covered").join(ranges.select("q_id", "qx", "qy", "qw", "qh"), "q_id").join(held, "leaf_id")
    hit = in_box(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"), F.col("qx") + F.col("qw"), F.col("qy") + F.col("qh"))
    tests = tested.groupBy("q_id").agg(F.count("*").alias("n_tested"), F.count_if(hit).alias("hits"))
    zero = F.lit(0).cast("long")
    return ranges.select("q_id").join(free, "q_id", "left").join(tests, "q_id", "left").select(
        "q_id", (F.coalesce("n_untested", zero) + F.coalesce("hits", zero)).alias("n"), F.coalesce("n_untested", zero).alias("n_untested"), F.coalesce("n_tested", zero).alias("n_tested")
    )


def code_intervals(ranges: DataFrame, space: Space, depth: int) -> DataFrame:
    """q_id, z_lo, z_hi: intervals of codes, of nodes of one depth, that cover a range; for file pruning."""
    up = 2 * (space.levels - depth)
    cells = covered_cells(range_cells(ranges, space.at(depth)))
    lo = shift_up(F.col("z"), up)
    return cells.select("q_id", lo.alias("z_lo"), (lo + ((1 << up) - 1)).alias("z_hi"))


__all__ = ["anchored", "code_intervals", "count", "leaves_in_ranges", "nodes_in_ranges", "search", "shift_down"]
