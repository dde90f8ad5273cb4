"""k-d trees: alternating median cuts, on points or on whole cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from celldex.functions.cells import unzcode, zcode
from celldex.functions.space import Space
from celldex.operators.quadtree import cell_counts


def build_cells(points: DataFrame, space: Space, capacity: int, max_depth: int | None = None) -> DataFrame:
    """leaf_id, depth, x0, y0, x1, y1 (cells), n: medians fall on cell edges, so no cell is cut.

    A level at a time: the counts of each node's columns (or rows, in turn) are summed from the left and
    the first line with half of the points or more ends the left part. A node whose points all stand
    in one line is cut on the other axis; one cell is never cut. What a level hands on is one row
    for each occupied cell.
    """
    from celldex.operators.rangeq import _fresh

    depth = 2 * space.levels if max_depth is None else max_depth
    ix, iy = unzcode(F.col("z"))
    cells = _fresh(cell_counts(points, space).select(ix.alias("ix"), iy.alias("iy"), "n"))  # read several times
    whole = space.side - 1
    nodes = points.sparkSession.createDataFrame([(1, 0, 0, 0, whole, whole)], "node long, depth int, x0 int, y0 int, x1 int, y1 int")
    held = cells.withColumn("node", F.lit(1).cast("long"))
    done = None
    for d in range(depth + 1):
        size = held.groupBy("node").agg(F.sum("n").alias("n"), F.min("ix").alias("ix0"), F.max("ix").alias("ix1"), F.min("iy").alias("iy0"), F.max("iy").alias("iy1"))
        now = nodes.join(size, "node", "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))
        can_x, can_y = F.col("ix0") < F.col("ix1"), F.col("iy0") < F.col("iy1")
        want = (F.when(can_x, "x").when(can_y, "y") if d % 2 == 0 else F.when(can_y, "y").when(can_x, "x"))
        now = now.withColumn("axis", F.when((F.col("n") > capacity) & F.lit(d < depth), want))
        now = _fresh(now)
        leaf = now.where("axis IS NULL").select(F.col("node").alias("leaf_id"), F.lit(d).alias("depth"), "x0", "y0", "x1", "y1", "n")
        done = leaf if done is None else done.unionByName(leaf)
        open_ = now.where("axis IS NOT NULL")
        if d == depth or open_.isEmpty():
            break
        line = held.join(open_.select("node", "axis", F.col("n").alias("total")), "node").withColumn("at", F.when(F.col("axis") == "x", F.col("ix")).otherwise(F.col("iy")))
        sums = line.groupBy("node", "axis", "total", "at").agg(F.sum("n").alias("n"))
        run = F.sum("n").over(Window.partitionBy("node").orderBy("at"))
        last = F.max("at").over(Window.partitionBy("node"))
        cut = sums.withColumns({"run": run, "last": last}).where((F.col("run") * 2 >= F.col("total")) & (F.col("at") < F.col("last"))).groupBy("node").agg(F.min("at").alias("cut"))
        # half of the points may stand in the last line: cut just before it
        before = sums.withColumn("last", last).where(F.col("at") < F.col("last")).groupBy("node").agg(F.max("at").alias("before"))
        cuts = _fresh(before.join(cut, "node", "left").select("node", F.coalesce("cut", "before").alias("cut")).join(open_.select("node", "axis", "x0", "y0", "x1", "y1"), "node"))
        x, y = F.col("axis") == "x", F.col("axis") == "y"
        low = cuts.select((F.col("node") * 2).alias("node"), F.lit(d + 1).alias("depth"), "x0", "y0", F.when(x, F.col("cut")).otherwise(F.col("x1")).alias("x1"), F.when(y, F.col("cut")).otherwise(F.col("y1")).alias("y1"))
        high = cuts.select((F.col("node") * 2 + 1).alias("node"), F.lit(d + 1).alias("depth"), F.when(x, F.col("cut") + 1).otherwise(F.col("x0")).alias("x0"), F.when(y, F.col("cut") + 1).otherwise(F.col("y0")).alias("y0"), "x1", "y1")
        nodes = low.unionByName(high)
        side = F.when(F.when(F.col("axis") == "x", F.col("ix")).otherwise(F.col("iy")) <= F.col("cut"), 0).otherwise(1)
        held = _fresh(held.join(cuts.select("node", "axis", "cut"), "node").select("ix", "iy", "n", (F.col("node") * 2 + side).alias("node")))
    return done


def build_points(points: DataFrame, capacity: int, max_depth: int, median: str = "exact", accuracy: int = 10_000) -> DataFrame:
    """node, depth, n, axis, cut of every node: cuts at the (approximate) median of the points.

    Points at or below the cut go left. A node whose median is its largest value is cut on the other
    axis, or stays a leaf (axis and cut null), so that no part is empty.
    """
    from celldex.operators.rangeq import _fresh

    held = points.select("x", "y").withColumn("node", F.lit(1).cast("long"))
    out = None
    for d in range(max_depth + 1):
        def mid(c: str):
            return F.percentile(c, F.lit(0.5)) if median == "exact" else F.percentile_approx(c, F.lit(0.5), F.lit(accuracy))

        now = held.groupBy("node").agg(F.count("*").alias("n"), mid("x").alias("mx"), mid("y").alias("my"), F.max("x").alias("hx"), F.max("y").alias("hy"))
        can_x, can_y = F.col("mx") < F.col("hx"), F.col("my") < F.col("hy")
        want = F.when(can_x, "x").when(can_y, "y") if d % 2 == 0 else F.when(can_y, "y").when(can_x, "x")
        now = _fresh(now.withColumn("axis", F.when((F.col("n") > capacity) & F.lit(d < max_depth), want)).withColumn("cut", F.when(F.col("axis") == "x", F.col("mx")).when(F.col("axis") == "y", F.col("my"))))
        here = now.select("node", F.lit(d).alias("depth"), "n", "axis", "cut")
        out = here if out is None else out.unionByName(here)
        open_ = now.where("axis IS NOT NULL").select("node", "axis", "cut")
        if open_.isEmpty():
            break
        go = F.when(F.when(F.col("axis") == "x", F.col("x")).otherwise(F.col("y")) <= F.col("cut"), 0).otherwise(1)
        held = _fresh(held.join(open_, "node").select("x", "y", (F.col("node") * 2 + go).alias("node")))
    return out


def locate_points(probes: DataFrame, nodes: DataFrame, max_depth: int) -> DataFrame:
    """q_id, node, visits by descent: a join with the cut table for each level."""
    now = probes.select("q_id", "qx", "qy").withColumn("node", F.lit(1).cast("long"))
    out = None
    for d in range(max_depth + 1):
        met = now.join(nodes.where(F.col("depth") == d).select("node", "axis", "cut"), "node")
        here = met.where("axis IS NULL").select("q_id", "node", F.lit(d + 1).alias("visits"))
        out = here if out is None else out.unionByName(here)
        go = F.when(F.when(F.col("axis") == "x", F.col("qx")).otherwise(F.col("qy")) <= F.col("cut"), 0).otherwise(1)
        now = met.where("axis IS NOT NULL").select("q_id", "qx", "qy", (F.col("node") * 2 + go).alias("node"))
    return out


def directory(leaves: DataFrame) -> DataFrame:
    """z, ix, iy, node_id: the cell directory over a cell-aligned k-d tree."""
    rows = leaves.withColumn("ix", F.explode(F.sequence("x0", "x1"))).withColumn("iy", F.explode(F.sequence("y0", "y1")))
    return rows.select(zcode(F.col("ix"), F.col("iy")).alias("z"), "ix", "iy", F.col("leaf_id").alias("node_id"))


def check(leaves: DataFrame, space: Space) -> DataFrame:
    """One row: cells covered in all less cells of the space (0 if the leaves tile it), and leaves over capacity area 0."""
    area = (F.col("x1") - F.col("x0") + 1).cast("long") * (F.col("y1") - F.col("y0") + 1)
    return leaves.agg((F.sum(area) - F.lit(space.cells)).alias("area_excess"), F.count_if(area < 1).alias("torn"), F.count("*").alias("leaves"), F.sum("n").alias("points"))


# ---------------------------------------------------------------- searching cell-aligned leaves


def _dealt(df: DataFrame, space: Space, depth: int, x0: str, y0: str, x1: str, y1: str) -> DataFrame:
    """df with a row (bx, by) for each coarse square that a cell rectangle meets."""
    up = space.levels - depth
    out = df.withColumn("bx", F.explode(F.sequence(F.shiftright(x0, up), F.shiftright(x1, up))))
    return out.withColumn("by", F.explode(F.sequence(F.shiftright(y0, up), F.shiftright(y1, up))))


def assign(points: DataFrame, leaves: DataFrame, space: Space, bucket_depth: int = 6) -> DataFrame:
    """points with ix, iy, z and their leaf_id: occupied cells find their leaves by coarse squares, then points join on the cell."""
    from celldex.functions.space import with_cells

    up = space.levels - min(bucket_depth, space.levels)
    held = _dealt(leaves.select("leaf_id", "x0", "y0", "x1", "y1"), space, space.levels - up, "x0", "y0", "x1", "y1")
    placed = with_cells(points, space)
    cells = placed.select("z", "ix", "iy").distinct().withColumns({"bx": F.shiftright("ix", up), "by": F.shiftright("iy", up)})
    owner = cells.join(held, ["bx", "by"]).where("ix BETWEEN x0 AND x1 AND iy BETWEEN y0 AND y1").select("z", "leaf_id")
    return placed.join(owner, "z")


def leaves_in(boxes: DataFrame, leaves: DataFrame, space: Space, bucket_depth: int = 6) -> DataFrame:
    """boxes (q_id, cx0, cy0, cx1, cy1, …) with each leaf they meet, once: in the first square they share."""
    d = min(bucket_depth, space.levels)
    up = space.levels - d
    b = _dealt(boxes, space, d, "cx0", "cy0", "cx1", "cy1")
    met = b.join(_dealt(leaves.select("leaf_id", "x0", "y0", "x1", "y1"), space, d, "x0", "y0", "x1", "y1"), ["bx", "by"])
    first = (F.col("bx") == F.shiftright(F.greatest("x0", "cx0"), up)) & (F.col("by") == F.shiftright(F.greatest("y0", "cy0"), up))
    return met.where(first & F.expr("x0 <= cx1 AND x1 >= cx0 AND y0 <= cy1 AND y1 >= cy0")).drop("bx", "by")


def range_search(ranges: DataFrame, leaves: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    """q_id, obj_id, x, y by way of the leaves that each range meets."""
    from celldex.operators.grid import range_cells

    met = leaves_in(range_cells(ranges, space).select("q_id", "cx0", "cy0", "cx1", "cy1"), leaves, space).select("q_id", "leaf_id")
    box = ranges.select("q_id", "qx", "qy", "qw", "qh")
    held = assign(points, leaves, space).select("leaf_id", "obj_id", "x", "y")
    hit = "x BETWEEN qx AND qx + qw AND y BETWEEN qy AND qy + qh"
    return met.join(box, "q_id").join(held, "leaf_id").where(hit).select("q_id", "obj_id", "x", "y")


def nearest(probes: DataFrame, leaves: DataFrame, points: DataFrame, space: Space, k: int) -> DataFrame:
    """q_id, rank, obj_id, dist: the bound comes from counts of squares, the leaves within it are opened."""
    from celldex.functions.cells import dist
    from celldex.functions.space import axis_index
    from celldex.operators import knn
    from celldex.operators.quadtree import Tree

    counts = Tree(space, 0, leaves, leaves, cell_counts(points, space))
    near = knn.bounds(probes, counts, k).select("q_id", "qx", "qy", F.coalesce("bound", F.lit(float("inf"))).alias("bound"))

    def edge(q: str, sign: int, low: float, high: float, step: float):
        v = F.least(F.greatest(F.col(q) + F.col("bound") * sign, F.lit(low)), F.lit(high))
        return axis_index(v, low, step, space.side, "clamp")

    box = near.withColumns({
        "cx0": edge("qx", -1, space.min_x, space.max_x, space.cell_w), "cx1": edge("qx", 1, space.min_x, space.max_x, space.cell_w),
        "cy0": edge("qy", -1, space.min_y, space.max_y, space.cell_h), "cy1": edge("qy", 1, space.min_y, space.max_y, space.cell_h),
    })
    held = assign(points, leaves, space).select("leaf_id", "obj_id", "x", "y")
    d = leaves_in(box, leaves, space).select("q_id", "qx", "qy", "leaf_id").join(held, "leaf_id").withColumn("dist", dist(F.col("qx"), F.col("qy"), F.col("x"), F.col("y")))
    return knn.top(d, k).select("q_id", "rank", "obj_id", "dist")
