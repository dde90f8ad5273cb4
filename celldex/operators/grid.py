"""The uniform grid and the pyramid of grids, without a tree."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from celldex.functions.cells import DIRECTIONS, cell_neighbor, in_box, zcode
from celldex.functions.space import Space, axis_index, cell_box, with_cells
from celldex.operators.quadtree import level_counts, probe_cells


def build(points: DataFrame, space: Space) -> DataFrame:
    """points with their cell; a bucket is the rows of one z. Write it clustered by z for pruning."""
    return with_cells(points, space)


def clustered(grid: DataFrame) -> DataFrame:
    """The grid in order of z, so that files and row groups hold intervals of codes."""
    return grid.repartitionByRange("z").sortWithinPartitions("z")


def locate(probes: DataFrame, grid: DataFrame, space: Space) -> DataFrame:
    """q_id, z, n: the bucket of each probe and how many points it holds."""
    src = probe_cells(probes, space)
    n = grid.join(src.select("z").distinct(), "z", "left_semi").groupBy("z").agg(F.count("*").alias("n"))
    return src.join(n, "z", "left").select("q_id", "z", F.coalesce("n", F.lit(0)).alias("n"))


def neighbor(probes: DataFrame, space: Space, direction: str) -> DataFrame:
    """q_id, z, dir, nbr_z of the neighbouring cell; null outside of the space."""
    nx, ny = cell_neighbor(F.col("ix"), F.col("iy"), direction, space.levels)
    return probe_cells(probes, space).select("q_id", "z", F.lit(direction).alias("dir"), F.when(nx.isNotNull() & ny.isNotNull(), zcode(nx, ny)).alias("nbr_z"))


def range_cells(ranges: DataFrame, space: Space) -> DataFrame:
    """ranges with the cell box cx0..cx1, cy0..cy1 that they meet; ranges outside the space are left out."""
    x1, y1 = F.col("qx") + F.col("qw"), F.col("qy") + F.col("qh")
    meets = (F.col("qx") <= space.max_x) & (x1 >= space.min_x) & (F.col("qy") <= space.max_y) & (y1 >= space.min_y)
    w, h, n = space.cell_w, space.cell_h, space.side
    return ranges.where(meets).withColumns({
        "cx0": axis_index(F.col("qx"), space.min_x, w, n, "clamp"), "cx1": axis_index(x1, space.min_x, w, n, "clamp"),
        "cy0": axis_index(F.col("qy"), space.min_y, h, n, "clamp"), "cy1": axis_index(y1, space.min_y, h, n, "clamp"),
    })


def covered_cells(boxes: DataFrame) -> DataFrame:
    """A row for each cell of the boxes, with its z; on_edge: must its points be tested?"""
    out = boxes.withColumn("ix", F.explode(F.sequence("cx0", "cx1"))).withColumn("iy", F.explode(F.sequence("cy0", "cy1")))
    edge = (F.col("ix") == F.col("cx0")) | (F.col("ix") == F.col("cx1")) | (F.col("iy") == F.col("cy0")) | (F.col("iy") == F.col("cy1"))
    return out.withColumn("z", zcode(F.col("ix"), F.col("iy"))).withColumn("on_edge", edge)


def range_search(ranges: DataFrame, grid: DataFrame, space: Space) -> DataFrame:
    """q_id, obj_id, x, y: cells are enumerated, only those on the rim have their points tested."""
    cells = covered_cells(range_cells(ranges, space))
    # Spark takes the cells of a few ranges for a few rows, and would broadcast millions
    met = cells.hint("merge").join(grid.select("z", "obj_id", "x", "y"), "z")
    hit = ~F.col("on_edge") | in_box(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"), F.col("qx") + F.col("qw"), F.col("qy") + F.col("qh"))
    return met.where(hit).select("q_id", "obj_id", "x", "y")


def balance(grid: DataFrame, space: Space) -> DataFrame:
    """One row: occupied and empty cells, largest and mean bucket, their ratio, Gini coefficient of the occupied."""
    n = grid.groupBy("z").agg(F.count("*").alias("n"))
    # ranks of equal counts are alike in sum, so a histogram of counts is enough: bounded by distinct counts
    hist = n.groupBy("n").agg(F.count("*").alias("c"))
    run = hist.withColumn("before", F.coalesce(F.sum("c").over(Window.orderBy("n").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank_sum = F.col("c") * F.col("before") + F.col("c") * (F.col("c") + 1) / 2
    return run.agg(
        F.sum("c").alias("occupied"), F.max("n").alias("largest"), F.sum(F.col("n") * F.col("c")).alias("points"), F.sum(rank_sum * F.col("n")).alias("weighted"),
    ).select(
        "occupied", (F.lit(space.cells) - F.col("occupied")).alias("empty"), "largest", F.round(F.col("points") / F.col("occupied"), 6).alias("mean_n"),
        F.round(F.col("largest") * F.col("occupied") / F.col("points"), 6).alias("max_over_mean"),
        F.round(2 * F.col("weighted") / (F.col("occupied") * F.col("points")) - (F.col("occupied") + 1) / F.col("occupied"), 6).alias("gini"),
    )


def pyramid(points: DataFrame, space: Space) -> DataFrame:
    """depth, prefix, n of every occupied cell of every resolution."""
    return level_counts(with_cells(points, space).groupBy("z").agg(F.count("*").alias("n")), space.levels)


def all_boxes(df: DataFrame, space: Space) -> DataFrame:
    """df (ix, iy) with the coordinates of its cells."""
    x0, y0, x1, y1 = cell_box(F.col("ix"), F.col("iy"), space)
    return df.withColumns({"bx0": x0, "by0": y0, "bx1": x1, "by1": y1})


EIGHT = tuple(DIRECTIONS)
