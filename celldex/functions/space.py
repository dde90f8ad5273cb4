"""The indexed space: its corner, its extent, and the number of cells on an axis (a power of two)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Space:
    min_x: float
    min_y: float
    max_x: float
    max_y: float
    levels: int

    @classmethod
    def from_cell_size(cls, min_x: float, min_y: float, w: float, h: float, levels: int) -> Space:
        n = 1 << levels
        return cls(min_x, min_y, min_x + w * n, min_y + h * n, levels)

    @property
    def side(self) -> int:
        """Cells on an axis."""
        return 1 << self.levels

    @property
    def cells(self) -> int:
        return 1 << (2 * self.levels)

    @property
    def cell_w(self) -> float:
        return (self.max_x - self.min_x) / self.side

    @property
    def cell_h(self) -> float:
        return (self.max_y - self.min_y) / self.side

    def at(self, levels: int) -> Space:
        """The same space with another number of cells."""
        return Space(self.min_x, self.min_y, self.max_x, self.max_y, levels)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.min_x, self.min_y, self.max_x, self.max_y, self.levels)], "min_x double, min_y double, max_x double, max_y double, levels int")


def inside(x: Column, y: Column, space: Space) -> Column:
    """Is a point in the closed space? Null, NaN and infinite places are not."""
    return F.coalesce(x.between(space.min_x, space.max_x) & y.between(space.min_y, space.max_y) & ~F.isnan(x) & ~F.isnan(y), F.lit(False))


def axis_index(v: Column, low: float, step: float, side: int, outside: str = "error") -> Column:
    """Cell number on an axis; the far edge belongs to the last cell.

    Places outside: ``error`` raises, ``drop`` gives null, ``clamp`` gives the nearest cell.
    """
    raw = F.floor((v - F.lit(low)) / F.lit(step))
    held = F.least(F.greatest(raw, F.lit(0)), F.lit(side - 1)).cast("int")
    if outside == "clamp":
        return held
    ok = (v >= low) & (v <= low + step * side)
    if outside == "drop":
        return F.when(ok, held)
    if outside == "error":
        return F.when(ok, held).when(v.isNotNull(), F.raise_error(F.lit("point outside the space")).cast("int"))
    raise ValueError(f"outside: {outside}")


def cell_index(x: Column, y: Column, space: Space, outside: str = "error") -> tuple[Column, Column]:
    return axis_index(x, space.min_x, space.cell_w, space.side, outside), axis_index(y, space.min_y, space.cell_h, space.side, outside)


def cell_box(ix: Column, iy: Column, space: Space) -> tuple[Column, Column, Column, Column]:
    """Coordinates of the low and high corner of a cell."""
    w, h = space.cell_w, space.cell_h
    return F.lit(space.min_x) + ix * w, F.lit(space.min_y) + iy * h, F.lit(space.min_x) + (ix + 1) * w, F.lit(space.min_y) + (iy + 1) * h


def in_own_cell(x: Column, y: Column, ix: Column, iy: Column, space: Space) -> Column:
    """Does a cell hold a point? Cells on the border reach out to all places that ``clamp`` gives them."""
    x0, y0, x1, y1 = cell_box(ix, iy, space)
    last = space.side - 1
    return ((x >= x0) | (ix == 0)) & ((x <= x1) | (ix == last)) & ((y >= y0) | (iy == 0)) & ((y <= y1) | (iy == last))


def with_cells(points: DataFrame, space: Space, outside: str = "error") -> DataFrame:
    """points with ix, iy and z; with ``drop`` points outside are left out."""
    from celldex.functions.cells import zcode

    ix, iy = cell_index(F.col("x"), F.col("y"), space, outside)
    src = points.where(inside(F.col("x"), F.col("y"), space)) if outside == "drop" else points
    return src.withColumns({"ix": ix, "iy": iy}).withColumn("z", zcode(F.col("ix"), F.col("iy")))
