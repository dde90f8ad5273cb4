"""Functions for SQL: expressions without Python, and table functions for single cells, nodes and ranges."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

#: name and parameters, result type, expression
SQL_FUNCTIONS = (
    ("axis_cell(v DOUBLE, low DOUBLE, step DOUBLE, side INT)", "INT", "CAST(least(greatest(floor((v - low) / step), 0), side - 1) AS INT)"),
    ("interleaved(ix INT, iy INT)", "BIGINT", "aggregate(sequence(0, 23), 0L, (a, b) -> a + shiftleft(CAST(shiftright(ix, b) & 1 AS BIGINT), 2 * b) + shiftleft(CAST(shiftright(iy, b) & 1 AS BIGINT), 2 * b + 1))"),
    ("least_gap(px DOUBLE, py DOUBLE, x0 DOUBLE, y0 DOUBLE, x1 DOUBLE, y1 DOUBLE)", "DOUBLE", "sqrt(pow(greatest(x0 - px, px - x1, 0D), 2) + pow(greatest(y0 - py, py - y1, 0D), 2))"),
    ("within_box(px DOUBLE, py DOUBLE, x0 DOUBLE, y0 DOUBLE, x1 DOUBLE, y1 DOUBLE)", "BOOLEAN", "px BETWEEN x0 AND x1 AND py BETWEEN y0 AND y1"),
)


@udtf(returnType="ix int, iy int")
class RangeCells:
    """Cells from (cx0, cy0) to (cx1, cy1)."""

    def eval(self, cx0: int, cy0: int, cx1: int, cy1: int) -> Iterator[tuple[int, int]]:
        for ix in range(cx0, cx1 + 1):
            for iy in range(cy0, cy1 + 1):
                yield ix, iy


@udtf(returnType="ix int, iy int")
class AdjacentCells:
    """Cells around a cell rectangle, inside a space of so many cells on an axis."""

    def eval(self, x0: int, y0: int, x1: int, y1: int, side: int) -> Iterator[tuple[int, int]]:
        for ix in range(max(x0 - 1, 0), min(x1 + 1, side - 1) + 1):
            for iy in range(max(y0 - 1, 0), min(y1 + 1, side - 1) + 1):
                if ix < x0 or ix > x1 or iy < y0 or iy > y1:
                    yield ix, iy


@udtf(returnType="quadrant int, child_id bigint")
class Quadrants:
    """The four children of a node."""

    def eval(self, node_id: int) -> Iterator[tuple[int, int]]:
        for q in range(4):
            yield q, 4 * node_id + 1 + q


def register(spark: SparkSession) -> None:
    for head, kind, body in SQL_FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
    for name, f in (("range_cells", RangeCells), ("adjacent_cells", AdjacentCells), ("quadrants", Quadrants)):
        spark.udtf.register(name, f)
