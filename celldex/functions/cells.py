"""Column arithmetic on cells and tree nodes: interleaved codes, node numbers, labels, distances.

A node of depth d is the prefix of 2d bits of the codes of its cells, so a node is one interval of
codes. Quadrants stand in the order SW, SE, NW, NE; nodes are numbered level by level from root 0.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: (column step, row step) of the eight directions.
DIRECTIONS = {"E": (1, 0), "N": (0, 1), "W": (-1, 0), "S": (0, -1), "NE": (1, 1), "SE": (1, -1), "SW": (-1, -1), "NW": (-1, 1)}
#: A byte with its bits spread to the even places, and the even bits of a byte put together. Tables keep
#: expressions short: masks and shifts would repeat their operand many times over.
_SPREAD = [sum((v >> b & 1) << (2 * b) for b in range(8)) for v in range(256)]
_EVEN = [sum((v >> (2 * b) & 1) << b for b in range(4)) for v in range(256)]


def numbers(values: list[int] | list[float], kind: str = "long") -> Column:
    """An array of numbers as one text that the optimizer makes a constant: a literal for each number takes
    the driver a call and a plan node, many thousand in a plan of several codes."""
    if not values:
        return F.array().cast(f"array<{kind}>")
    return F.split(F.lit(",".join(map(repr, values))), ",").cast(f"array<{kind}>")


def _looked_up(v: Column, rule: list[int], width: int, chunks: int) -> Column:
    """Each byte of v replaced by its entry, of ``width`` bits."""
    out, entries = None, numbers(rule)
    for i in range(chunks):
        byte = (F.shiftright(v, 8 * i) if i else v).bitwiseAND(F.lit(255)).cast("int")
        part = F.get(entries, byte)
        part = F.shiftleft(part, width * i) if i else part
        out = part if out is None else out.bitwiseOR(part)
    return out


def _spread(v: Column) -> Column:
    return _looked_up(v.cast("long"), _SPREAD, 16, 3)


def _gather(v: Column) -> Column:
    return _looked_up(v, _EVEN, 4, 6).cast("int")


def zcode(ix: Column, iy: Column) -> Column:
    return _spread(ix).bitwiseOR(F.shiftleft(_spread(iy), 1))


def unzcode(z: Column) -> tuple[Column, Column]:
    return _gather(z), _gather(F.shiftright(z, 1))


def shift_down(v: Column, by: Column | int) -> Column:
    """v >> by, for a number of bits that may be a column."""
    return F.call_function("shiftright", v, by if isinstance(by, Column) else F.lit(by))


def shift_up(v: Column, by: Column | int) -> Column:
    return F.call_function("shiftleft", v, by if isinstance(by, Column) else F.lit(by))


def prefix_at(z: Column, depth: Column | int, levels: int) -> Column:
    """The prefix, of the given depth, of a cell's code."""
    bits = (F.lit(levels) - depth) * 2 if isinstance(depth, Column) else 2 * (levels - depth)
    return shift_down(z, bits.cast("int") if isinstance(bits, Column) else bits)


def level_base(depth: Column) -> Column:
    """Number of the first node of a depth: (4^depth - 1) / 3."""
    return F.expr("0") + ((shift_up(F.lit(1).cast("long"), (depth * 2).cast("int")) - 1) / 3).cast("long")


def node_id(depth: Column | int, prefix: Column) -> Column:
    if isinstance(depth, int):
        return F.lit((4**depth - 1) // 3).cast("long") + prefix
    return level_base(depth) + prefix


def parent_id(node: Column) -> Column:
    return F.when(node > 0, F.floor((node - 1) / 4).cast("long"))


def depth_of(node: Column) -> Column:
    """Depth of a node number n: 4^depth <= 3n + 1 < 4^(depth + 1)."""
    return F.floor((F.length(F.bin(node * 3 + 1)) - 1) / 2).cast("int")


def cell_neighbor(ix: Column, iy: Column, direction: str, levels: int) -> tuple[Column, Column]:
    """The next cell in a direction; null outside of the space."""
    dx, dy = DIRECTIONS[direction]
    last = (1 << levels) - 1
    ok = (ix + dx).between(0, last) & (iy + dy).between(0, last)
    return F.when(ok, ix + dx), F.when(ok, iy + dy)


def path_label(depth: Column, prefix: Column) -> Column:
    """Quadrant digits from the root, counter-clockwise from SW (SW 0, SE 1, NE 2, NW 3)."""
    steps = F.when(depth > 0, F.sequence(F.lit(1), depth)).otherwise(F.expr("array()").cast("array<int>"))

    def digit(i: Column) -> Column:
        q = shift_down(prefix, ((depth - i) * 2).cast("int")).bitwiseAND(F.lit(3))
        return F.element_at(F.array(*(F.lit(c) for c in "0132")), (q + 1).cast("int"))

    return F.array_join(F.transform(steps, digit), "")


def parse_path(label: Column) -> tuple[Column, Column]:
    """(depth, prefix) of a path label."""
    quads = F.translate(label, "23", "32")
    return F.length(label), F.coalesce(F.conv(F.when(F.length(label) > 0, quads).otherwise("0"), 4, 10).cast("long"), F.lit(0).cast("long"))


def dist(ax: Column, ay: Column, bx: Column, by: Column, metric: str = "euclidean") -> Column:
    return _norm(F.abs(ax - bx), F.abs(ay - by), metric)


def _norm(dx: Column, dy: Column, metric: str) -> Column:
    if metric == "euclidean":
        return F.sqrt(dx * dx + dy * dy)
    if metric == "manhattan":
        return dx + dy
    if metric == "chebyshev":
        return F.greatest(dx, dy)
    raise ValueError(f"metric: {metric}")


def mindist(px: Column, py: Column, x0: Column, y0: Column, x1: Column, y1: Column, metric: str = "euclidean") -> Column:
    """Least distance from a point to a closed rectangle."""
    zero = F.lit(0.0)
    return _norm(F.greatest(x0 - px, px - x1, zero), F.greatest(y0 - py, py - y1, zero), metric)


def maxdist(px: Column, py: Column, x0: Column, y0: Column, x1: Column, y1: Column, metric: str = "euclidean") -> Column:
    return _norm(F.greatest(F.abs(px - x0), F.abs(px - x1)), F.greatest(F.abs(py - y0), F.abs(py - y1)), metric)


# predicates on points and boxes (closed edges)


def in_box(x: Column, y: Column, x0: Column, y0: Column, x1: Column, y1: Column, half_open: bool = False) -> Column:
    if half_open:
        return (x >= x0) & (x < x1) & (y >= y0) & (y < y1)
    return (x >= x0) & (x <= x1) & (y >= y0) & (y <= y1)


def box_overlaps(a: tuple[Column, ...], b: tuple[Column, ...]) -> Column:
    return (a[0] <= b[2]) & (b[0] <= a[2]) & (a[1] <= b[3]) & (b[1] <= a[3])


def box_contains(a: tuple[Column, ...], b: tuple[Column, ...]) -> Column:
    """Does box a hold all of box b?"""
    return (a[0] <= b[0]) & (a[1] <= b[1]) & (a[2] >= b[2]) & (a[3] >= b[3])


def box_touches(a: tuple[Column, ...], b: tuple[Column, ...]) -> Column:
    """Do closed boxes meet without a common inner point?"""
    return box_overlaps(a, b) & ((a[0] == b[2]) | (b[0] == a[2]) | (a[1] == b[3]) | (b[1] == a[3]))


def in_circle(x: Column, y: Column, cx: Column, cy: Column, r: Column) -> Column:
    return (x - cx) * (x - cx) + (y - cy) * (y - cy) <= r * r


def gini(counts: Column, ranks: Column, n: Column, total: Column) -> Column:
    """Summand of the Gini coefficient of counts in ascending order."""
    return (2 * ranks - n - 1) * counts / (n * total)
