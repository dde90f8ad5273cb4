"""Exact walks, one query at a time: range sweep, outward and top-down k-NN, grid rings.

They measure what the methods touch and check the set-oriented plans. The range sweep broadcasts the leaf
table, so its size is checked first; beyond the bound use the DataFrame plans. A k-NN walk is given the
surroundings of its probe.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.functions.space import Space
from celldex.operators.quadtree import Tree

#: Leaves that may be broadcast, at 48 bytes each.
MAX_LEAVES = 4_000_000


class Leaves:
    """Leaf rectangles sorted by code, so that a cell's leaf is one binary search."""

    def __init__(self, rows: np.ndarray, levels: int):
        rows = rows[np.argsort(rows["z_lo"])]
        self.levels, self.side = levels, 1 << levels
        self.z_lo, self.ids, self.depth = rows["z_lo"], rows["leaf_id"], rows["depth"]
        self.x0, self.y0, self.x1, self.y1, self.n = (rows[c] for c in ("x0", "y0", "x1", "y1", "n"))

    def at(self, ix: int, iy: int) -> int:
        """Place, in this table, of the leaf that holds a cell."""
        return int(np.searchsorted(self.z_lo, interleave(ix, iy), "right")) - 1

    def around(self, i: int) -> list[int]:
        """Places of the leaves that meet leaf i, found by hopping along its rim."""
        x0, y0, x1, y1 = (int(v[i]) for v in (self.x0, self.y0, self.x1, self.y1))
        found: dict[int, None] = {}
        for row in (y0 - 1, y1 + 1):
            c = max(x0 - 1, 0)
            while 0 <= row < self.side and c <= min(x1 + 1, self.side - 1):
                j = self.at(c, row)
                found[j] = None
                c = int(self.x1[j]) + 1
        for col in (x0 - 1, x1 + 1):
            r = y0
            while 0 <= col < self.side and r <= y1:
                j = self.at(col, r)
                found[j] = None
                r = int(self.y1[j]) + 1
        return list(found)

    def meeting(self, i: int) -> list[int]:
        """As around(), by comparing all leaves; for tables that hold some leaves only."""
        met = (self.x0 <= self.x1[i] + 1) & (self.x1 >= self.x0[i] - 1) & (self.y0 <= self.y1[i] + 1) & (self.y1 >= self.y0[i] - 1)
        met[i] = False
        return np.flatnonzero(met).tolist()


def interleave(ix: int, iy: int) -> int:
    z = 0
    for b in range(max(ix, iy).bit_length()):
        z |= (ix >> b & 1) << (2 * b) | (iy >> b & 1) << (2 * b + 1)
    return z


def gather_leaves(tree: Tree) -> Leaves:
    if tree.leaves.limit(MAX_LEAVES + 1).count() > MAX_LEAVES:
        raise ValueError(f"more than {MAX_LEAVES} leaves; use a DataFrame plan")
    rows = tree.leaves.select("leaf_id", "depth", "x0", "y0", "x1", "y1", "z_lo", "n").toPandas().to_records(index=False)
    return Leaves(np.asarray(rows), tree.space.levels)


def sweep(leaf_at: Callable[[int, int], tuple[object, int, int, int, int]], box: tuple[int, int, int, int]) -> tuple[list[tuple[object, int, int]], int, int]:
    """Leaves that meet a box of cells, walking right and up from its lower-left cell.

    leaf_at(ix, iy) gives (leaf, x0, y0, x1, y1). Returns (leaf, resume column, resume row) in the order
    of discovery, the number of probes, and how many of them met a known leaf.
    """
    bx0, by0, bx1, by1 = box
    leaf, x0, y0, x1, y1 = leaf_at(bx0, by0)
    found = {leaf: (bx0, by0)}
    todo, probes, again = [(bx0, by0, x1, y1)], 0, 0
    for cx, cy, right, top in todo:  # grows while it is walked
        for px, py in ((right + 1, cy), (cx, top + 1)):
            if px > bx1 or py > by1:
                continue
            probes += 1
            leaf, x0, y0, x1, y1 = leaf_at(px, py)
            if leaf in found:
                again += 1
                continue
            at = (max(x0, bx0), max(y0, by0))
            found[leaf] = at
            todo.append((*at, x1, y1))
    return [(k, *v) for k, v in found.items()], probes, again


def sweep_ranges(boxes: DataFrame, tree: Tree) -> DataFrame:
    """q_id, leaf_id, cx, cy, nth, probes, again for ranges with a cell box (grid.range_cells)."""
    shared = boxes.sparkSession.sparkContext.broadcast(gather_leaves(tree))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = shared.value

        def leaf_at(ix: int, iy: int):
            i = t.at(ix, iy)
            return int(t.ids[i]), int(t.x0[i]), int(t.y0[i]), int(t.x1[i]), int(t.y1[i])

        for pdf in parts:
            out = []
            for r in pdf.itertuples(index=False):
                found, probes, again = sweep(leaf_at, (r.cx0, r.cy0, r.cx1, r.cy1))
                out += [(r.q_id, leaf, cx, cy, i, probes, again) for i, (leaf, cx, cy) in enumerate(found)]
            yield pd.DataFrame(out, columns=["q_id", "leaf_id", "cx", "cy", "nth", "probes", "again"])

    return boxes.select("q_id", "cx0", "cy0", "cx1", "cy1").mapInPandas(run, "q_id long, leaf_id long, cx int, cy int, nth int, probes int, again int")


def outward(start: object, q: Callable[[object], float], around: Callable[[object], list], objects: Callable[[object], list[tuple[float, object]]], k: int, visited: str = "set", trace: list | None = None) -> tuple[list[tuple[float, object]], list[object]]:
    """k nearest objects, growing from the leaf of the query through neighbouring leaves.

    One queue holds leaves and objects by distance, leaves first among equals. ``visited='set'`` keeps
    every leaf it ever offered; ``visited='distance'`` passes over neighbours nearer than the leaf in
    hand, and those opened at its very distance, and drops equal heads. Returns the answers and the leaves opened, in order.
    """
    order: dict[object, int] = {}
    queue: list = [(0.0, 0, 0, start)]
    offered, answers, opened = {start}, [], []
    level, tied = -1.0, set()  # leaves opened at one distance would offer each other for ever
    while queue:
        d, kind, _, head = heapq.heappop(queue)
        if kind:
            answers.append((d, head))
        else:
            opened.append(head)
            if d > level:
                level, tied = d, set()
            tied.add(head)
            for od, o in objects(head):
                heapq.heappush(queue, (od, 1, order.setdefault(("o", o), len(order)) if not isinstance(o, int) else o, o))
            for leaf in around(head):
                ld = q(leaf)
                if ld < d or ld == d and leaf in tied if visited == "distance" else leaf in offered:
                    continue
                offered.add(leaf)
                heapq.heappush(queue, (ld, 0, order.setdefault(leaf, len(order) + 1), leaf))
            while visited == "distance" and queue and not queue[0][1] and queue[0][3] == head:
                heapq.heappop(queue)
        if trace is not None:
            trace.append((head, [x[3] for x in sorted(queue)]))
        if len(answers) == k:
            break
    return answers, opened


def top_down(root: object, children: Callable[[object], list | None], q: Callable[[object], float], objects: Callable[[object], list[tuple[float, int]]], k: int) -> tuple[list[tuple[float, int]], int]:
    """k nearest objects with one queue of nodes and objects, from the root; and the nodes opened."""
    queue: list = [(q(root), 0, 0, root)]
    answers, opened, n = [], 0, 0
    while queue and len(answers) < k:
        d, kind, _, head = heapq.heappop(queue)
        if kind:
            answers.append((d, head))
            continue
        opened += 1
        kids = children(head)
        if kids is None:
            for od, o in objects(head):
                heapq.heappush(queue, (od, 1, o, o))
        else:
            for c in kids:
                n += 1
                heapq.heappush(queue, (q(c), 0, n, c))
    return answers, opened


def rings(ix: int, iy: int, side: int, reach: Callable[[int], float], cell: Callable[[int, int], list[tuple[float, int]]], k: int) -> tuple[list[tuple[float, int]], int, int]:
    """k nearest objects over a plain grid: square rings of cells outward until the k-th distance is
    within what the rings cover (reach). Also the cells looked at and how many of them were empty."""
    got: list[tuple[float, int]] = []
    seen = empty = r = 0
    while r < side:
        ring = [(x, y) for x in range(ix - r, ix + r + 1) for y in ((iy - r, iy + r) if abs(x - ix) < r else range(iy - r, iy + r + 1))] if r else [(ix, iy)]
        for x, y in dict.fromkeys(ring):
            if 0 <= x < side and 0 <= y < side:
                seen += 1
                objects = cell(x, y)
                empty += not objects
                got += objects
        got.sort()
        got = got[:k]
        if len(got) == k and got[-1][0] <= reach(r):
            break
        r += 1
    return got, seen, empty


def knn_walk(probes: DataFrame, tree: Tree, points: DataFrame, k: int | Sequence[int], method: str = "outward", visited: str = "set") -> DataFrame:
    """q_id, rank, obj_id, dist, opened by one of the walks: outward, top_down or rings; for several k, with the column k.

    opened: leaves, nodes or cells looked at for the query. Probes outside of the space start at their
    nearest cell. A walk opens nothing beyond its k-th neighbour, so each probe is given the leaves and
    points within the bound that counts put on that distance, and neither table is collected or broadcast.
    """
    from celldex.operators.kept import kept
    from celldex.operators.knn import bounds, near_leaves
    from celldex.operators.quadtree import assign

    if method not in ("outward", "top_down", "rings"):
        raise ValueError(f"method: {method}")
    space, ks = tree.space, (k,) if isinstance(k, int) else tuple(k)
    limit = kept(bounds(probes, tree, max(ks))).withColumn("bound", F.col("bound") * (1 + 1e-9))  # rounding must not lose a leaf at the bound
    near = kept(near_leaves(limit, tree).select("q_id", "leaf_id"))
    src = limit.select("q_id", "qx", "qy", "ix", "iy")
    leaves = near.join(tree.leaves.select("leaf_id", "depth", "x0", "y0", "x1", "y1", "z_lo", "n"), "leaf_id").join(src, "q_id")
    objects = near.join(assign(points, tree, near).select("leaf_id", "z", F.col("ix").alias("px"), F.col("iy").alias("py"), "obj_id", "x", "y"), "leaf_id").withColumnRenamed("q_id", "of").drop("leaf_id")

    def run(leaf_rows: pd.DataFrame, objects: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(leaf_rows):
            r = next(leaf_rows[["q_id", "qx", "qy", "ix", "iy"]].itertuples(index=False))
            walk = _Walk(space, r, leaf_rows, objects)
            for k in ks:
                got, opened = walk.run(k, method, visited)
                out += [(r.q_id, i + 1, o, d, opened, k) for i, (d, o) in enumerate(got)]
        return pd.DataFrame(out, columns=["q_id", "rank", "obj_id", "dist", "opened", "k"])

    got = leaves.groupBy("q_id").cogroup(objects.groupBy("of")).applyInPandas(run, "q_id long, rank int, obj_id long, dist double, opened long, k int")
    return got.drop("k") if isinstance(k, int) else got


class _Walk:
    """The surroundings of one probe r (q_id, qx, qy, ix, iy), to be walked."""

    def __init__(self, space: Space, r, leaves: pd.DataFrame, objects: pd.DataFrame):
        self.space, self.r, self.box = space, r, _box_distance(space, r.qx, r.qy)
        self.t = Leaves(np.asarray(leaves[["leaf_id", "depth", "x0", "y0", "x1", "y1", "z_lo", "n"]].to_records(index=False)), space.levels)
        self.z_end = self.t.z_lo + (np.int64(1) << (2 * (space.levels - self.t.depth.astype(np.int64))))
        objects = objects.sort_values(["z", "obj_id"])
        self.z, self.ids = objects["z"].to_numpy(), objects["obj_id"].to_numpy()
        dx, dy = np.abs(objects["x"].to_numpy() - r.qx), np.abs(objects["y"].to_numpy() - r.qy)
        self.dist = np.sqrt(dx * dx + dy * dy)
        first = np.flatnonzero(np.append(True, self.z[1:] != self.z[:-1])) if len(self.z) else np.zeros(0, np.int64)
        ends = np.append(first[1:], len(self.z)).tolist()
        cells = objects[["px", "py"]].to_numpy()[first].tolist()
        self.cells = {(x, y): (i, j) for (x, y), i, j in zip(cells, first.tolist(), ends, strict=False)}

    def _rows(self, i: int, j: int) -> list[tuple[float, int]]:
        return list(zip(self.dist[i:j].tolist(), self.ids[i:j].tolist(), strict=True))

    def held(self, lo: int, hi: int) -> list[tuple[float, int]]:
        return self._rows(*np.searchsorted(self.z, (lo, hi)))

    def run(self, k: int, method: str, visited: str) -> tuple[list[tuple[float, int]], int]:
        t, r, box, z_end = self.t, self.r, self.box, self.z_end
        if method == "outward":
            got, opened = outward(t.at(r.ix, r.iy), lambda i: box(t.x0[i], t.y0[i], t.x1[i], t.y1[i]), t.meeting, lambda i: self.held(t.z_lo[i], z_end[i]), k, visited)
            return got, len(opened)
        if method == "top_down":
            return top_down((0, 0, 0), lambda n: _kids(t, n), lambda n: _node_distance(t, n, box), lambda n: _node_objects(t, n, self.held, z_end), k)
        got, opened, _ = rings(r.ix, r.iy, t.side, lambda n: _reach(self.space, r, n), lambda x, y: self._rows(*self.cells.get((x, y), (0, 0))), k)
        return got, opened


def _box_distance(space: Space, qx: float, qy: float) -> Callable[..., float]:
    w, h = space.cell_w, space.cell_h

    def box(x0: int, y0: int, x1: int, y1: int) -> float:
        dx = max(space.min_x + int(x0) * w - qx, qx - (space.min_x + (int(x1) + 1) * w), 0.0)
        dy = max(space.min_y + int(y0) * h - qy, qy - (space.min_y + (int(y1) + 1) * h), 0.0)
        return math.sqrt(dx * dx + dy * dy)

    return box


def _reach(space: Space, r, n: int) -> float:
    """Distance from a point to the nearest place outside of n rings around its cell."""
    w, h = space.cell_w, space.cell_h
    sides = []
    if r.ix - n > 0:
        sides.append(r.qx - (space.min_x + (r.ix - n) * w))
    if r.ix + n < space.side - 1:
        sides.append(space.min_x + (r.ix + n + 1) * w - r.qx)
    if r.iy - n > 0:
        sides.append(r.qy - (space.min_y + (r.iy - n) * h))
    if r.iy + n < space.side - 1:
        sides.append(space.min_y + (r.iy + n + 1) * h - r.qy)
    return min(sides, default=math.inf)


def _node_distance(t: Leaves, node: tuple[int, int, int], box: Callable[..., float]) -> float:
    d, nx, ny = node
    up = t.levels - d
    return box(nx << up, ny << up, ((nx + 1) << up) - 1, ((ny + 1) << up) - 1)


def _leaf_at(t: Leaves, node: tuple[int, int, int]) -> int | None:
    d, nx, ny = node
    z = interleave(nx << (t.levels - d), ny << (t.levels - d))
    i = int(np.searchsorted(t.z_lo, z, "right")) - 1
    return i if i >= 0 and int(t.depth[i]) == d and int(t.z_lo[i]) == z else None


def _kids(t: Leaves, node: tuple[int, int, int]) -> list | None:
    if _leaf_at(t, node) is not None:
        return None
    d, nx, ny = node
    return [(d + 1, 2 * nx + i, 2 * ny + j) for j in (0, 1) for i in (0, 1)]


def _node_objects(t: Leaves, node: tuple[int, int, int], held: Callable, z_end: np.ndarray) -> list:
    i = _leaf_at(t, node)
    return held(t.z_lo[i], z_end[i])


__all__ = ["Leaves", "gather_leaves", "knn_walk", "outward", "rings", "sweep", "sweep_ranges", "top_down"]
