"""One object for an index over points: build, look up, search, change, save and load."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from celldex.functions.space import Space, with_cells
from celldex.operators import directory, grid, kdtree, knn, maintain, quadtree, rangeq

KINDS = ("quad", "kd", "grid")


@dataclass(frozen=True)
class CellIndex:
    """``quad``: directory over a quadtree; ``kd``: directory over a cell-aligned k-d tree; ``grid``: cells alone.

    Every change gives a new index; the tables of the old one stay as they were.
    """

    points: DataFrame
    space: Space
    capacity: int
    kind: str
    tree: quadtree.Tree
    kd_leaves: DataFrame | None = None

    @classmethod
    def build(cls, points: DataFrame, space: Space, capacity: int = 100, kind: str = "quad") -> CellIndex:
        if kind not in KINDS:
            raise ValueError(f"kind: {kind}")
        tree = quadtree.build(points, space, capacity)
        return cls(points, space, capacity, kind, tree, kdtree.build_cells(points, space, capacity) if kind == "kd" else None)

    @property
    def leaves(self) -> DataFrame:
        return self.kd_leaves if self.kind == "kd" else self.tree.leaves

    def locate(self, probes: DataFrame) -> DataFrame:
        """q_id, leaf_id (a cell's code for ``grid``) of each probe."""
        if self.kind == "quad":
            return directory.find(quadtree.probe_cells(probes, self.space), self.tree).select("q_id", "leaf_id")
        cells = quadtree.probe_cells(probes, self.space)
        if self.kind == "grid":
            return cells.select("q_id", F.col("z").alias("leaf_id"))
        box = cells.select("q_id", F.col("ix").alias("cx0"), F.col("iy").alias("cy0"), F.col("ix").alias("cx1"), F.col("iy").alias("cy1"))
        return kdtree.leaves_in(box, self.kd_leaves, self.space).select("q_id", "leaf_id")

    def range(self, ranges: DataFrame) -> DataFrame:
        """q_id, obj_id, x, y inside each closed range (qx, qy, qw, qh)."""
        if self.kind == "quad":
            return rangeq.search(ranges, self.tree, self.points).select("q_id", "obj_id", "x", "y")
        if self.kind == "kd":
            return kdtree.range_search(ranges, self.kd_leaves, self.points, self.space)
        return grid.range_search(ranges, grid.build(self.points, self.space), self.space)

    def range_count(self, ranges: DataFrame) -> DataFrame:
        """q_id, n; ``quad`` reads the counts of leaves that lie wholly inside."""
        if self.kind == "quad":
            return rangeq.count(ranges, self.tree, self.points).select("q_id", "n")
        hits = self.range(ranges).groupBy("q_id").agg(F.count("*").alias("n"))
        return ranges.select("q_id").join(hits, "q_id", "left").na.fill(0, ["n"])

    def knn(self, probes: DataFrame, k: int, metric: str = "euclidean", within: float | None = None) -> DataFrame:
        """q_id, rank, obj_id, dist; ties in order of obj_id. ``grid`` opens the leaves of its counts' tree."""
        if self.kind != "kd":
            return knn.refine(probes, self.tree, self.points, k, metric, within)
        if metric != "euclidean":
            raise ValueError(f"metric of a k-d index: {metric}")
        got = kdtree.nearest(probes, self.kd_leaves, self.points, self.space, k)
        return got if within is None else got.where(F.col("dist") <= within)

    def neighbor(self, direction: str) -> DataFrame:
        return directory.neighbor(self._quad().leaves, direction, self.tree)

    def adjacent(self) -> DataFrame:
        return directory.adjacency(self._quad())

    def insert(self, points: DataFrame) -> CellIndex:
        return self._after(self.points.unionByName(points.select(*self.points.columns)), points, None)

    def delete(self, points: DataFrame) -> CellIndex:
        """Without the points of these obj_id; rows that are not in the index change nothing."""
        gone = self.points.join(points.select("obj_id").distinct(), "obj_id", "left_semi")
        return self._after(self.points.join(points.select("obj_id").distinct(), "obj_id", "left_anti"), None, gone)

    def update(self, points: DataFrame) -> CellIndex:
        """The points of these obj_id at their new places."""
        return self.delete(points).insert(points)

    def stats(self) -> DataFrame:
        return quadtree.stats(self._quad())

    def register(self, prefix: str = "cx") -> None:
        """Views of the index's tables for SQL."""
        for name, df in (("nodes", self.tree.nodes), ("leaves", self.leaves), ("adjacency", directory.adjacency(self.tree)), ("directory", directory.intervals(self.tree))):
            df.createOrReplaceTempView(f"{prefix}_{name}")

    def save(self, path: str, files: int = 64) -> None:
        """Points in the order of their codes, so that a range reads few row groups; cells' counts; settings."""
        with_cells(self.points, self.space).repartitionByRange(files, "z").sortWithinPartitions("z").write.mode("overwrite").parquet(f"{path}/points")
        self.tree.cells.write.mode("overwrite").parquet(f"{path}/cells")
        if self.kind == "kd":
            self.kd_leaves.write.mode("overwrite").parquet(f"{path}/kd_leaves")
        settings = self.space.frame(self.points.sparkSession).withColumns({"capacity": F.lit(self.capacity), "kind": F.lit(self.kind)})
        settings.coalesce(1).write.mode("overwrite").parquet(f"{path}/settings")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> CellIndex:
        s = spark.read.parquet(f"{path}/settings").first()
        space = Space(s["min_x"], s["min_y"], s["max_x"], s["max_y"], s["levels"])
        tree = quadtree.from_cells(spark.read.parquet(f"{path}/cells"), space, s["capacity"])
        kd = spark.read.parquet(f"{path}/kd_leaves") if s["kind"] == "kd" else None
        return cls(spark.read.parquet(f"{path}/points").drop("ix", "iy", "z"), space, s["capacity"], s["kind"], tree, kd)

    def _quad(self) -> quadtree.Tree:
        if self.kind == "kd":
            raise ValueError("only for quadtrees and grids")
        return self.tree

    def _after(self, points: DataFrame, inserts: DataFrame | None, deletes: DataFrame | None) -> CellIndex:
        if self.kind == "kd":
            return CellIndex.build(points, self.space, self.capacity, "kd")
        return replace(self, points=points, tree=maintain.apply(self.tree, inserts, deletes))
