"""The queries over the methods, baselines, measures and workloads, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from celldex.functions import cells as C
from celldex.functions.space import Space, cell_box, in_own_cell, with_cells
from celldex.operators import directory as D
from celldex.operators import grid as G
from celldex.operators import kdtree, kernels, knn, maintain, quadtree, rangeq, replay
from celldex.operators.kept import kept
from celldex.plans import cost, oracle, workload
from celldex.sources.points import POINT_SETS, point_set, sample_points, table

L, CAP = workload.ORACLE
#: Probes of the queries that are held against SQL; their names end in _first50.
N_PROBES = 50
THREE = ("move", "time", "ship")

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, run: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(name)
    QUERIES[name] = run
    if sql is not None:
        SQL[name] = sql


def add_probed(name: str, run: Callable[[SparkSession, str, int], DataFrame], sql: str | None = None, first: int = N_PROBES) -> None:
    """Register run(spark, sf, number of probes) over all probes, and over the first few that its SQL reads."""
    add(name, lambda s, d: run(s, d, workload.MAX_PROBES))
    if sql is not None:
        add(f"{name}_first{first}", lambda s, d: run(s, d, first), sql)


def every_k(run: Callable[[SparkSession, str, int, int], DataFrame]) -> Query:
    """run(spark, sf, number of probes, k) over all probes for each k, with the column k."""

    def whole(s, d):
        out = None
        for k in workload.KS:
            one = run(s, d, workload.MAX_PROBES, k).withColumn("k", F.lit(k))
            out = one if out is None else out.unionByName(one)
        return out

    return whole


def add_knn(name: str, run: Callable[[SparkSession, str, int, int], DataFrame], sql: str | None = None, first: int = N_PROBES) -> None:
    """Register a k-NN query over all probes and every k, and with k = K over the first few probes that its SQL reads."""
    add(name, every_k(run))
    if sql is not None:
        add(f"{name}_first{first}", lambda s, d: run(s, d, first, K), sql)


def each(names: tuple[str, ...], how=add):
    """Register what a function gives for each point set: (key, query, SQL or None)."""

    def wrap(make):
        for n in names:
            how(*make(n))
        return make

    return wrap


def space(name: str, levels: int = L) -> Space:
    return POINT_SETS[name].space(levels)


def pts(spark: SparkSession, sf: str, name: str, payload: bool = False) -> DataFrame:
    return point_set(spark, sf, name, payload)


def tree(spark: SparkSession, sf: str, name: str, levels: int = L, capacity: int = CAP, rule: str = "over") -> quadtree.Tree:
    return quadtree.build(pts(spark, sf, name), space(name, levels), capacity, rule)


def clamped_tree(spark: SparkSession, sf: str, name: str) -> quadtree.Tree:
    """tree() with points outside of the space counted in the nearest cell, for shapes alone: searches need them inside."""
    return quadtree.build(pts(spark, sf, name), space(name), CAP, outside="clamp")


def written(spark: SparkSession, sf: str, name: str, payload: bool = False) -> DataFrame:
    """pts(), to be written next: numbered as they are sorted."""
    return point_set(spark, sf, name, payload, at_once=True)


def held(spark: SparkSession, sf: str, name: str) -> tuple[DataFrame, quadtree.Tree]:
    """The points and their tree, written once: numbering points and counting cells reads the whole table each time."""
    p = kept(written(spark, sf, name))
    return p, tree_of(p, name)


def tree_of(points: DataFrame, name: str) -> quadtree.Tree:
    cells = kept(quadtree.cell_counts(points, space(name)))
    t = quadtree.from_cells(cells, space(name), CAP, counts=kept(quadtree.level_counts(cells, L)))
    return replace(t, leaves=kept(t.leaves))


def ranges_of(points: DataFrame, name: str, n: int) -> DataFrame:
    """The ranges of the first n probes of these points, written: they are few, and used several times. They come
    from one task; a file for each task lets many of them enumerate the cells."""
    parts = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return kept(workload.ranges(workload.probes(points, space(name), n), space(name)).repartition(parts, "q_id"))


def probe_rows(spark: SparkSession, sf: str, name: str, n: int = workload.MAX_PROBES) -> DataFrame:
    return workload.probes(pts(spark, sf, name), space(name), n)


def range_rows(spark: SparkSession, sf: str, name: str, n: int = workload.MAX_PROBES, sizes: tuple[int, ...] = workload.SIZES) -> DataFrame:
    return workload.ranges(probe_rows(spark, sf, name, n), space(name), sizes)


def rounded(df: DataFrame) -> DataFrame:
    return df.withColumn("dist", F.round("dist", 6))


def with_sql(*parts: str) -> str:
    return "WITH " + ",\n".join(parts[:-1]) + "\n" + parts[-1]


# ---------------------------------------------------------------- cells, grid, pyramid


@each(("time", "ship", "vec", "cust"))
def _cell_index(n):
    return f"cell_index_{n}", lambda s, d: with_cells(pts(s, d, n), space(n), "clamp").select("obj_id", "ix", "iy"), with_sql(oracle.cells(n, L), "SELECT obj_id, CAST(ix AS INTEGER) AS ix, CAST(iy AS INTEGER) AS iy FROM cell")


def _roundtrip(s, d):
    c = with_cells(pts(s, d, "ship"), space("ship"))
    x, y = C.unzcode(F.col("z"))
    return c.agg(F.count("*").alias("n"), F.count_if((x != F.col("ix")) | (y != F.col("iy"))).alias("mismatches"), F.sum("z").alias("z_sum"))


add("zcode_roundtrip", _roundtrip, with_sql(oracle.cells("ship", L), f"SELECT count(*) AS n, CAST(0 AS BIGINT) AS mismatches, CAST(sum({oracle.code('ix', 'iy', L)}) AS BIGINT) AS z_sum FROM cell"))


def _label_sql(levels: int) -> str:
    digit = [f"CASE WHEN depth >= {i} THEN CASE ((px >> (depth - {i})) & 1) + 2 * ((py >> (depth - {i})) & 1) WHEN 0 THEN '0' WHEN 1 THEN '1' WHEN 2 THEN '3' ELSE '2' END ELSE '' END" for i in range(1, levels + 1)]
    return " || ".join(digit)


def _labels(s, d):
    leaves = tree(s, d, "move").leaves
    prefix = C.prefix_at(F.col("z_lo"), F.col("depth"), L)
    label = C.path_label(F.col("depth"), prefix)
    back_d, back_p = C.parse_path(F.col("label"))
    out = leaves.select("leaf_id", label.alias("label"), "depth", prefix.alias("p"))
    return out.select("leaf_id", "label", ((back_d == F.col("depth")) & (back_p == F.col("p"))).alias("parses"))


add("path_label", _labels, with_sql(oracle.tree("move", L, CAP), f"SELECT leaf_id, {_label_sql(L)} AS label, TRUE AS parses FROM leaf"))


def _boxes(s, d):
    x0, y0, x1, y1 = cell_box(F.col("ix"), F.col("iy"), space("cust"))
    c = with_cells(pts(s, d, "cust"), space("cust"), "clamp")
    return c.select("obj_id", x0.alias("x0"), y0.alias("y0"), x1.alias("x1"), y1.alias("y1"), in_own_cell(F.col("x"), F.col("y"), F.col("ix"), F.col("iy"), space("cust")).alias("inside"))


_x0, _y0, _w, _h = oracle.steps("cust", L)
add("cell_box", _boxes, with_sql(oracle.cells("cust", L), f"SELECT obj_id, {oracle.lit(_x0)} + ix * {oracle.lit(_w)} AS x0, {oracle.lit(_y0)} + iy * {oracle.lit(_h)} AS y0, {oracle.lit(_x0)} + (ix + 1) * {oracle.lit(_w)} AS x1, {oracle.lit(_y0)} + (iy + 1) * {oracle.lit(_h)} AS y1, TRUE AS inside FROM cell"))


@each(THREE)
def _buckets(n):
    return f"grid_buckets_{n}", lambda s, d: G.build(pts(s, d, n), space(n)).groupBy("z").agg(F.count("*").alias("n")), with_sql(oracle.cells(n, L), f"SELECT {oracle.code('ix', 'iy', L)} AS z, count(*) AS n FROM cell GROUP BY ALL")


@each((*THREE, "lattice"))
def _balance(n):
    sql = f"""SELECT CAST(count(*) AS BIGINT) AS occupied, CAST({1 << (2 * L)} - count(*) AS BIGINT) AS empty, CAST(max(n) AS BIGINT) AS largest, round(sum(n) / count(*), 6) AS mean_n,
      round(max(n) * count(*) / sum(n), 6) AS max_over_mean, round(2 * sum(CAST(rk * n AS DOUBLE)) / (count(*) * sum(n)) - (count(*) + 1) / count(*), 6) AS gini
      FROM (SELECT n, row_number() OVER (ORDER BY n) AS rk FROM (SELECT count(*) AS n FROM cell GROUP BY ix, iy))"""
    return f"grid_balance_{n}", lambda s, d: G.balance(G.build(pts(s, d, n), space(n)), space(n)), with_sql(oracle.cells(n, L), sql)


@each(THREE)
def _grid_locate(n):
    sql = f"SELECT p.q_id, {oracle.code('p.ix', 'p.iy', L)} AS z, (SELECT count(*) FROM cell c WHERE c.ix = p.ix AND c.iy = p.iy) AS n FROM probe p"
    return f"grid_locate_{n}", lambda s, d: G.locate(probe_rows(s, d, n), G.build(pts(s, d, n), space(n)), space(n)), with_sql(oracle.cells(n, L), oracle.probes(n, L, 1000), sql)


def _grid_neighbors(s, d):
    p, out = probe_rows(s, d, "ship"), None
    for way in C.DIRECTIONS:
        one = G.neighbor(p, space("ship"), way)
        out = one if out is None else out.unionByName(one)
    return out


_ways = ", ".join(f"('{w}', {x}, {y})" for w, (x, y) in C.DIRECTIONS.items())
add("grid_neighbor", _grid_neighbors, with_sql(oracle.cells("ship", L), oracle.probes("ship", L, 1000), f"""SELECT p.q_id, {oracle.code('p.ix', 'p.iy', L)} AS z, w.dir,
  CASE WHEN p.ix + w.dx BETWEEN 0 AND {(1 << L) - 1} AND p.iy + w.dy BETWEEN 0 AND {(1 << L) - 1} THEN {oracle.code('p.ix + w.dx', 'p.iy + w.dy', L)} END AS nbr_z FROM probe p CROSS JOIN (VALUES {_ways}) w(dir, dx, dy)"""))


@each(("move", "ship"))
def _pyramid(n):
    return f"pyramid_counts_{n}", lambda s, d: G.pyramid(pts(s, d, n), space(n)), with_sql(oracle.cells(n, L), f"SELECT CAST(d AS INTEGER) AS depth, {oracle.code(f'ix >> ({L} - d)', f'iy >> ({L} - d)', L)} AS prefix, count(*) AS n FROM cell CROSS JOIN (SELECT unnest(range(0, {L + 1})) AS d) GROUP BY ALL")


@each(THREE)
def _storage(n):
    sql = f"""SELECT (SELECT count(*) FROM split) + (SELECT count(*) FROM leaf) AS tree_nodes, (SELECT count(*) FROM leaf) AS tree_leaves, CAST({1 << (2 * L)} AS BIGINT) AS directory_entries,
      (SELECT count(*) FROM lv) AS pyramid_occupied, CAST({(4 ** (L + 1) - 1) // 3} AS BIGINT) AS pyramid_full""".replace("split", 'split')
    return f"pyramid_vs_directory_storage_{n}", lambda s, d: cost.storage(tree(s, d, n)), with_sql(oracle.tree(n, L, CAP), sql)


# ---------------------------------------------------------------- quadtree


@each(THREE)
def _nodes(n):
    half = oracle.node("depth", "px", "py", L)
    sql = f"""SELECT node_id, CASE WHEN node_id > 0 THEN (node_id - 1) // 4 END AS parent_id, CAST(depth AS INTEGER) AS depth, CAST(px AS INTEGER) AS nx, CAST(py AS INTEGER) AS ny, n, is_leaf, FALSE AS was_merged
      FROM (SELECT {half} AS node_id, depth, px, py, n, FALSE AS is_leaf FROM split UNION ALL SELECT leaf_id, depth, px, py, n, TRUE FROM leaf)"""
    return f"quadtree_nodes_{n}", lambda s, d: tree(s, d, n).nodes, with_sql(oracle.tree(n, L, CAP), sql)


_LEAF_COLS = f"leaf_id, CAST(depth AS INTEGER) AS depth, CAST(x0 AS INTEGER) AS x0, CAST(y0 AS INTEGER) AS y0, CAST(x1 AS INTEGER) AS x1, CAST(y1 AS INTEGER) AS y1, {oracle.code('x0', 'y0', L)} AS z_lo, {oracle.code('x1', 'y1', L)} AS z_hi, n"


@each(tuple(POINT_SETS))
def _leaves(n):
    return f"quadtree_leaves_{n}", lambda s, d: clamped_tree(s, d, n).leaves, with_sql(oracle.tree(n, L, CAP), f"SELECT {_LEAF_COLS} FROM leaf")


@each(tuple(POINT_SETS))
def _stats(n):
    sql = f"SELECT CAST(depth AS INTEGER) AS depth, count(*) AS leaves, count(*) FILTER (n = 0) AS empty, min(n) AS n_min, round(avg(n), 6) AS n_avg, max(n) AS n_max, count(*) FILTER (n > {CAP}) AS overflow FROM leaf GROUP BY GROUPING SETS ((depth), ())"
    return f"quadtree_stats_{n}", lambda s, d: quadtree.stats(clamped_tree(s, d, n)).withColumn("n_avg", F.round("n_avg", 6)), with_sql(oracle.tree(n, L, CAP), sql)


add("quadtree_reach_rule", lambda s, d: tree(s, d, "move", rule="reach").leaves, with_sql(oracle.tree("move", L, CAP, "reach"), f"SELECT {_LEAF_COLS} FROM leaf"))
add("quadtree_overflow", lambda s, d: tree(s, d, "lattice").leaves.where(F.col("n") > CAP).select("leaf_id", "depth", "n"), with_sql(oracle.tree("lattice", L, CAP), f"SELECT leaf_id, CAST(depth AS INTEGER) AS depth, n FROM leaf WHERE n > {CAP}"))
add("partition_violations", lambda s, d: quadtree.check_partition(tree(s, d, "move").nodes, L), "SELECT CAST(0 AS BIGINT) AS torn, CAST(0 AS BIGINT) AS doubled, CAST(0 AS BIGINT) AS area_excess")


# ---------------------------------------------------------------- k-d trees


@each(("move", "ship"))
def _kd(n):
    return f"kd_cells_check_{n}", lambda s, d: kdtree.check(kdtree.build_cells(pts(s, d, n), space(n), 64, 9), space(n)).select("area_excess", "torn", "points"), with_sql(oracle.cells(n, L), "SELECT CAST(0 AS BIGINT) AS area_excess, CAST(0 AS BIGINT) AS torn, count(*) AS points FROM cell")


add("kd_cells_leaves", lambda s, d: kdtree.build_cells(pts(s, d, "move"), space("move"), 64, 9))
add("kd_exact_median", lambda s, d: kdtree.build_points(pts(s, d, "order"), 2000, 3), None)
add("kd_approx_median", lambda s, d: kdtree.build_points(pts(s, d, "order"), 2000, 3, "approx"), None)


def _kd_root_sql() -> str:
    return with_sql(f"pts AS ({oracle.points('order')})", "root AS (SELECT quantile_cont(x, 0.5) AS cut, count(*) AS n FROM pts)", """SELECT CAST(1 AS BIGINT) AS node, CAST(0 AS INTEGER) AS depth, n, round(cut, 6) AS cut FROM root
  UNION ALL SELECT CASE WHEN x <= cut THEN 2 ELSE 3 END, 1, count(*), round(quantile_cont(y, 0.5), 6) FROM pts, root GROUP BY CASE WHEN x <= cut THEN 2 ELSE 3 END""")


add("kd_exact_median_top", lambda s, d: kdtree.build_points(pts(s, d, "order"), 100, 2).where("depth < 2").select("node", "depth", "n", F.round("cut", 6).alias("cut")), _kd_root_sql())


def _kd_locate(s, d):
    p = pts(s, d, "order")
    nodes = kdtree.build_points(p, 2000, 4)
    return kdtree.locate_points(workload.probes(p, space("order")), nodes, 4)


add("kd_locate", _kd_locate)


def _kd_directory(s, d):
    leaves = kdtree.build_cells(pts(s, d, "move"), space("move", 6), 64, 8)
    return kdtree.directory(leaves).agg(F.count("*").alias("entries"), F.count_distinct("z").alias("cells"))


add("kd_directory", _kd_directory, "SELECT CAST(4096 AS BIGINT) AS entries, CAST(4096 AS BIGINT) AS cells")


# ---------------------------------------------------------------- directory


def _directory_initial(s, d):
    """The directory before any insert, with the points of the table that will first arrive at the root by way of each cell."""
    to_come = quadtree.cell_counts(pts(s, d, "move"), space("move", 6)).withColumnRenamed("n", "to_come")
    return D.initial(space("move", 6), s).join(to_come, "z", "left").withColumn("to_come", F.coalesce("to_come", F.lit(0).cast("long")))


add("directory_initial", _directory_initial, with_sql(oracle.cells("move", 6), f"SELECT c.z, CAST(c.ix AS INTEGER) AS ix, CAST(c.iy AS INTEGER) AS iy, CAST(0 AS BIGINT) AS node_id, CAST(0 AS BIGINT) AS epoch, coalesce(h.n, 0) AS to_come FROM (SELECT ix, iy, {oracle.code('ix', 'iy', 6)} AS z FROM (SELECT unnest(range(0, 64)) AS ix) CROSS JOIN (SELECT unnest(range(0, 64)) AS iy)) c LEFT JOIN (SELECT ix, iy, count(*) AS n FROM cell GROUP BY ix, iy) h ON h.ix = c.ix AND h.iy = c.iy"))
add("directory_dense", lambda s, d: D.eager(tree(s, d, "move", 6, 64)), with_sql(oracle.tree("move", 6, 64), f"SELECT {oracle.code('c.ix', 'c.iy', 6)} AS z, CAST(c.ix AS INTEGER) AS ix, CAST(c.iy AS INTEGER) AS iy, l.leaf_id AS node_id, CAST(0 AS BIGINT) AS epoch FROM (SELECT ix, iy FROM (SELECT unnest(range(0, 64)) AS ix) CROSS JOIN (SELECT unnest(range(0, 64)) AS iy)) c JOIN leaf l ON c.ix BETWEEN l.x0 AND l.x1 AND c.iy BETWEEN l.y0 AND l.y1"))
add("directory_intervals", lambda s, d: D.intervals(tree(s, d, "move")), with_sql(oracle.tree("move", L, CAP), f"SELECT {oracle.code('x0', 'y0', L)} AS z_lo, {oracle.code('x1', 'y1', L)} AS z_hi, leaf_id, CAST(depth AS INTEGER) AS depth FROM leaf"))


def _locate_sql(n: str, visits: str) -> str:
    return with_sql(oracle.tree(n, L, CAP), oracle.probes(n, L, 1000), f"SELECT p.q_id, CAST(p.ix AS INTEGER) AS ix, CAST(p.iy AS INTEGER) AS iy, l.leaf_id, CAST({visits} AS INTEGER) AS visits FROM probe p JOIN leaf l ON {oracle.HOLDS}")


@each(THREE)
def _locate_tree(n):
    return f"locate_tree_{n}", lambda s, d: quadtree.locate(probe_rows(s, d, n), tree(s, d, n)), _locate_sql(n, "l.depth + 1")


add("locate_tree_levels", lambda s, d: quadtree.locate(probe_rows(s, d, "time"), tree(s, d, "time").pinned(), "levels"), _locate_sql("time", "l.depth + 1"))


@each(THREE)
def _locate_directory(n):
    return f"locate_directory_{n}", lambda s, d: D.locate(probe_rows(s, d, n), D.eager(tree(s, d, n)), space(n)), _locate_sql(n, "1")


@each(THREE)
def _locate_intervals(n):
    return f"locate_intervals_{n}", lambda s, d: D.locate_intervals(probe_rows(s, d, n), tree(s, d, n)), _locate_sql(n, "1")


HALF = "obj_id % 2 = 0"


def half_tree(s: SparkSession, d: str, n: str) -> quadtree.Tree:
    """The tree of every second point: what stale pointers still know."""
    return quadtree.build(pts(s, d, n).where(HALF), space(n), CAP)


def _locate_lazy(n):
    def run(s, d):
        return D.locate_lazy(probe_rows(s, d, n), D.eager(half_tree(s, d, n)), tree(s, d, n))

    half = oracle.tree(n, L, CAP, cte="_h", of=f"(SELECT * FROM cell WHERE {HALF})")
    sql = with_sql(oracle.tree(n, L, CAP), half, oracle.probes(n, L, 1000), f"SELECT p.q_id, CAST(p.ix AS INTEGER) AS ix, CAST(p.iy AS INTEGER) AS iy, l.leaf_id, CAST(1 + abs(l.depth - o.depth) AS INTEGER) AS visits FROM probe p JOIN leaf l ON {oracle.HOLDS} JOIN leaf_h o ON p.ix BETWEEN o.x0 AND o.x1 AND p.iy BETWEEN o.y0 AND o.y1")
    return f"locate_lazy_{n}", run, sql


each(THREE)(_locate_lazy)


def _resolve(name: str, old: Query, new: Query, a: str, b: str) -> None:
    def run(s, d):
        accessed = quadtree.probe_cells(probe_rows(s, d, "move"), space("move")).select("z").distinct()
        stale = D.eager(old(s, d)).join(accessed, "z", "left_semi")
        return D.resolve(stale.select("z", "node_id"), new(s, d))

    half = oracle.tree("move", L, CAP, cte="_h", of=f"(SELECT * FROM cell WHERE {HALF})")
    sql = with_sql(oracle.tree("move", L, CAP), half, oracle.probes("move", L, 1000), f"""SELECT DISTINCT {oracle.code('p.ix', 'p.iy', L)} AS z, o.leaf_id AS stale_node_id, l.leaf_id, CASE WHEN l.depth > o.depth THEN 'down' WHEN l.depth < o.depth THEN 'up' ELSE 'none' END AS direction, CAST(abs(l.depth - o.depth) AS INTEGER) AS hops
      FROM probe p JOIN {b} l ON {oracle.HOLDS} JOIN {a} o ON p.ix BETWEEN o.x0 AND o.x1 AND p.iy BETWEEN o.y0 AND o.y1""")
    add(name, run, sql)


_resolve("lazy_resolve_split", lambda s, d: half_tree(s, d, "move"), lambda s, d: tree(s, d, "move"), "leaf_h", "leaf")
_resolve("lazy_resolve_merge", lambda s, d: tree(s, d, "move"), lambda s, d: half_tree(s, d, "move"), "leaf", "leaf_h")


def _repair(s, d):
    new = tree(s, d, "move")
    cells = quadtree.probe_cells(probe_rows(s, d, "move"), space("move")).select("z")
    fixed, log = D.repair(D.eager(half_tree(s, d, "move")), cells, new, 1)
    return D.stats(fixed, new).drop("named").crossJoin(log.agg(F.count("*").alias("repairs")))


_half = oracle.tree("move", L, CAP, cte="_h", of=f"(SELECT * FROM cell WHERE {HALF})")
add("lazy_repair", _repair, with_sql(oracle.tree("move", L, CAP), _half, oracle.probes("move", L, 1000), f"""hit AS (SELECT DISTINCT p.ix, p.iy FROM probe p JOIN leaf l ON {oracle.HOLDS} JOIN leaf_h o ON p.ix BETWEEN o.x0 AND o.x1 AND p.iy BETWEEN o.y0 AND o.y1 WHERE l.leaf_id <> o.leaf_id)""",
    f"""SELECT CAST({1 << (2 * L)} AS BIGINT) AS entries,
    CAST((SELECT {1 << (2 * L)} - coalesce(sum((l.x1 - l.x0 + 1) * (l.y1 - l.y0 + 1)), 0) FROM leaf l JOIN leaf_h o USING (leaf_id)) - (SELECT count(*) FROM hit) AS BIGINT) AS stale, (SELECT count(*) FROM hit) AS repairs"""))


def _neighbor(way: str, n: str):
    dx, dy = C.DIRECTIONS[way]
    px = "l.x1 + 1" if dx > 0 else "l.x0 - 1" if dx < 0 else "l.x0"
    py = "l.y1 + 1" if dy > 0 else "l.y0 - 1" if dy < 0 else "l.y0"
    own = [f"CASE WHEN least(l.depth, o.depth) >= {i} AND (l.x0 >> {L - i}) = (({px}) >> {L - i}) AND (l.y0 >> {L - i}) = (({py}) >> {L - i}) THEN 1 ELSE 0 END" for i in range(1, L + 1)]
    meet = " + ".join(own)
    sql = f"SELECT l.leaf_id, '{way}' AS dir, o.leaf_id AS nbr_id, CAST(CASE WHEN o.leaf_id IS NOT NULL THEN 1 END AS INTEGER) AS steps, CAST(l.depth + o.depth - 2 * ({meet}) AS INTEGER) AS tree_steps FROM leaf l LEFT JOIN leaf o ON {px} BETWEEN o.x0 AND o.x1 AND {py} BETWEEN o.y0 AND o.y1"

    def run(s, d):
        t = tree(s, d, n)
        return D.neighbor(t.leaves, way, t)

    if n == "ship":  # the same by equality on (depth, column, row) of the node that holds the cell, for a large set
        by_node = f"""met AS (SELECT l.leaf_id AS own_id, o.* FROM leaf l CROSS JOIN (SELECT unnest(range(0, {L + 1})) AS d) JOIN leaf o ON o.depth = d AND o.px = (({px}) >> ({L} - d)) AND o.py = (({py}) >> ({L} - d)))"""
        sql = sql.replace(f"LEFT JOIN leaf o ON {px} BETWEEN o.x0 AND o.x1 AND {py} BETWEEN o.y0 AND o.y1", "LEFT JOIN met o ON o.own_id = l.leaf_id")
        return f"neighbor_{way.lower()}_{n}", run, with_sql(oracle.tree(n, L, CAP), by_node, sql)
    return f"neighbor_{way.lower()}_{n}", run, with_sql(oracle.tree(n, L, CAP), sql)


for _way in C.DIRECTIONS:
    add(*_neighbor(_way, "move"))
add(*_neighbor("E", "ship"))
add("adjacent_leaves", lambda s, d: D.adjacency(tree(s, d, "move")), with_sql(oracle.tree("move", L, CAP), """SELECT a.leaf_id, b.leaf_id AS nbr_id, CASE WHEN (b.x0 > a.x1 OR b.x1 < a.x0) AND (b.y0 > a.y1 OR b.y1 < a.y0) THEN 'corner' ELSE 'side' END AS touch
  FROM leaf a JOIN leaf b ON a.leaf_id <> b.leaf_id AND b.x0 <= a.x1 + 1 AND b.x1 >= a.x0 - 1 AND b.y0 <= a.y1 + 1 AND b.y1 >= a.y0 - 1"""))


def _neighbor_lazy(n):
    """Eastern neighbours over the directory of half of the points: steps are 1 and the hops to the leaf of now."""

    def run(s, d):
        t = tree(s, d, n)
        return D.neighbor(t.leaves, "E", t, stale=D.eager(half_tree(s, d, n))).drop("tree_steps")

    half = oracle.tree(n, L, CAP, cte="_h", of=f"(SELECT * FROM cell WHERE {HALF})")
    sql = """SELECT l.leaf_id, 'E' AS dir, o.leaf_id AS nbr_id, CAST(1 + abs(o.depth - h.depth) AS INTEGER) AS steps FROM leaf l
      LEFT JOIN leaf o ON l.x1 + 1 BETWEEN o.x0 AND o.x1 AND l.y0 BETWEEN o.y0 AND o.y1 LEFT JOIN leaf_h h ON l.x1 + 1 BETWEEN h.x0 AND h.x1 AND l.y0 BETWEEN h.y0 AND h.y1"""
    return f"neighbor_lazy_{n}", run, with_sql(oracle.tree(n, L, CAP), half, sql)


for _n in ("move", "time"):
    add(*_neighbor_lazy(_n))


# ---------------------------------------------------------------- range search


def _leaves_in(n: str, plan: str, sizes: tuple[int, ...] = workload.SIZES):
    def run(s, d, m):
        t = tree(s, d, n)
        # only the SQL of the first probes has fewer sizes
        return rangeq.leaves_in_ranges(range_rows(s, d, n, m, sizes if m < workload.MAX_PROBES else workload.SIZES), t.pinned() if plan in ("tree", "frontier", "kernel") else t, plan)

    sql = f"SELECT r.q_id, l.leaf_id, {oracle.covered(n, L)} AS covered FROM box r JOIN leaf l ON {oracle.OVERLAP}"
    return f"range_leaves_{plan}_{n}", run, with_sql(oracle.tree(n, L, CAP), oracle.probes(n, L, N_PROBES), oracle.ranges(n, L, sizes), sql)


for _n in THREE:
    add_probed(*_leaves_in(_n, "cells"))
    add_probed(*_leaves_in(_n, "kernel"))
    add_probed(*_leaves_in(_n, "tree"))
add_probed(*_leaves_in("move", "frontier", (1, 2, 4, 8)))


def _range_sql(n: str, hit: str = oracle.HIT, anchor: str = "lower_left", cols: str = "r.q_id, p.obj_id, p.x, p.y") -> str:
    return with_sql(oracle.cells(n, L), oracle.probes(n, L, N_PROBES), oracle.ranges(n, L, workload.SIZES, anchor), f"SELECT {cols} FROM box r JOIN cell p ON {hit}")


@each(THREE, add_probed)
def _range_objects(n):
    def run(s, d, m):
        p, t = held(s, d, n)
        return rangeq.search(ranges_of(p, n, m), t, p).select("q_id", "obj_id", "x", "y")

    return f"range_objects_{n}", run, _range_sql(n)


@each(THREE, add_probed)
def _range_grid(n):
    def run(s, d, m):
        p = kept(written(s, d, n))
        return G.range_search(ranges_of(p, n, m), G.build(p, space(n)), space(n))

    return f"range_objects_grid_{n}", run, _range_sql(n)


add_probed("range_half_open", lambda s, d, m: rangeq.search(range_rows(s, d, "move", m), tree(s, d, "move"), pts(s, d, "move"), half_open=True).select("q_id", "obj_id", "x", "y"), _range_sql("move", "p.x >= r.qx AND p.x < r.qx + r.qw AND p.y >= r.qy AND p.y < r.qy + r.qh"))
add_probed("range_center", lambda s, d, m: rangeq.search(range_rows(s, d, "move", m), tree(s, d, "move"), pts(s, d, "move"), anchor="center").select("q_id", "obj_id", "x", "y"), _range_sql("move", anchor="center"))


@each(THREE, add_probed)
def _range_count(n):
    sql = f"""SELECT r0.q_id, coalesce(any_value(h.n), 0) AS n, CAST(coalesce(sum(CASE WHEN {oracle.covered(n, L)} THEN l.n END), 0) AS BIGINT) AS n_untested, CAST(coalesce(sum(CASE WHEN NOT {oracle.covered(n, L)} THEN l.n END), 0) AS BIGINT) AS n_tested
      FROM rng r0 LEFT JOIN box r ON r.q_id = r0.q_id LEFT JOIN leaf l ON {oracle.OVERLAP} LEFT JOIN (SELECT r.q_id, count(*) AS n FROM box r JOIN cell p ON {oracle.HIT} GROUP BY r.q_id) h ON h.q_id = r0.q_id GROUP BY r0.q_id"""

    def run(s, d, m):
        p, t = held(s, d, n)
        return rangeq.count(ranges_of(p, n, m), t, p)

    return f"range_count_{n}", run, with_sql(oracle.tree(n, L, CAP), oracle.probes(n, L, N_PROBES), oracle.ranges(n, L, workload.SIZES), sql)


#: Whole space, zero size, outside, over each border, one cell, edge of two leaves.
EDGES = ((1, 0.0, 0.0, 1024.0, 1024.0), (2, 512.0, 512.0, 0.0, 0.0), (3, 2000.0, 2000.0, 5.0, 5.0), (4, -10.0, 3.0, 12.0, 4.0), (5, 3.0, -10.0, 4.0, 12.0), (6, 1020.0, 5.0, 50.0, 9.0), (7, 5.0, 1020.0, 9.0, 50.0), (8, 3.0, 3.0, 1.0, 1.0), (9, 8.0, 0.0, 8.0, 16.0))


def _edges(s, d):
    r = s.createDataFrame(list(EDGES), "q_id long, qx double, qy double, qw double, qh double")
    return rangeq.search(r, tree(s, d, "move"), pts(s, d, "move")).select("q_id", "obj_id", "x", "y")


_edge_rows = ", ".join(f"({q}, {oracle.lit(a)}, {oracle.lit(b)}, {oracle.lit(c)}, {oracle.lit(e)})" for q, a, b, c, e in EDGES)
add("range_edge_cases", _edges, with_sql(oracle.cells("move", L), f"rng AS (SELECT CAST(q_id AS BIGINT) AS q_id, qx, qy, qw, qh FROM (VALUES {_edge_rows}) t(q_id, qx, qy, qw, qh))", f"SELECT r.q_id, p.obj_id, p.x, p.y FROM rng r JOIN cell p ON {oracle.HIT}"))


def _with_attribute(s, d, m):
    src = kept(written(s, d, "ship", payload=True).select("obj_id", "x", "y", "l_partkey"))
    part = table(s, d, "part", "p_partkey", "p_brand").where("p_brand IN ('Brand#3', 'Brand#13', 'Brand#21')")
    some = kept(src.join(part, F.col("l_partkey") == F.col("p_partkey")).select("obj_id", "x", "y", "p_brand"))
    # the attribute leaves few points, so the search is over the tree of all points and the points that have it
    hits = rangeq.search(ranges_of(src, "ship", m), tree_of(src, "ship"), some.select("obj_id", "x", "y"))
    return hits.select("q_id", "obj_id").join(some.select("obj_id", "p_brand"), "obj_id").select("q_id", "obj_id", "p_brand")


add_probed("range_with_attribute", _with_attribute, with_sql(oracle.cells("ship", L), oracle.probes("ship", L, N_PROBES), oracle.ranges("ship", L, workload.SIZES), f"SELECT r.q_id, p.obj_id, t.p_brand FROM box r JOIN cell p ON {oracle.HIT} JOIN part t ON t.p_partkey = p.l_partkey WHERE t.p_brand IN ('Brand#3', 'Brand#13', 'Brand#21')"))


def _code_intervals(s, d, m):
    return rangeq.code_intervals(range_rows(s, d, "move", m), space("move"), 6).groupBy("q_id").agg(F.count("*").alias("intervals"), F.min("z_lo").alias("z_lo"), F.max("z_hi").alias("z_hi"))


_m6 = oracle.steps("move", 6)
add_probed("range_code_intervals", _code_intervals, with_sql(oracle.cells("move", L), oracle.probes("move", L, N_PROBES), oracle.ranges("move", L, workload.SIZES),
    f"""c AS (SELECT q_id, unnest(range(cx0 >> 4, (cx1 >> 4) + 1)) AS ix, cy0 >> 4 AS a, cy1 >> 4 AS b FROM box)""", "e AS (SELECT q_id, ix, unnest(range(a, b + 1)) AS iy FROM c)",
    f"SELECT q_id, count(*) AS intervals, min({oracle.code('ix', 'iy', 6)} << 8) AS z_lo, max(({oracle.code('ix', 'iy', 6)} << 8) + 255) AS z_hi FROM e GROUP BY q_id"))


@each(THREE, add_probed)
def _range_costs(n):
    sql = f"""SELECT r.q_id, CAST(any_value(r.d) AS INTEGER) AS d, count(*) AS leaves, any_value(v.qt_nodes) AS qt_nodes, CAST(any_value((r.cx1 - r.cx0 + 1) * (r.cy1 - r.cy0 + 1)) AS BIGINT) AS ug_cells,
      CAST(sum(CASE WHEN {oracle.covered(n, L)} THEN 0 ELSE l.n END) AS BIGINT) AS rows_tested, CAST(sum(CASE WHEN {oracle.covered(n, L)} THEN l.n ELSE 0 END) AS BIGINT) AS rows_untested
      FROM box r JOIN leaf l ON {oracle.OVERLAP} JOIN (SELECT r.q_id, count(*) AS qt_nodes FROM box r JOIN (SELECT px << ({L} - depth) AS x0, py << ({L} - depth) AS y0, ((px + 1) << ({L} - depth)) - 1 AS x1, ((py + 1) << ({L} - depth)) - 1 AS y1 FROM split UNION ALL SELECT x0, y0, x1, y1 FROM leaf) l ON {oracle.OVERLAP} GROUP BY r.q_id) v ON v.q_id = r.q_id GROUP BY r.q_id"""
    return f"range_costs_{n}", lambda s, d, m: cost.range_costs(range_rows(s, d, n, m), tree(s, d, n).pinned(), pts(s, d, n)), with_sql(oracle.tree(n, L, CAP), oracle.probes(n, L, N_PROBES), oracle.ranges(n, L, workload.SIZES), sql)


add_probed("range_sweep_steps", lambda s, d, m: kernels.sweep_ranges(G.range_cells(range_rows(s, d, "move", m), space("move")), tree(s, d, "move").pinned()))


# ---------------------------------------------------------------- k nearest neighbours


K = 8


def _knn_sql(n: str, k: int = K, where: str = "TRUE", cols: str = "q_id, CAST(rank AS INTEGER) AS rank, obj_id, round(dist, 6) AS dist", metric: str | None = None, probe: str | None = None) -> str:
    more = {} if metric is None else {"metric": metric}
    return with_sql(oracle.cells(n, L), probe or oracle.probes(n, L, N_PROBES), oracle.knn(k, where, **more), f"SELECT {cols} FROM ans")


@each((*THREE, "vec"), add_knn)
def _knn_directory(n):
    def run(s, d, m, k):
        if m == workload.MAX_PROBES:
            return rounded(knn.refine(probe_rows(s, d, n, m), tree(s, d, n), pts(s, d, n), k))
        p, t = held(s, d, n)
        return rounded(knn.refine(workload.probes(p, space(n), m), t, p, k))

    return f"knn_directory_{n}", run, _knn_sql(n)


def add_walk(name: str, n: str, method: str, visited: str = "set", sql: str | None = None) -> None:
    """Register a walk over all probes and every k, which share one look for their surroundings, and over those of its SQL."""

    def run(s, d, m, k):
        p, t = held(s, d, n)
        return rounded(kernels.knn_walk(workload.probes(p, space(n), m), t, p, k, method, visited)).drop("opened")

    add(name, lambda s, d: run(s, d, workload.MAX_PROBES, workload.KS))
    if sql is not None:
        add(f"{name}_first{N_PROBES}", lambda s, d: run(s, d, N_PROBES, K), sql)


for _n in THREE:
    add_walk(f"knn_kernel_{_n}", _n, "outward", sql=_knn_sql(_n))
    add_walk(f"knn_tree_{_n}", _n, "top_down", sql=_knn_sql(_n))
for _n in ("move", "ship"):
    add_walk(f"knn_grid_{_n}", _n, "rings", sql=_knn_sql(_n))
add_walk("knn_kernel_distance_test", "move", "outward", "distance")
add_knn("knn_rounds", lambda s, d, m, k: rounded(knn.rounds(probe_rows(s, d, "move", m), tree(s, d, "move").pinned(), pts(s, d, "move"), k)), with_sql(oracle.cells("move", L), oracle.probes("move", L, 10), oracle.knn(K), "SELECT q_id, CAST(rank AS INTEGER) AS rank, obj_id, round(dist, 6) AS dist FROM ans"), 10)


def _few(s, d, m):
    some = pts(s, d, "cust").where("obj_id <= 5")
    return rounded(knn.refine(probe_rows(s, d, "cust", m), quadtree.build(some, space("cust"), CAP), some, 10))


add_probed("knn_more_than_available", _few, _knn_sql("cust", 10, "c.obj_id <= 5"))
OUTSIDE = ((1, -50.0, -50.0), (2, 2000.0, 500.0), (3, 1024.0, 1024.0), (4, 500.0, -3.0), (5, 0.0, 0.0))
_outside = ", ".join(f"({q}, {oracle.lit(x)}, {oracle.lit(y)})" for q, x, y in OUTSIDE)
add("knn_outside_probe", lambda s, d: rounded(knn.refine(s.createDataFrame(list(OUTSIDE), "q_id long, qx double, qy double"), tree(s, d, "move"), pts(s, d, "move"), K)), _knn_sql("move", probe=f"probe AS (SELECT CAST(q_id AS BIGINT) AS q_id, qx, qy FROM (VALUES {_outside}) t(q_id, qx, qy))"))
_metrics = {"manhattan": "(abs(p.qx - c.x) + abs(p.qy - c.y))", "chebyshev": "greatest(abs(p.qx - c.x), abs(p.qy - c.y))"}
for _m, _e in _metrics.items():
    add_knn(f"knn_{_m}", lambda s, d, m, k, by=_m: rounded(knn.refine(probe_rows(s, d, "move", m), tree(s, d, "move"), pts(s, d, "move"), k, by)), _knn_sql("move", metric=_e))
add_knn("knn_within", lambda s, d, m, k: rounded(knn.refine(probe_rows(s, d, "move", m), tree(s, d, "move"), pts(s, d, "move"), k, within=4.0)), with_sql(oracle.cells("move", L), oracle.probes("move", L, N_PROBES), oracle.knn(K), "SELECT q_id, CAST(rank AS INTEGER) AS rank, obj_id, round(dist, 6) AS dist FROM ans WHERE dist <= 4.0"))
add_knn("knn_filtered", lambda s, d, m, k: rounded(knn.where(probe_rows(s, d, "vec", m), space("vec"), pts(s, d, "vec", True), k, CAP, F.col("label") == 1)), _knn_sql("vec", where="c.label = 1"))


def _knn_join(s, d):
    left = pts(s, d, "cust").where("obj_id % 20 = 0").select(F.col("obj_id").alias("q_id"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    right = pts(s, d, "cust").where("obj_id % 20 <> 0")
    return rounded(knn.refine(left, quadtree.build(right, space("cust"), CAP), right, 3))


add("knn_join", _knn_join, _knn_sql("cust", 3, "c.obj_id % 20 <> 0", probe="probe AS (SELECT obj_id AS q_id, x AS qx, y AS qy FROM pts WHERE obj_id % 20 = 0)"))


def _distance_join(s, d):
    from celldex.operators.joins import distance_join

    return rounded(distance_join(pts(s, d, "vec"), space("vec"), 0.02))


add("distance_join", _distance_join, with_sql(oracle.cells("vec", L), "SELECT a.obj_id AS a_id, b.obj_id AS b_id, round(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)), 6) AS dist FROM cell a JOIN cell b ON a.obj_id < b.obj_id WHERE sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) <= CAST(0.02 AS DOUBLE)"))


@each(THREE, add_knn)
def _knn_costs(n):
    def run(s, d, m, k):
        t, p = tree(s, d, n).pinned(), probe_rows(s, d, n, m)
        return cost.knn_costs(p, knn.refine(p, t, pts(s, d, n), k), t, k)

    sql = f"""SELECT p.q_id, CAST({K} AS INTEGER) AS k, count(*) AS dq_leaves, any_value(v.c) AS qt_nodes, CAST(sum(l.n) AS BIGINT) AS objects_offered, CAST(sum(g.deg) AS BIGINT) AS adjacency_probes
      FROM lim p JOIN leaf l ON {oracle.gap(n, L)} <= p.d_k JOIN deg g USING (leaf_id)
      JOIN (SELECT p.q_id, count(*) AS c FROM lim p JOIN (SELECT px << ({L} - depth) AS x0, py << ({L} - depth) AS y0, ((px + 1) << ({L} - depth)) - 1 AS x1, ((py + 1) << ({L} - depth)) - 1 AS y1 FROM split UNION ALL SELECT x0, y0, x1, y1 FROM leaf) l ON {oracle.gap(n, L)} <= p.d_k GROUP BY p.q_id) v ON v.q_id = p.q_id GROUP BY p.q_id"""
    deg = """near AS (SELECT DISTINCT l.* FROM lim p JOIN leaf l ON {0} <= p.d_k), deg AS (SELECT a.leaf_id, count(*) AS deg FROM near a JOIN leaf b ON a.leaf_id <> b.leaf_id AND b.x0 <= a.x1 + 1 AND b.x1 >= a.x0 - 1 AND b.y0 <= a.y1 + 1 AND b.y1 >= a.y0 - 1 GROUP BY a.leaf_id)""".format(oracle.gap(n, L))
    return f"knn_costs_{n}", run, with_sql(oracle.tree(n, L, CAP), oracle.probes(n, L, N_PROBES), oracle.knn(K), "lim AS (SELECT q_id, any_value(qx) AS qx, any_value(qy) AS qy, max(dist) AS d_k FROM ans GROUP BY q_id)", deg, sql)


def _empty_cells(s, d, m):
    t, p, out = tree(s, d, "move"), probe_rows(s, d, "move", m), None
    for k in (1, 16) if m < workload.MAX_PROBES else workload.KS:
        one = cost.empty_cells(p, knn.refine(p, t, pts(s, d, "move"), k), t).agg(F.sum("ug_cells").alias("ug_cells"), F.sum("ug_empty").alias("ug_empty")).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


_mx, _my, _mw, _mh = oracle.steps("move", L)
_cx = f"{oracle.lit(_mx)} + c.ix * {oracle.lit(_mw)}"
_cell_gap = f"sqrt(pow(greatest({_cx} - p.qx, p.qx - ({oracle.lit(_mx)} + (c.ix + 1) * {oracle.lit(_mw)}), 0.0), 2) + pow(greatest({oracle.lit(_my)} + c.iy * {oracle.lit(_mh)} - p.qy, p.qy - ({oracle.lit(_my)} + (c.iy + 1) * {oracle.lit(_mh)}), 0.0), 2))"
add_probed("grid_empty_probes", _empty_cells, with_sql(oracle.cells("move", L), oracle.probes("move", L, N_PROBES), oracle.knn(16), "ks AS (SELECT CAST(unnest([1, 16]) AS INTEGER) AS k)", "lim AS (SELECT q_id, k, any_value(qx) AS qx, any_value(qy) AS qy, max(dist) AS d_k FROM ans JOIN ks ON rank <= k GROUP BY q_id, k)",
    "occ AS (SELECT DISTINCT ix, iy FROM cell)", f"""allc AS (SELECT p.*, {oracle.cell('p.qx - p.d_k', _mx, _mw, L)} AS ax, {oracle.cell('p.qx + p.d_k', _mx, _mw, L)} AS bx, {oracle.cell('p.qy - p.d_k', _my, _mh, L)} AS ay, {oracle.cell('p.qy + p.d_k', _my, _mh, L)} AS by_ FROM lim p)""",
    "cols AS (SELECT q_id, k, qx, qy, d_k, unnest(range(ax, bx + 1)) AS ix, ay, by_ FROM allc)", "rows_ AS (SELECT q_id, k, qx, qy, d_k, ix, unnest(range(ay, by_ + 1)) AS iy FROM cols)",
    f"SELECT p.k, count(*) AS ug_cells, count(*) FILTER (o.ix IS NULL) AS ug_empty FROM rows_ p LEFT JOIN occ o ON o.ix = p.ix AND o.iy = p.iy WHERE {_cell_gap.replace('c.ix', 'p.ix').replace('c.iy', 'p.iy')} <= p.d_k GROUP BY p.k"))


# ---------------------------------------------------------------- building by inserts


def _replay_ctes(n: str, cap: int) -> list[str]:
    """splits from the (cap + 1)-th arrival in each node, met (obj_id, depth_at_access)."""
    return [
        oracle.cells(n, L),
        f"pre AS (SELECT obj_id, CAST(d AS BIGINT) AS depth, ix >> ({L} - d) AS px, iy >> ({L} - d) AS py, row_number() OVER (PARTITION BY d, ix >> ({L} - d), iy >> ({L} - d) ORDER BY obj_id) AS nth FROM cell CROSS JOIN (SELECT unnest(range(0, {L})) AS d))",
        f"splits AS (SELECT depth, px, py, obj_id AS came FROM pre WHERE nth = {cap + 1})",
        "met AS (SELECT p.obj_id, count(s.came) AS depth_at_access FROM pre p LEFT JOIN splits s ON s.depth = p.depth AND s.px = p.px AND s.py = p.py AND s.came < p.obj_id GROUP BY p.obj_id)",
        "seen AS (SELECT c.obj_id, c.ix, c.iy, m.depth_at_access, m.depth_at_access - coalesce(lag(m.depth_at_access) OVER (PARTITION BY c.ix, c.iy ORDER BY c.obj_id), 0) AS hops FROM cell c JOIN met m USING (obj_id))",
    ]


def _played(n: str, cap: int) -> Query:
    return lambda s, d: replay.replay(pts(s, d, n), space(n), cap)


@each(THREE)
def _build_replay(n):
    cap = 32
    sql = f"""SELECT c.obj_id AS seq, c.obj_id, {oracle.code('c.ix', 'c.iy', L)} AS z, CAST(c.depth_at_access AS INTEGER) AS depth_at_access, CAST(c.depth_at_access + 1 AS INTEGER) AS qt_visits, c.hops <> 0 AS dql_repair, CAST(c.hops AS INTEGER) AS dql_hops,
      CAST(coalesce(m.k, 0) AS INTEGER) AS splits_triggered, CAST(coalesce(m.w, 0) AS BIGINT) AS dqe_writes FROM seen c LEFT JOIN (SELECT came, count(*) AS k, sum(CAST(1 AS BIGINT) << (2 * ({L} - depth))) AS w FROM splits GROUP BY came) m ON m.came = c.obj_id"""
    return f"build_replay_{n}", _played(n, cap), with_sql(*_replay_ctes(n, cap), sql)


@each(THREE)
def _build_costs(n):
    cells = 1 << (2 * L)
    head = "SELECT '{0}' AS structure, n AS inserts, CAST({1} AS BIGINT) AS node_visits, CAST({2} AS BIGINT) AS lookups, CAST({3} AS BIGINT) AS pointer_writes, CAST({4} AS BIGINT) AS initial_writes, CAST({5} AS BIGINT) AS repairs, CAST({6} AS BIGINT) AS hops FROM t"
    t = f"t AS (SELECT count(*) AS n, sum(depth_at_access + 1) AS v, count(*) FILTER (hops <> 0) AS r, sum(hops) AS h, (SELECT coalesce(sum(CAST(1 AS BIGINT) << (2 * ({L} - depth))), 0) FROM splits) AS w FROM seen)"
    sql = " UNION ALL ".join(head.format(*r) for r in (("grid", 0, "n", 0, 0, 0, 0), ("tree", "v", 0, 0, 0, 0, 0), ("eager", 0, "n", "w", cells, 0, 0), ("lazy", 0, "n", 0, cells, "r", "h")))
    return f"build_costs_{n}", lambda s, d: replay.build_costs(_played(n, CAP)(s, d), space(n)), with_sql(*_replay_ctes(n, CAP), t, sql)


def _lazy_vs_eager(s, d):
    out = None
    for n in ("move", "ship"):
        one = replay.build_costs(_played(n, 32)(s, d), space(n)).withColumn("points", F.lit(n))
        out = one if out is None else out.unionByName(one)
    w = out.groupBy("points").agg(F.max(F.when(F.col("structure") == "eager", F.col("pointer_writes"))).alias("eager_writes"), F.max(F.when(F.col("structure") == "lazy", F.col("repairs"))).alias("lazy_repairs"))
    return w.withColumn("writes_per_repair", F.round(F.col("eager_writes") / F.col("lazy_repairs"), 6))


def _lve_sql() -> str:
    ctes, picks = [], []
    for n in ("move", "ship"):
        for c in _replay_ctes(n, 32):
            for name in ("pts", "cell", "pre", "splits", "met", "seen"):
                import re

                c = re.sub(rf"\b{name}\b", f"{name}_{n}", c)
            ctes.append(c)
        picks.append(f"SELECT '{n}' AS points, CAST((SELECT sum(CAST(1 AS BIGINT) << (2 * ({L} - depth))) FROM splits_{n}) AS BIGINT) AS eager_writes, (SELECT count(*) FROM seen_{n} WHERE hops <> 0) AS lazy_repairs")
    return with_sql(*ctes, f"SELECT *, round(eager_writes / lazy_repairs, 6) AS writes_per_repair FROM ({' UNION ALL '.join(picks)})")


add("lazy_vs_eager", _lazy_vs_eager, _lve_sql())


# ---------------------------------------------------------------- maintenance


def _after(n: str, keep: str, ins: str | None, gone: str | None) -> Query:
    def run(s, d):
        p = pts(s, d, n)
        base = quadtree.build(p.where(keep), space(n), CAP)
        return maintain.apply(base, None if ins is None else p.where(ins), None if gone is None else p.where(gone)).leaves

    return run


add("insert_batch", _after("move", HALF, "obj_id % 2 = 1", None), with_sql(oracle.tree("move", L, CAP), f"SELECT {_LEAF_COLS} FROM leaf"))
add("delete_batch", _after("time", "TRUE", None, "obj_id % 3 = 0"), with_sql(oracle.tree("time", L, CAP, src=oracle.points("time") + " AND obj_id % 3 <> 0"), f"SELECT {_LEAF_COLS} FROM leaf"))


def _changes(s, d):
    return maintain.changes(half_tree(s, d, "move"), tree(s, d, "move"))


add("insert_changes", _changes, with_sql(oracle.tree("move", L, CAP), _half, f"""SELECT count(*) AS splits, CAST(0 AS BIGINT) AS merges, CAST(coalesce(sum(CAST(1 AS BIGINT) << (2 * ({L} - depth))), 0) AS BIGINT) AS split_writes, CAST(0 AS BIGINT) AS merge_writes FROM split ANTI JOIN split_h USING (depth, px, py)"""))
add("merge_pass", lambda s, d: maintain.merged_leaves(tree(s, d, "time"), quadtree.cell_counts(pts(s, d, "time").where("obj_id % 3 <> 0"), space("time")), CAP), with_sql(oracle.tree("time", L, CAP, src=oracle.points("time") + " AND obj_id % 3 <> 0"), f"SELECT {_LEAF_COLS} FROM leaf"))
add("merge_hysteresis", lambda s, d: maintain.merged_leaves(tree(s, d, "time"), quadtree.cell_counts(pts(s, d, "time").where("obj_id % 3 = 0"), space("time")), CAP // 2).agg(F.sum("n").alias("n"), F.sum((F.col("x1") - F.col("x0") + 1).cast("long") * (F.col("y1") - F.col("y0") + 1)).alias("area")), with_sql(oracle.cells("time", L), f"SELECT count(*) AS n, CAST({1 << (2 * L)} AS BIGINT) AS area FROM cell WHERE obj_id % 3 = 0"))


_moves_sql = "mv AS (SELECT * FROM (SELECT event_id AS move_id, value AS ox, lead(value, 1) OVER w AS oy, lead(value, 1) OVER w AS nx, lead(value, 2) OVER w AS ny FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)) WHERE ny IS NOT NULL)"
add("update_moves", lambda s, d: maintain.move_costs(workload.moves(s, d), tree(s, d, "move")), with_sql(oracle.tree("move", L, CAP), _moves_sql, f"mc AS (SELECT move_id, {oracle.cell('ox', _mx, _mw, L)} AS ax, {oracle.cell('oy', _my, _mh, L)} AS ay, {oracle.cell('nx', _mx, _mw, L)} AS bx, {oracle.cell('ny', _my, _mh, L)} AS by_ FROM mv)",
    "SELECT count(*) AS moves, CAST(count(*) * 2 AS BIGINT) AS lookups, CAST(sum(a.depth + b.depth + 2) AS BIGINT) AS node_visits, count(*) FILTER (a.leaf_id = b.leaf_id) AS same_leaf FROM mc JOIN leaf a ON ax BETWEEN a.x0 AND a.x1 AND ay BETWEEN a.y0 AND a.y1 JOIN leaf b ON bx BETWEEN b.x0 AND b.x1 AND by_ BETWEEN b.y0 AND b.y1"))


CHURN_DAYS = (8, 9, 10)


def _churn(s, d):
    """Days come in and leave after seven: divisions, merges and their eager pointer writes each day."""
    e = workload.event_days(s, d)
    sp, out = space("time"), None
    old = quadtree.build(e.where("day BETWEEN 1 AND 7"), sp, CAP)
    for day in CHURN_DAYS:
        new = maintain.apply(old, e.where(F.col("day") == day), e.where(F.col("day") == day - 7))
        new = quadtree.from_cells(rangeq._fresh(new.cells), sp, CAP)
        one = maintain.changes(old, new).withColumn("day", F.lit(day))
        out = one if out is None else out.unionByName(one)
        old = new
    return out


def _churn_sql() -> str:
    from celldex.sources.points import EPOCH_2024

    ev = f"ev AS (SELECT *, CAST(floor(x / {oracle.lit(86400.0)}) AS INTEGER) AS day FROM cell)"
    trees, picks = [], []
    for day in (CHURN_DAYS[0] - 1, *CHURN_DAYS):
        trees.append(oracle.tree("time", L, CAP, cte=f"_{day}", of=f"(SELECT * FROM ev WHERE day BETWEEN {day - 6} AND {day})"))
    for day in CHURN_DAYS:
        w = f"coalesce(sum(CAST(1 AS BIGINT) << (2 * ({L} - depth))), 0)"
        a, b = f"(SELECT * FROM split_{day} ANTI JOIN split_{day - 1} USING (depth, px, py))", f"(SELECT * FROM split_{day - 1} ANTI JOIN split_{day} USING (depth, px, py))"
        picks.append(f"SELECT (SELECT count(*) FROM {a}) AS splits, (SELECT count(*) FROM {b}) AS merges, CAST((SELECT {w} FROM {a}) AS BIGINT) AS split_writes, CAST((SELECT {w} FROM {b}) AS BIGINT) AS merge_writes, CAST({day} AS INTEGER) AS day")
    assert EPOCH_2024
    return with_sql(oracle.cells("time", L), ev, *trees, " UNION ALL ".join(picks))


add("churn_window", _churn, _churn_sql())


# ---------------------------------------------------------------- trade-offs


@each(THREE, add_probed)
def _crossover(n):
    sql = _range_costs(n)[2]
    return f"tradeoff_crossover_{n}", lambda s, d, m: cost.crossover(_range_costs(n)[1](s, d, m)), f"SELECT d, count(*) AS queries, CAST(sum(2 * leaves - 1) AS BIGINT) AS directory_units, CAST(sum(qt_nodes) AS BIGINT) AS tree_units, sum(2 * leaves - 1) < sum(qt_nodes) AS directory_wins FROM ({sql}) GROUP BY d"


def _advice(s, d, m):
    made = cost.advise(_range_costs("move")[1](s, d, m), F.lit(8), F.lit(True))
    return made.select("q_id", "d", "plan", "reason", F.element_at("costs", "directory").alias("directory_cost"))


add_probed("advisor_choice", _advice, f"""SELECT q_id, d, CASE WHEN 2 * leaves - 1 <= least(qt_nodes, ug_cells + leaves) THEN 'directory' WHEN qt_nodes <= ug_cells + leaves THEN 'tree' ELSE 'grid' END AS plan,
  CASE WHEN 2 * leaves - 1 <= least(qt_nodes, ug_cells + leaves) THEN 'deep tree, few leaves' WHEN qt_nodes <= ug_cells + leaves THEN 'many leaves' ELSE 'few cells' END AS reason, CAST(2 * leaves - 1 AS DOUBLE) AS directory_cost FROM ({_range_costs('move')[2]})""")


def _ablation(s, d):
    out = None
    for levels in (6, 8, 10):
        one = tree(s, d, "move", levels).leaves.agg(F.count("*").alias("leaves"), F.count_if(F.col("n") > CAP).alias("overflow"), F.max("depth").alias("height")).withColumns({"levels": F.lit(levels), "entries": F.lit(1 << (2 * levels)).cast("long")})
        out = one if out is None else out.unionByName(one)
    return out


def _sub(levels: int) -> str:
    return f"SELECT (SELECT count(*) FROM leaf) AS leaves, (SELECT count(*) FROM leaf WHERE n > {CAP}) AS overflow, CAST((SELECT max(depth) FROM leaf) AS INTEGER) AS height, CAST({levels} AS INTEGER) AS levels, CAST({1 << (2 * levels)} AS BIGINT) AS entries"


add("resolution_ablation", _ablation, " UNION ALL ".join(f"SELECT * FROM ({with_sql(oracle.tree('move', v, CAP), _sub(v))})" for v in (6, 8, 10)))


def _heights(s, d):
    out = None
    for cap in (4, 8, 16, 32, 64, 100):
        one = tree(s, d, "move", L, cap).leaves.agg(F.count("*").alias("leaves"), F.max("depth").alias("height"), F.count_if(F.col("n") == 0).alias("empty")).withColumn("capacity", F.lit(cap))
        out = one if out is None else out.unionByName(one)
    return out


add("capacity_heights", _heights, " UNION ALL ".join(f"SELECT * FROM ({with_sql(oracle.tree('move', L, cap), f'SELECT count(*) AS leaves, CAST(max(depth) AS INTEGER) AS height, count(*) FILTER (n = 0) AS empty, CAST({cap} AS INTEGER) AS capacity FROM leaf')})" for cap in (4, 8, 16, 32, 64, 100)))


# ---------------------------------------------------------------- samples and probes


add("sample_points", lambda s, d: sample_points(pts(s, d, "ship"), 500), with_sql(f"pts AS ({oracle.points('ship')})", "SELECT obj_id, x, y FROM pts ORDER BY (obj_id * 48271) % 2147483647, obj_id LIMIT 500"))


@each(THREE)
def _probe_set(n):
    return f"probe_set_{n}", lambda s, d: probe_rows(s, d, n).withColumns({"qx": F.round("qx", 6), "qy": F.round("qy", 6)}), with_sql(oracle.cells(n, L), oracle.probes(n, L, 1000), "SELECT q_id, src_id, round(qx, 6) AS qx, round(qy, 6) AS qy FROM probe")
