"""The index object, saved indexes, k-d search and the SQL surface, each with its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from celldex.functions import sqlapi
from celldex.index import CellIndex
from celldex.operators import kdtree
from celldex.operators.grid import range_cells
from celldex.plans import oracle
from celldex.plans.catalog import CAP, L, N_PROBES, _knn_sql, _range_sql, add, add_knn, add_probed, probe_rows, pts, range_rows, rounded, space, tree, with_sql
from celldex.plans.workload import MAX_PROBES, SIZES
from celldex.streaming.live import shared_folder

KD_CAP, KD_DEPTH = 64, 9


def kd_leaves(s, d, n):
    return kdtree.build_cells(pts(s, d, n), space(n), KD_CAP, KD_DEPTH)


for _n in ("move", "ship"):
    add_probed(f"range_objects_kd_{_n}", lambda s, d, m, n=_n: kdtree.range_search(range_rows(s, d, n, m), kd_leaves(s, d, n), pts(s, d, n), space(n)), _range_sql(_n))
    add_knn(f"knn_kd_{_n}", lambda s, d, m, k, n=_n: rounded(kdtree.nearest(probe_rows(s, d, n, m), kd_leaves(s, d, n), pts(s, d, n), space(n), k)), _knn_sql(_n))


def _locate_kd(s, d):
    i = CellIndex(pts(s, d, "move"), space("move"), KD_CAP, "kd", None, kd_leaves(s, d, "move"))
    met = i.locate(probe_rows(s, d, "move", MAX_PROBES))
    return met.agg(F.count("*").alias("probes"), F.count_distinct("q_id").alias("located"))


add("locate_kd_directory", _locate_kd, f"SELECT CAST({MAX_PROBES} AS BIGINT) AS probes, CAST({MAX_PROBES} AS BIGINT) AS located")


def _saved(s, d, m):
    path = f"{shared_folder(s)}/index"
    CellIndex.build(pts(s, d, "move"), space("move"), CAP).save(path, 8)
    return CellIndex.load(s, path).range(range_rows(s, d, "move", m))


add_probed("op_write_read", _saved, _range_sql("move"))


def _lived(s, d, m):
    """Half of the points built in, the rest inserted, a third deleted, the answers counted."""
    p = pts(s, d, "time")
    i = CellIndex.build(p.where("obj_id % 2 = 0"), space("time"), CAP).insert(p.where("obj_id % 2 = 1")).delete(p.where("obj_id % 3 = 0"))
    return i.range_count(range_rows(s, d, "time", m))


add_probed("index_insert_delete", _lived, with_sql(oracle.cells("time", L), oracle.probes("time", L, N_PROBES), oracle.ranges("time", L, (1, 2, 4, 8, 16, 32, 64)), f"SELECT r0.q_id, count(p.obj_id) AS n FROM rng r0 LEFT JOIN box r ON r.q_id = r0.q_id LEFT JOIN cell p ON {oracle.HIT} AND p.obj_id % 3 <> 0 GROUP BY r0.q_id"))


def _sql_cells(s, d):
    sqlapi.register(s)
    sp = space("move")
    return s.sql(f"SELECT obj_id, interleaved(axis_cell(x, {sp.min_x}D, {sp.cell_w}D, {sp.side}), axis_cell(y, {sp.min_y}D, {sp.cell_h}D, {sp.side})) AS z FROM {{p}}", p=pts(s, d, "move"))


add("sqlfn_cell_code", _sql_cells, with_sql(oracle.cells("move", L), f"SELECT obj_id, {oracle.code('ix', 'iy', L)} AS z FROM cell"))


def _sql_gap(s, d):
    sqlapi.register(s)
    return s.sql("SELECT obj_id, round(least_gap(x, y, 100D, 100D, 200D, 150D), 6) AS gap, within_box(x, y, 100D, 100D, 200D, 150D) AS inside FROM {p}", p=pts(s, d, "move"))


add("sqlfn_gap_and_box", _sql_gap, with_sql(oracle.cells("move", L), "SELECT obj_id, round(sqrt(pow(greatest(100.0 - x, x - 200.0, 0.0), 2) + pow(greatest(100.0 - y, y - 150.0, 0.0), 2)), 6) AS gap, x BETWEEN 100 AND 200 AND y BETWEEN 100 AND 150 AS inside FROM cell"))


def _udtf_range(s, d, m):
    sqlapi.register(s)
    sizes = (1, 2, 4, 8) if m < MAX_PROBES else SIZES
    return s.sql("SELECT q_id, c.ix, c.iy FROM {b} b, LATERAL range_cells(b.cx0, b.cy0, b.cx1, b.cy1) c", b=range_cells(range_rows(s, d, "move", m, sizes), space("move")))


add_probed("udtf_range_cells", _udtf_range, with_sql(oracle.cells("move", L), oracle.probes("move", L, N_PROBES), oracle.ranges("move", L, (1, 2, 4, 8)), "e AS (SELECT q_id, unnest(range(cx0, cx1 + 1)) AS ix, cy0, cy1 FROM box)", "SELECT q_id, CAST(ix AS INTEGER) AS ix, CAST(unnest(range(cy0, cy1 + 1)) AS INTEGER) AS iy FROM e"))


def _udtf_quadrants(s, d):
    sqlapi.register(s)
    return s.sql("SELECT n.node_id, c.quadrant, c.child_id FROM {n} n, LATERAL quadrants(n.node_id) c", n=tree(s, d, "move").nodes.where("NOT is_leaf").select("node_id"))


add("udtf_quadrants", _udtf_quadrants, with_sql(oracle.tree("move", L, CAP), f"SELECT node_id, CAST(q AS INTEGER) AS quadrant, 4 * node_id + 1 + q AS child_id FROM (SELECT {oracle.node('depth', 'px', 'py', L)} AS node_id FROM split) CROSS JOIN (SELECT unnest(range(0, 4)) AS q)"))


def _udtf_adjacent(s, d):
    sqlapi.register(s)
    t = tree(s, d, "move").leaves.select("leaf_id", "x0", "y0", "x1", "y1")
    return s.sql(f"SELECT l.leaf_id, count(*) AS cells FROM {{l}} l, LATERAL adjacent_cells(l.x0, l.y0, l.x1, l.y1, {1 << L}) c GROUP BY l.leaf_id", l=t)


_last = (1 << L) - 1
add("udtf_adjacent_cells", _udtf_adjacent, with_sql(oracle.tree("move", L, CAP), f"SELECT leaf_id, CAST((least(x1 + 1, {_last}) - greatest(x0 - 1, 0) + 1) * (least(y1 + 1, {_last}) - greatest(y0 - 1, 0) + 1) - (x1 - x0 + 1) * (y1 - y0 + 1) AS BIGINT) AS cells FROM leaf"))
