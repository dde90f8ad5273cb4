import pytest
from pyspark.sql import functions as F

from celldex.functions import sqlapi
from celldex.functions.space import Space
from celldex.index import CellIndex
from celldex.operators.joins import asof_join
from celldex.sources.points import clustered_points, points_from_rows

SPACE = Space(0.0, 0.0, 64.0, 64.0, 5)


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


@pytest.mark.parametrize("kind", ["quad", "kd", "grid"])
def test_index_agrees_with_brute_force(spark, kind, tmp_path):
    p = clustered_points(spark, 300, SPACE)
    i = CellIndex.build(p, SPACE, 4, kind)
    held = [(r.obj_id, r.x, r.y) for r in p.collect()]
    boxes = [(1, 0.0, 0.0, 64.0, 64.0), (2, 5.0, 7.5, 11.0, 20.25), (3, 70.0, 70.0, 5.0, 5.0), (4, 64.0, 64.0, 0.0, 0.0)]
    want = sorted((q, o) for q, qx, qy, w, h in boxes for o, x, y in held if qx <= x <= qx + w and qy <= y <= qy + h)
    ranges = spark.createDataFrame(boxes, "q_id long, qx double, qy double, qw double, qh double")
    assert rows(i.range(ranges), "q_id", "obj_id") == want
    assert rows(i.range_count(ranges), "q_id", "n") == sorted((q, sum(a == q for a, _ in want)) for q, *_ in boxes)
    probes = [(1, 0.0, 0.0), (2, 33.0, 20.0), (3, 80.0, -9.0)]
    near = sorted((q, n + 1, o) for q, x, y in probes for n, (_, o) in enumerate(sorted((((a - x) ** 2 + (b - y) ** 2) ** 0.5, o) for o, a, b in held)[:5]))
    assert rows(i.knn(spark.createDataFrame(probes, "q_id long, qx double, qy double"), 5), "q_id", "rank", "obj_id") == near
    assert i.locate(spark.createDataFrame(probes[:2], "q_id long, qx double, qy double")).count() == 2
    i.save(str(tmp_path / "i"), 2)
    assert rows(CellIndex.load(spark, str(tmp_path / "i")).range(ranges), "q_id", "obj_id") == want


def test_changes(spark):
    i = CellIndex.build(points_from_rows(spark, [(1, 1.0, 1.0), (2, 2.0, 2.0)]), SPACE, 1)
    i = i.insert(points_from_rows(spark, [(3, 1.0, 1.0)])).delete(points_from_rows(spark, [(2, 0.0, 0.0), (9, 0.0, 0.0)])).update(points_from_rows(spark, [(1, 60.0, 60.0)]))
    assert rows(i.points, "obj_id", "x") == [(1, 60.0), (3, 1.0)]
    assert i.leaves.agg(F.sum("n")).first()[0] == 2


def test_empty_index(spark):
    none = points_from_rows(spark, [])
    i = CellIndex.build(none, SPACE, 4)
    assert i.leaves.count() == 1 and i.knn(spark.createDataFrame([(1, 0.0, 0.0)], "q_id long, qx double, qy double"), 3).count() == 0


def test_asof_looks_back_over_buckets(spark):
    left = spark.createDataFrame([(1, 5), (2, 100), (3, 101), (4, 250), (5, 0)], "i int, t int")
    right = spark.createDataFrame([(4, "a"), (101, "b")], "t int, v string")
    assert rows(asof_join(left, right, "t", "v", width=10), "i", "v") == [(1, "a"), (2, "a"), (3, "b"), (4, "b"), (5, None)]


def test_sql_functions(spark):
    sqlapi.register(spark)
    assert spark.sql("SELECT interleaved(5, 3), axis_cell(9.99D, 0D, 2.5D, 4), least_gap(0D, 0D, 3D, 4D, 5D, 6D)").first()[:] == (27, 3, 5.0)
    assert spark.sql("SELECT * FROM adjacent_cells(0, 0, 0, 0, 4)").count() == 3
