import datetime as dt

from pyspark.sql import functions as F

from celldex.functions.space import Space
from celldex.operators import quadtree
from celldex.streaming import live

SPACE = Space(0.0, 0.0, 2592000.0, 1024.0, 6)


def write(spark, folder, part, rows):
    e = spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")
    e.coalesce(1).write.parquet(f"{folder}/part={part}")


def made(spark, tmp_path):
    day = dt.datetime(2024, 1, 2)
    rows = [(i, day + dt.timedelta(minutes=7 * i), i % 5, "view", float(i * 37 % 500), None) for i in range(120)]
    write(spark, tmp_path / "e", 0, rows[60:])
    write(spark, tmp_path / "e", 1, [*rows[:60], (900, None, 1, "view", 3.0, None), (901, day, 1, "view", None, None)])
    return rows, live.events(spark, f"{tmp_path}/e/*", 1)


def test_maintained_tree_equals_the_built_one(spark, tmp_path):
    rows, stream = made(spark, tmp_path)
    got = live.maintain(stream, SPACE, 4)
    again = quadtree.build(spark.createDataFrame([(r[0], (r[1] - dt.datetime(2024, 1, 1)).total_seconds(), r[4]) for r in rows], "obj_id long, x double, y double"), SPACE, 4)
    cols = ("leaf_id", "n")
    assert sorted(got.leaves.select(*cols).collect()) == sorted(again.leaves.select(*cols).collect())


def test_older_events_do_not_move_a_user(spark, tmp_path):
    rows, stream = made(spark, tmp_path)
    got = live.run(live.last_places(stream), "update", ["user_id"])
    assert sorted((r.user_id, r.obj_id) for r in got.collect()) == [(i, 115 + i) for i in range(5)]


def test_a_node_is_told_once(spark, tmp_path):
    _, stream = made(spark, tmp_path)
    got = live.run(live.overfull_nodes(stream, SPACE, 0, 30))
    assert [tuple(r) for r in got.collect()] == [(0, True)]


def test_unusable_rows_are_left_out(spark, tmp_path):
    rows, stream = made(spark, tmp_path)
    assert live.run(stream.select("obj_id")).agg(F.count("*")).first()[0] == len(rows)
