"""The registered workloads run over the whole test set: all probes, every size and every k, against brute force."""

import random

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from celldex.plans import catalog, workload
from celldex.sources.points import POINT_SETS, point_set

SEVEN = (1, 2, 4, 8, 16, 32, 64)


class FakeTree:
    @staticmethod
    def pinned():
        return None


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """1,100 events of 30 days, a few of them at one place."""
    random.seed(12)
    to = str(tmp_path_factory.mktemp("small"))
    rows = [(i, 1704067200 + i * 2356, i % 40, "view", (512.0 if i % 50 == 0 else random.random() ** 2 * 1023), "{}") for i in range(1100)]
    df = spark.createDataFrame(rows, "event_id long, s long, user_id long, event_type string, value double, props string")
    df.withColumn("ts", F.timestamp_seconds("s").cast("timestamp_ntz")).drop("s").coalesce(1).write.parquet(f"{to}/events.parquet")
    return to


@pytest.fixture(scope="module")
def brute(spark, small):
    space = POINT_SETS["time"].space(catalog.L)
    p = point_set(spark, small, "time")
    return space, [(r.obj_id, r.x, r.y) for r in p.collect()], [(r.q_id, r.qx, r.qy) for r in workload.probes(p, space).collect()]


def test_all_probes_all_sizes(spark, small, brute):
    space, points, probes = brute
    assert len(probes) == 1000
    want = set()
    for q, x, y in probes:
        for i, d in enumerate(SEVEN):
            w, h = d * space.cell_w, d * space.cell_h
            want |= {(q * 100 + i, o) for o, px, py in points if x <= px <= x + w and y <= py <= y + h}
    got = entry.queries()["range_objects_time"](spark, small).select("q_id", "obj_id").collect()
    assert len(got) == len(want) and {tuple(r) for r in got} == want


def test_every_k_of_all_probes(spark, small, monkeypatch):
    met = []

    def refine(probes, tree, points, k, *more, **named):
        met.append((probes.count(), k))
        return probes.select("q_id", F.lit(1).alias("rank"), F.col("src_id").alias("obj_id"), F.lit(0.0).alias("dist"))

    monkeypatch.setattr(catalog.knn, "refine", refine)
    monkeypatch.setattr(catalog, "tree", lambda *_: FakeTree)
    got = entry.queries()["knn_directory_time"](spark, small)
    assert met == [(1000, k) for k in SEVEN] and "k" in got.columns
    met.clear()
    monkeypatch.setattr(catalog.cost, "knn_costs", lambda p, answers, t, k: answers)
    entry.queries()["knn_costs_time"](spark, small)
    assert met == [(1000, k) for k in SEVEN]


def test_every_size_of_all_probes(spark, small, monkeypatch):
    monkeypatch.setattr(catalog.rangeq, "leaves_in_ranges", lambda ranges, tree, plan: ranges)
    monkeypatch.setattr(catalog, "tree", lambda *_: FakeTree)
    got = entry.queries()["range_leaves_frontier_move"](spark, small)
    assert {r.d: r["count"] for r in got.groupBy("d").count().collect()} == dict.fromkeys(SEVEN, 1000)


def test_directory_before_any_insert_reads_its_points(spark, small):
    got = entry.queries()["directory_initial"](spark, small)
    assert [x for x in got.inputFiles() if "events.parquet" in x]
    rows = got.collect()
    assert len(rows) == 4096 and {(r.node_id, r.epoch) for r in rows} == {(0, 0)}
    assert sum(r.to_come for r in rows) == point_set(spark, small, "move").count()
