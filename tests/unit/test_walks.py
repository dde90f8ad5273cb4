"""The walks as such: the printed k-NN trace, sweeps over random partitions, all plans against brute force."""

import random

from pyspark.sql import functions as F

from celldex.functions.space import Space
from celldex.operators import directory, grid, kernels, knn, quadtree, rangeq
from celldex.sources.points import points_from_rows

LEAVES = {"I": 0.0, "A": 1.0, "H": 5.0, "E": 15.0, "D": 15.03, "C": 18.6, "F": 19.0, "G": 19.65, "B": 25.81}
OBJECTS = {"I": [(14.1, "o2")], "A": [(4.12, "o3")], "C": [(27.2, "o1")], "D": [(25.49, "o4")], "E": [(25.63, "o5")]}
AROUND = {"I": "GFEDAH", "A": "IHEDCB", "H": "IAGF"}


def test_outward_trace():
    trace = []
    got, opened = kernels.outward("I", LEAVES.get, lambda x: list(AROUND.get(x, "")), lambda x: OBJECTS.get(x, []), 2, "distance", trace)
    assert [o for _, o in got] == ["o3", "o2"] and opened == ["I", "A", "H"]
    assert [h for h, _ in trace] == ["I", "A", "o3", "H", "o2"]
    assert trace[0][1] == ["A", "H", "o2", "E", "D", "F", "G"]
    assert trace[1][1] == ["o3", "H", "H", "o2", "E", "E", "D", "D", "C", "F", "G", "B"]
    got, _ = kernels.outward("I", LEAVES.get, lambda x: list(AROUND.get(x, "")), lambda x: OBJECTS.get(x, []), 2)
    assert [o for _, o in got] == ["o3", "o2"]


def test_distance_walk_ends_among_equal_leaves():
    """Two leaves at one distance, as around a probe in a corner, are opened once each."""
    calls, leaves, held = [], {"A": 0.0, "B": 8.0, "C": 8.0}, {"B": [(8.5, "b")], "C": [(9.0, "c")]}

    def around(leaf):
        calls.append(leaf)
        assert len(calls) < 50
        return [x for x in leaves if x != leaf]

    for visited in ("distance", "set"):
        got, opened = kernels.outward("A", leaves.get, around, lambda x: held.get(x, []), 2, visited)
        assert got == [(8.5, "b"), (9.0, "c")] and opened == ["A", "B", "C"]


def test_sweep_meets_every_leaf():
    random.seed(4)
    for _ in range(300):
        side, leaf = 16, {}
        parts = [(0, 0, 15, 15)]
        for _ in range(random.randrange(30)):
            x0, y0, x1, y1 = parts.pop(random.randrange(len(parts)))
            if random.random() < 0.5 and x1 > x0:
                c = random.randrange(x0, x1)
                parts += [(x0, y0, c, y1), (c + 1, y0, x1, y1)]
            elif y1 > y0:
                c = random.randrange(y0, y1)
                parts += [(x0, y0, x1, c), (x0, c + 1, x1, y1)]
            else:
                parts.append((x0, y0, x1, y1))
        for i, (x0, y0, x1, y1) in enumerate(parts):
            for x in range(x0, x1 + 1):
                for y in range(y0, y1 + 1):
                    leaf[x, y] = (i, x0, y0, x1, y1)
        a, b = sorted(random.randrange(side) for _ in range(2)), sorted(random.randrange(side) for _ in range(2))
        found, _, _ = kernels.sweep(lambda x, y: leaf[x, y], (a[0], b[0], a[1], b[1]))
        names = [k for k, _, _ in found]
        assert len(names) == len(set(names))
        assert set(names) == {leaf[x, y][0] for x in range(a[0], a[1] + 1) for y in range(b[0], b[1] + 1)}


def _setup(spark):
    random.seed(9)
    space = Space(0, 0, 64, 64, 3)
    rows = [(i, random.random() ** 3 * 64, random.random() * 64) for i in range(400)] + [(400, 64.0, 64.0), (401, 0.0, 0.0)]
    p = points_from_rows(spark, rows).cache()
    return space, rows, p, quadtree.build(p, space, 5).pinned()


def test_all_plans_agree(spark):
    space, rows, p, t = _setup(spark)
    leaves = t.leaves.collect()
    assert sum(r.n for r in leaves) == len(rows)
    assert sum((r.x1 - r.x0 + 1) * (r.y1 - r.y0 + 1) for r in leaves) == space.cells
    assert t.nodes.where("NOT is_leaf").count() * 3 + 1 == len(leaves)
    assert all(r.n <= 5 or r.depth == 3 for r in leaves)
    rng = [(1, 3.0, 3.0, 9.0, 10.0), (2, -5.0, 60.0, 100.0, 9.0), (3, 70.0, 70.0, 1.0, 1.0), (4, 0.0, 0.0, 64.0, 64.0)]
    r = spark.createDataFrame(rng, "q_id long, qx double, qy double, qw double, qh double")
    want = {(q, i) for q, a, b, w, h in rng for i, x, y in rows if a <= x <= a + w and b <= y <= b + h}
    sets = {plan: set(map(tuple, rangeq.leaves_in_ranges(r, t, plan).select("q_id", "leaf_id", "covered").collect())) for plan in ("cells", "kernel", "tree")}
    assert sets["cells"] == sets["kernel"] == sets["tree"]
    walked = rangeq.leaves_in_ranges(r.where("q_id = 1"), t, "frontier").select("q_id", "leaf_id", "covered").collect()
    assert set(map(tuple, walked)) == {x for x in sets["cells"] if x[0] == 1}
    assert {(x.q_id, x.obj_id) for x in rangeq.search(r, t, p).collect()} == want
    assert {(x.q_id, x.obj_id) for x in grid.range_search(r, grid.build(p, space), space).collect()} == want
    assert {x.q_id: x.n for x in rangeq.count(r, t, p).collect()} == {q: sum(k == q for k, _ in want) for q, *_ in rng}
    q = [(1, 1.0, 5.0), (2, 64.0, 64.0), (3, -9.0, 80.0), (4, 32.0, 32.0)]
    probes = spark.createDataFrame(q, "q_id long, qx double, qy double")
    for k in (7,):
        best = {(i, n + 1, o) for i, qx, qy in q for n, (_, o) in enumerate(sorted((((x - qx) ** 2 + (y - qy) ** 2) ** 0.5, o) for o, x, y in rows)[:k])}
        assert {tuple(x)[:3] for x in knn.refine(probes, t, p, k).collect()} == best
        for method in ("outward", "top_down", "rings"):
            assert {tuple(x)[:3] for x in kernels.knn_walk(probes, t, p, k, method).collect()} == best
    same = [set(map(tuple, f.select("q_id", "leaf_id").collect())) for f in (quadtree.locate(probes, t), quadtree.locate(probes, t, "levels"), directory.locate(probes, directory.eager(t), space), directory.locate_intervals(probes, t))]
    assert same[0] == same[1] == same[2] == same[3] and len(same[0]) == 4


def test_replay_equals_one_by_one(spark):
    from celldex.operators import replay
    from celldex.operators.kernels import interleave

    space, rows, p, _ = _setup(spark)
    got = {r.seq: r for r in replay.replay(p, space, 5).collect()}
    count, split, last = {}, set(), {}
    for i, x, y in rows:
        z = interleave(min(int(x / 8), 7), min(int(y / 8), 7))
        chain = [(d, z >> (2 * (3 - d))) for d in range(4)]
        depth = next(d for d in range(4) if chain[d] not in split)
        new = 0
        for c in chain:
            count[c] = count.get(c, 0) + 1
            if count[c] > 5 and c[0] < 3 and c not in split:
                split.add(c)
                new += 1
        assert (got[i].depth_at_access, got[i].splits_triggered, got[i].dql_hops) == (depth, new, depth - last.get(z, 0)), i
        last[z] = depth
    assert F is not None


def test_walks_collect_no_table(spark, monkeypatch):
    """Each probe is given its surroundings, once for all k: leaves and points are not gathered on the driver."""
    space, rows, p, t = _setup(spark)
    monkeypatch.setattr(kernels, "gather_leaves", lambda *_: 1 / 0)
    q = [(1, 1.0, 5.0), (2, 64.0, 64.0), (3, -9.0, 80.0)]
    probes = spark.createDataFrame(q, "q_id long, qx double, qy double")
    want = {(k, i, n + 1, o) for k in (1, 9) for i, qx, qy in q for n, (_, o) in enumerate(sorted((((x - qx) ** 2 + (y - qy) ** 2) ** 0.5, o) for o, x, y in rows)[:k])}
    for method in ("outward", "top_down", "rings"):
        assert {(r.k, r.q_id, r.rank, r.obj_id) for r in kernels.knn_walk(probes, t, p, (1, 9), method).collect()} == want


def test_distance_walk_collects_no_table(spark, monkeypatch):
    """The walk with the distance test has no limit of points either: its answers are those of brute force, for all k at once."""
    space, rows, p, t = _setup(spark)
    monkeypatch.setattr(type(p), "toPandas", lambda *_: 1 / 0)
    q = [(1, 1.0, 5.0), (2, 64.0, 64.0), (3, -9.0, 80.0)]
    probes = spark.createDataFrame(q, "q_id long, qx double, qy double")
    want = {(k, i, n + 1, o) for k in (1, 9) for i, qx, qy in q for n, (_, o) in enumerate(sorted((((x - qx) ** 2 + (y - qy) ** 2) ** 0.5, o) for o, x, y in rows)[:k])}
    assert {(r.k, r.q_id, r.rank, r.obj_id) for r in kernels.knn_walk(probes, t, p, (1, 9), visited="distance").collect()} == want


def test_shared_parts_are_made_once(spark):
    """Arrivals and leaves met are written and read again; the cells of ranges are not broadcast."""
    from celldex.operators import replay

    space, _, p, t = _setup(spark)
    r = spark.createDataFrame([(1, 3.0, 3.0, 9.0, 10.0)], "q_id long, qx double, qy double, qw double, qh double")
    for made in (replay.replay(p, space, 5), rangeq.search(r, t, p), rangeq.count(r, t, p)):
        assert [f for f in made.inputFiles() if "/kept-" in f]
    plan = grid.range_search(r, grid.build(p, space), space)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_numbering_goes_where_nobody_reads_it(spark):
    from celldex.functions.ordering import numbered

    df = spark.range(500).selectExpr("id * 37 % 101 AS a", "id AS b")
    got = numbered(df, "nth", "a", "b")
    rows = sorted((r.a, r.b) for r in df.collect())
    assert {(r.a, r.b): r.nth for r in got.collect()} == {x: i + 1 for i, x in enumerate(rows)}
    plan = got.select("a")._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and "Join" not in plan


def test_cells_are_sent_to_the_points(spark):
    """Points find their leaf without a shuffle by cell, whatever Spark thinks of the cells' size; ranges are dealt to tasks."""
    from celldex.plans import catalog

    space, _, p, t = _setup(spark)
    r = spark.createDataFrame([(1, 3.0, 3.0, 9.0, 10.0)], "q_id long, qx double, qy double, qw double, qh double")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = rangeq.search(r, t, p)._jdf.queryExecution().executedPlan().toString()
        assert "BroadcastHashJoin [z#" in plan and "SortMergeJoin [z#" not in plan
        points = spark.range(300).selectExpr("id AS obj_id", "cast(id % 100 AS double) AS x", "cast(id % 90 AS double) AS y")
        assert len([f for f in catalog.ranges_of(points, "move", 20).inputFiles() if f.endswith(".parquet")]) > 1
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_local_times_are_those_of_the_file(spark, tmp_path):
    """A ship date's place does not hang on the session's time zone, and needs no calendar."""
    from celldex.sources.points import point_set

    spark.sql("SELECT 1L AS l_orderkey, 1 AS l_linenumber, 2L AS l_partkey, 3L AS l_suppkey, 5.0D AS l_extendedprice, TIMESTAMP_NTZ'1995-07-02 00:00:00' AS l_shipdate").write.parquet(str(tmp_path / "lineitem.parquet"))
    zone = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        got = point_set(spark, str(tmp_path), "ship")
        assert [tuple(r) for r in got.collect()] == [(1, 5.0, 182.0)]
        assert "cast(l_shipdate" not in got._jdf.queryExecution().optimizedPlan().toString()
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)


def test_all_points_where_there_are_fewer_than_k(spark):
    """With fewer points than k no distance bounds the search: it meets every leaf, however far."""
    space = Space(0, 0, 64, 64, 3)
    rows = [(i, 1.0 + 9 * (i % 5), 1.0 + 9 * (i // 5)) for i in range(20)]
    p = points_from_rows(spark, rows).cache()
    t = quadtree.build(p, space, 2).pinned()
    probes = spark.createDataFrame([(1, 63.0, 63.0), (2, 1.0, 1.0)], "q_id long, qx double, qy double")
    want = {(q, i) for q in (1, 2) for i, _, _ in rows}
    assert {(r.q_id, r.obj_id) for r in knn.refine(probes, t, p, 30).collect()} == want
    assert {(r.q_id, r.obj_id) for r in kernels.knn_walk(probes, t, p, 30, "rings").collect()} == want


def test_surroundings_have_small_plans(spark):
    """Probes are planned once for their bounds; the nodes around them, many for each probe, are not broadcast."""
    from dataclasses import replace

    from celldex.operators.kept import kept

    _, _, _, t = _setup(spark)
    probes = spark.range(3).selectExpr("id AS q_id", "id * 20.0D AS qx", "id * 20.0D AS qy")
    limit = knn.bounds(probes, t, 5)
    plan = limit._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Range (") == 1 and "BroadcastHashJoin" not in plan
    plan = knn.near_leaves(kept(limit), replace(t, leaves=kept(t.leaves)))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("SortMergeJoin") == 2 and "BroadcastHashJoin" not in plan
    counts = kept(quadtree.level_counts(t.cells, 3))
    made = quadtree.from_cells(t.cells, t.space, 5, counts=counts)
    assert set(counts.inputFiles()) <= set(knn.bounds(probes, made, 5).inputFiles())
    assert set(map(tuple, made.leaves.collect())) == set(map(tuple, t.leaves.collect()))
