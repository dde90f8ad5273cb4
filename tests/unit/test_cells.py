import random

from pyspark.sql import functions as F

from celldex.functions import cells as C
from celldex.functions.space import Space, cell_index


def test_worked_index(spark):
    a = Space.from_cell_size(20, 15, 15, 10, 3)
    b = Space.from_cell_size(20, 15, 10, 10, 3)
    df = spark.createDataFrame([(53.0, 27.0, 64.0, 92.0)], "ax double, ay double, bx double, by double")
    r = df.select(*cell_index(F.col("ax"), F.col("ay"), a), *cell_index(F.col("bx"), F.col("by"), b)).first()
    assert tuple(r) == (2, 1, 4, 7)
    earth = Space(-180, -90, 180, 90, 10)
    assert (earth.cell_w, earth.cell_h) == (0.3515625, 0.17578125)


def test_codes_nodes_and_labels(spark):
    random.seed(1)
    rows = [(random.randrange(1 << 20), random.randrange(1 << 20)) for _ in range(300)] + [(0, 0), ((1 << 24) - 1, (1 << 24) - 1)]
    df = spark.createDataFrame(rows, "ix int, iy int").withColumn("z", C.zcode(F.col("ix"), F.col("iy")))
    x, y = C.unzcode(F.col("z"))
    for r in df.select("ix", "iy", "z", x.alias("x"), y.alias("y")).collect():
        assert (r.x, r.y) == (r.ix, r.iy)
        assert r.z == sum((r.ix >> b & 1) << (2 * b) | (r.iy >> b & 1) << (2 * b + 1) for b in range(24))
    nodes = spark.range(0, 2000).select(F.col("id").alias("n"), C.depth_of(F.col("id")).alias("d"), C.parent_id(F.col("id")).alias("p")).collect()
    for r in nodes:
        assert (4**r.d - 1) // 3 <= r.n < (4 ** (r.d + 1) - 1) // 3
        assert r.p == (None if r.n == 0 else (r.n - 1) // 4)
    # cell (5, 5) of 8 x 8 is leaf 202; cell (4, 7) lies in leaf 23
    df = spark.createDataFrame([(5, 5, 3), (4, 7, 2)], "ix int, iy int, d int")
    label = C.path_label(F.col("d"), C.prefix_at(C.zcode(F.col("ix"), F.col("iy")), F.col("d"), 3))
    got = df.select(label.alias("l")).select("l", *C.parse_path(F.col("l"))).collect()
    assert [r[0] for r in got] == ["202", "23"] and [r[1] for r in got] == [3, 2]


def test_status(spark):
    from celldex.operators.directory import status

    df = spark.createDataFrame([(True, False), (False, True), (False, False), (True, True)], "a boolean, b boolean")
    assert [r[0] for r in df.select(status(F.col("a"), F.col("b"))).collect()] == ["leaf", "merged", "divided", "illegal"]


def test_customers_beyond_the_space(spark, tmp_path):
    """Keys above the last column count in it, as in SQL, which clamps."""
    import duckdb

    import __spark_entry__ as entry

    rows = [(i, 1, "BUILDING", float(b)) for i, b in ((1, 0.0), (16384, 5.5), (16385, -1024.0), (90000, 9999.99), (90001, -999.99))]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_mktsegment string, c_acctbal double").coalesce(1).write.parquet(f"{tmp_path}/customer.parquet")
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW customer AS SELECT * FROM '{tmp_path}/customer.parquet/*.parquet'")
        for name in ("cell_index_cust", "cell_box", "quadtree_leaves_cust"):
            want = set(db.execute(entry.oracle_sql()[name]).fetchall())
            assert want and {tuple(r) for r in entry.queries()[name](spark, str(tmp_path)).collect()} == want, name


def test_tables_are_constants(spark, monkeypatch):
    """A table of 256 entries, and the bounds of runs, are one constant each, not a call and a node an entry."""
    from pyspark.sql.functions import builtin

    from celldex.functions.cells import unzcode, zcode
    from celldex.functions.ordering import numbered

    calls, real = [], builtin._invoke_function
    monkeypatch.setattr(builtin, "_invoke_function", lambda *a: calls.append(a[0]) or real(*a))
    df = spark.createDataFrame([(0, 0), (1, 0), (0, 1), (1023, 514), (None, 3), (65535, 65535)], "x int, y int").withColumn("z", zcode(F.col("x"), F.col("y")))
    got = df.select("x", "y", *unzcode(F.col("z"))).collect()
    assert len(calls) < 300
    assert all((a, b) == (x, y) for x, y, a, b in got if x is not None)
    keys = spark.createDataFrame([(None,), *((v % 61 - 30.5,) for v in range(400)), (float("nan"),)], "a double").withColumn("b", F.monotonically_increasing_id())
    plan = (got := numbered(keys, "nth", "a", "b"))._jdf.queryExecution().analyzed().toString()
    assert plan.count("CASE WHEN") < 8
    place = {r.b: r.nth for r in got.collect()}
    rows = sorted(keys.collect(), key=lambda r: (r.a is not None, r.a is not None and r.a != r.a, r.a or 0.0, r.b))
    assert [place[r.b] for r in rows] == list(range(1, 403))


def test_even_keys_are_numbered_without_quantiles(spark, monkeypatch):
    """Evenly spread keys take one product a row to their run; a run of its own for each task needs no window."""
    from celldex.functions import ordering

    real, jobs = ordering._run, []
    monkeypatch.setattr(ordering, "_run", lambda *a: jobs.append(1) or real(*a))
    even = [(v * 7 % 1000,) for v in range(2000)]
    for keys, quantiles in ((even, False), ([*even, (10**12,), (None,), (None,)], True), ([(5,)] * 9, False), ([(None,)] * 3, True), ([], True)):
        df = spark.createDataFrame(keys, "a long").withColumn("b", F.monotonically_increasing_id()).localCheckpoint()
        rows = sorted(df.collect(), key=lambda r: (r.a is not None, r.a or 0, r.b))
        for at_once in (False, True):
            jobs.clear()
            got = ordering.numbered(df, "nth", "a", "b", at_once=at_once)
            assert bool(jobs) == quantiles
            plan = got._jdf.queryExecution().analyzed().toString()
            assert ("Window" not in plan) == at_once and (quantiles or "lambda" not in plan)
            assert [(r.a, r.b) for r in got.orderBy("nth").collect()] == [tuple(r) for r in rows]
            assert [r.nth for r in got.orderBy("nth").collect()] == list(range(1, len(rows) + 1))
