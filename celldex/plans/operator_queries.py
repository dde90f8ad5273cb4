"""Relational operators around the index: scans, joins, aggregates, windows, sets, functions, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from celldex.functions.cells import parent_id, path_label, prefix_at
from celldex.functions.ordering import hash_order
from celldex.functions.space import with_cells
from celldex.operators import directory as D
from celldex.operators import joins, quadtree
from celldex.operators.grid import range_cells
from celldex.plans import oracle
from celldex.plans.catalog import CAP, N_PROBES, L, _label_sql, add, add_probed, probe_rows, pts, space, tree, with_sql
from celldex.plans.workload import ranges
from celldex.sources.points import table

COARSE = 5


def leafed(s: SparkSession, d: str, n: str) -> DataFrame:
    """Points with their payload and leaf."""
    return quadtree.assign(pts(s, d, n, True), tree(s, d, n))


def loc(n: str, *more: str) -> str:
    ctes = [oracle.tree(n, L, CAP), f"loc AS (SELECT p.*, l.leaf_id, l.depth AS leaf_depth, {oracle.code('p.ix', 'p.iy', L)} AS z FROM cell p JOIN leaf l ON {oracle.HOLDS})"]
    return with_sql(*ctes, *more)


def leaves_sql(n: str, *more: str) -> str:
    return with_sql(oracle.tree(n, L, CAP), *more)


def r6(c: Column) -> Column:
    return F.round(c, 6)


# ---------------------------------------------------------------- scans, projections, predicates

add("op_scan_prune", lambda s, d: table(s, d, "lineitem", "l_orderkey", "l_linenumber", "l_extendedprice").where("l_extendedprice BETWEEN 10000 AND 20000"),
    "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem WHERE l_extendedprice BETWEEN 10000 AND 20000")


def _unplaced(s, d):
    e = table(s, d, "events", "event_id", "user_id", "value").withColumn("nxt", F.expr("lead(value) OVER (PARTITION BY user_id ORDER BY event_id)"))
    ok = F.col("value").isNotNull() & F.col("nxt").isNotNull() & ~F.isnan("value")
    return e.agg(F.count("*").alias("n"), F.count_if(~ok).alias("dropped"))


add("op_null_coordinate_filter", _unplaced, "SELECT count(*) AS n, count(*) FILTER (value IS NULL OR nxt IS NULL) AS dropped FROM (SELECT value, lead(value) OVER (PARTITION BY user_id ORDER BY event_id) AS nxt FROM events)")
_size = "CASE WHEN x < 100000 THEN 'small' WHEN x < 300000 THEN 'medium' ELSE 'large' END"
add("op_project_case", lambda s, d: with_cells(pts(s, d, "order"), space("order")).select("obj_id", "ix", "iy", F.expr(_size).alias("size_class")),
    with_sql(oracle.cells("order", L), f"SELECT obj_id, CAST(ix AS INTEGER) AS ix, CAST(iy AS INTEGER) AS iy, {_size} AS size_class FROM cell"))
_pred = "event_type IN ('view', 'click') AND props LIKE '%1%' AND value BETWEEN 50 AND 300 AND user_id IS NOT NULL"
add("op_predicates", lambda s, d: table(s, d, "events", "event_id", "event_type", "value", "props", "user_id").where(_pred).select("event_id", "event_type", "value"), f"SELECT event_id, event_type, value FROM events WHERE {_pred}")

# ---------------------------------------------------------------- joins


def _probe_directory(s, d):
    t = tree(s, d, "move")
    few = quadtree.probe_cells(probe_rows(s, d, "move"), space("move"))  # at most MAX_PROBES rows
    return D.eager(t).select("z", F.col("node_id").alias("leaf_id")).join(F.broadcast(few), "z").select("q_id", "leaf_id")


add("op_join_inner_broadcast", _probe_directory, with_sql(oracle.tree("move", L, CAP), oracle.probes("move", L, 1000), f"SELECT p.q_id, l.leaf_id FROM probe p JOIN leaf l ON {oracle.HOLDS}"))


def _hinted(how: str):
    def run(s, d):
        t = tree(s, d, "time")
        return quadtree.assign(pts(s, d, "time"), t).select("obj_id", "leaf_id").join(t.leaves.select("leaf_id", "depth", "n").hint(how), "leaf_id").select("obj_id", "leaf_id", "depth", "n")

    return run


for _key, _how in (("op_join_sortmerge", "merge"), ("op_join_shuffled_hash", "shuffle_hash")):
    add(_key, _hinted(_how), with_sql(oracle.tree("time", L, CAP), f"SELECT p.obj_id, l.leaf_id, CAST(l.depth AS INTEGER) AS depth, l.n FROM cell p JOIN leaf l ON {oracle.HOLDS}"))


def _outer(how: str):
    def run(s, d):
        a = tree(s, d, "move").leaves.select("leaf_id", F.col("n").alias("n_move"))
        return a.join(tree(s, d, "time").leaves.select("leaf_id", F.col("n").alias("n_time")), "leaf_id", how)

    return run


for _how in ("left", "right", "full"):
    add(f"op_join_{_how}", _outer(_how), with_sql(
        oracle.tree("move", L, CAP), oracle.cells("time", L).replace("pts AS", "pts_t AS").replace("cell AS", "cell_t AS").replace("FROM pts)", "FROM pts_t)"), oracle.tree("time", L, CAP, cte="_t", of="cell_t"),
        f"SELECT leaf_id, a.n AS n_move, b.n AS n_time FROM leaf a {_how} JOIN leaf_t b USING (leaf_id)"))

_in_box = "x BETWEEN 0 AND 20 AND y BETWEEN 0 AND 20"
for _key, _how, _sql in (("op_join_semi", "left_semi", "SEMI"), ("op_join_anti", "left_anti", "ANTI")):
    add(_key, lambda s, d, how=_how: table(s, d, "events", "user_id").distinct().join(pts(s, d, "move", True).where(_in_box), "user_id", how),
        with_sql(oracle.cells("move", L), f"SELECT user_id FROM (SELECT DISTINCT user_id FROM events) {_sql} JOIN (SELECT user_id FROM cell WHERE {_in_box}) USING (user_id)"))


def _theta(s, d):
    boxes = range_cells(ranges(probe_rows(s, d, "move", 25), space("move"), (8,)), space("move"))
    few = F.broadcast(boxes.select("q_id", "cx0", "cy0", "cx1", "cy1"))  # 25 rows
    return tree(s, d, "move").leaves.join(few, F.expr("x0 <= cx1 AND x1 >= cx0 AND y0 <= cy1 AND y1 >= cy0")).select("q_id", "leaf_id")


add("op_join_cross_theta", _theta, with_sql(oracle.tree("move", L, CAP), oracle.probes("move", L, 25), oracle.ranges("move", L, (8,)), f"SELECT r.q_id, l.leaf_id FROM box r JOIN leaf l ON {oracle.OVERLAP}"))


def _interval(s, d):
    held = D.intervals(tree(s, d, "move")).select("z_lo", "z_hi", "leaf_id")
    return joins.interval_join(with_cells(pts(s, d, "move"), space("move")).select("obj_id", "z"), held, "z", "z_lo", "z_hi", 4096).select("obj_id", "leaf_id")


add("op_join_interval", _interval, loc("move", "SELECT obj_id, leaf_id FROM loc"))


def _asof(s, d):
    held = D.intervals(tree(s, d, "move")).select(F.col("z_lo").alias("z"), "leaf_id")
    return joins.asof_join(with_cells(pts(s, d, "move"), space("move")).select("obj_id", "z"), held, "z", "leaf_id", width=4096).select("obj_id", "leaf_id")


add("op_join_asof", _asof, loc("move", "SELECT obj_id, leaf_id FROM loc"))


def _star(s, d):
    p = pts(s, d, "ship", True).where("x BETWEEN 20000 AND 40000 AND y BETWEEN 500 AND 900")
    j = p.join(table(s, d, "part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).join(table(s, d, "supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    j = j.join(table(s, d, "nation", "n_nationkey", "n_name", "n_regionkey"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(s, d, "region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "n_name", "p_brand").agg(F.count("*").alias("n"), r6(F.sum("x")).alias("total"))


add("op_join_star", _star, with_sql(oracle.cells("ship", L), """SELECT r_name, n_name, p_brand, count(*) AS n, round(sum(x), 6) AS total FROM cell JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey
  JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE x BETWEEN 20000 AND 40000 AND y BETWEEN 500 AND 900 GROUP BY ALL"""))


def _lateral(s, d):
    coarse = prefix_at(F.col("z"), COARSE, L)
    p = quadtree.probe_cells(probe_rows(s, d, "move"), space("move")).select("q_id", coarse.alias("c"))
    o = with_cells(pts(s, d, "move"), space("move")).select("x", coarse.alias("oc"))
    near = o.where(F.col("oc") == F.col("c").outer()).select(F.count("x").alias("n"), F.max("x").alias("max_x"))
    return p.lateralJoin(near).select("q_id", "n", "max_x")


_cc = f"{{0}}.ix >> {L - COARSE} = {{1}}.ix >> {L - COARSE} AND {{0}}.iy >> {L - COARSE} = {{1}}.iy >> {L - COARSE}".format("p", "c")
add("op_join_lateral", _lateral, with_sql(oracle.cells("move", L), oracle.probes("move", L, 1000), f"SELECT p.q_id, count(c.x) AS n, max(c.x) AS max_x FROM probe p LEFT JOIN cell c ON {_cc} GROUP BY p.q_id"))

# ---------------------------------------------------------------- aggregates

add("op_agg_leaf", lambda s, d: leafed(s, d, "time").groupBy("leaf_id").agg(F.count("*").alias("n"), r6(F.sum("y")).alias("sum_y"), r6(F.avg("y")).alias("avg_y"), F.min("y").alias("min_y"), F.max("y").alias("max_y"), F.round(F.stddev_samp("y"), 4).alias("sd_y")),
    loc("time", "SELECT leaf_id, count(*) AS n, round(sum(y), 6) AS sum_y, round(avg(y), 6) AS avg_y, min(y) AS min_y, max(y) AS max_y, round(stddev_samp(y), 4) AS sd_y FROM loc GROUP BY leaf_id"))
add("op_agg_distinct", lambda s, d: leafed(s, d, "time").groupBy("leaf_id").agg(F.count_distinct("user_id").alias("users")), loc("time", "SELECT leaf_id, count(DISTINCT user_id) AS users FROM loc GROUP BY leaf_id"))
add("op_agg_approx_distinct", lambda s, d: leafed(s, d, "time").groupBy(prefix_at(F.col("z"), 2, L).alias("node")).agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.count_distinct("user_id").alias("exact")))
add("op_agg_percentile", lambda s, d: leafed(s, d, "time").groupBy("leaf_id").agg(r6(F.percentile("y", 0.5)).alias("median_y")), loc("time", "SELECT leaf_id, round(quantile_cont(y, 0.5), 6) AS median_y FROM loc GROUP BY leaf_id"))
add("op_agg_max_by", lambda s, d: leafed(s, d, "time").groupBy("leaf_id").agg(F.max(F.struct("y", "obj_id"))["obj_id"].alias("obj_id")), loc("time", "SELECT leaf_id, arg_max(obj_id, (y, obj_id)) AS obj_id FROM loc GROUP BY leaf_id"))
add("op_agg_filter", lambda s, d: leafed(s, d, "time").groupBy("leaf_id").agg(F.expr("count(*) FILTER (WHERE event_type = 'view')").alias("views"), F.expr("count(*) FILTER (WHERE event_type = 'error')").alias("errors")),
    loc("time", "SELECT leaf_id, count(*) FILTER (event_type = 'view') AS views, count(*) FILTER (event_type = 'error') AS errors FROM loc GROUP BY leaf_id"))


def _digits(df: DataFrame) -> DataFrame:
    return df.select(*(prefix_at(F.col("z"), i, L).bitwiseAND(F.lit(3)).alias(f"q{i}") for i in (1, 2, 3)))


def _digit_sql(i: int) -> str:
    return f"((ix >> {L - i}) & 1) + 2 * ((iy >> {L - i}) & 1) AS q{i}"


_q = ", ".join(_digit_sql(i) for i in (1, 2, 3))
add("op_rollup_quadrants", lambda s, d: _digits(with_cells(pts(s, d, "move"), space("move"))).rollup("q1", "q2", "q3").agg(F.count("*").alias("n"), F.grouping_id().alias("gid")),
    with_sql(oracle.cells("move", L), f"SELECT q1, q2, q3, count(*) AS n, CAST(grouping_id(q1, q2, q3) AS BIGINT) AS gid FROM (SELECT {_q} FROM cell) GROUP BY ROLLUP (q1, q2, q3)"))
add("op_cube", lambda s, d: leafed(s, d, "time").cube("event_type", "leaf_depth").agg(F.count("*").alias("n")).withColumn("leaf_depth", F.col("leaf_depth").cast("long")), loc("time", "SELECT event_type, leaf_depth, count(*) AS n FROM loc GROUP BY CUBE (event_type, leaf_depth)"))
add("op_grouping_sets", lambda s, d: tree(s, d, "time").nodes.groupingSets([["depth"], ["depth", "is_leaf"], []], "depth", "is_leaf").agg(F.count("*").alias("nodes"), F.grouping_id().alias("gid")),
    leaves_sql("time", "SELECT CAST(depth AS INTEGER) AS depth, is_leaf, count(*) AS nodes, CAST(grouping_id(depth, is_leaf) AS BIGINT) AS gid FROM (SELECT depth, FALSE AS is_leaf FROM split UNION ALL SELECT depth, TRUE FROM leaf) GROUP BY GROUPING SETS ((depth), (depth, is_leaf), ())"))
add("op_having", lambda s, d: leafed(s, d, "time").groupBy("leaf_id").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users")).where("n >= 6 AND users >= 6"), loc("time", "SELECT leaf_id, count(*) AS n, count(DISTINCT user_id) AS users FROM loc GROUP BY leaf_id HAVING count(*) >= 6 AND count(DISTINCT user_id) >= 6"))
TYPES = ("click", "error", "purchase", "signup", "view")


def _pivoted(s, d):
    return leafed(s, d, "time").groupBy("leaf_depth").pivot("event_type", list(TYPES)).agg(F.count("obj_id")).na.fill(0)


_piv = ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in TYPES)
add("op_pivot", _pivoted, loc("time", f"SELECT CAST(leaf_depth AS INTEGER) AS leaf_depth, {_piv} FROM loc GROUP BY leaf_depth"))
add("op_unpivot", lambda s, d: _pivoted(s, d).unpivot("leaf_depth", list(TYPES), "event_type", "n").where("n > 0"), loc("time", "SELECT CAST(leaf_depth AS INTEGER) AS leaf_depth, event_type, count(*) AS n FROM loc GROUP BY ALL"))

# ---------------------------------------------------------------- windows, sorts


def _ranks(s, d):
    w = Window.partitionBy("depth").orderBy(F.desc("n"), "leaf_id")
    tied = Window.partitionBy("depth").orderBy(F.desc("n"))
    return tree(s, d, "move").leaves.select("leaf_id", F.row_number().over(w).alias("rn"), F.rank().over(tied).alias("rk"), F.dense_rank().over(tied).alias("dr"), F.ntile(4).over(w).alias("quarter"), r6(F.percent_rank().over(tied)).alias("pr"), r6(F.cume_dist().over(tied)).alias("cd"))


_w, _tied = "OVER (PARTITION BY depth ORDER BY n DESC, leaf_id)", "OVER (PARTITION BY depth ORDER BY n DESC)"
add("op_win_rank", _ranks, leaves_sql("move", f"SELECT leaf_id, CAST(row_number() {_w} AS INTEGER) AS rn, CAST(rank() {_tied} AS INTEGER) AS rk, CAST(dense_rank() {_tied} AS INTEGER) AS dr, CAST(ntile(4) {_w} AS INTEGER) AS quarter, round(percent_rank() {_tied}, 6) AS pr, round(cume_dist() {_tied}, 6) AS cd FROM leaf"))


def _steps(s, d):
    w = Window.partitionBy("user_id").orderBy("obj_id")
    p = pts(s, d, "move", True)
    step = F.sqrt(F.pow(F.col("x") - F.lag("x").over(w), 2) + F.pow(F.col("y") - F.lag("y").over(w), 2))
    return p.select("obj_id", r6(step).alias("step"), F.lead("obj_id").over(w).alias("next_id"))


_uw = "OVER (PARTITION BY user_id ORDER BY obj_id)"
add("op_win_lag_lead", _steps, with_sql(oracle.cells("move", L), f"SELECT obj_id, round(sqrt(pow(x - lag(x) {_uw}, 2) + pow(y - lag(y) {_uw}, 2)), 6) AS step, lead(obj_id) {_uw} AS next_id FROM cell"))


def _centred(s, d):
    w = Window.partitionBy("user_id").orderBy("obj_id").rowsBetween(-2, 2)
    return pts(s, d, "move", True).select("obj_id", r6(F.avg("x").over(w)).alias("mx"), r6(F.avg("y").over(w)).alias("my"))


_rw = "OVER (PARTITION BY user_id ORDER BY obj_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING)"
add("op_win_rows", _centred, with_sql(oracle.cells("move", L), f"SELECT obj_id, round(avg(x) {_rw}, 6) AS mx, round(avg(y) {_rw}, 6) AS my FROM cell"))
add("op_win_range", lambda s, d: pts(s, d, "time", True).select("obj_id", F.count("*").over(Window.partitionBy("user_id").orderBy("x").rangeBetween(-3600, 0)).alias("in_hour")),
    with_sql(oracle.cells("time", L), "SELECT obj_id, count(*) OVER (PARTITION BY user_id ORDER BY x RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS in_hour FROM cell"))


def _ends(s, d):
    w = Window.partitionBy("user_id", "day").orderBy("obj_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    p = pts(s, d, "time", True).withColumn("day", F.floor(F.col("x") / 86400).cast("int"))
    return p.select("user_id", "day", F.first("y").over(w).alias("entry"), F.last("y").over(w).alias("exit"), F.nth_value("y", 2).over(w).alias("second")).distinct()


_ew = "OVER (PARTITION BY user_id, day ORDER BY obj_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
add("op_win_first_last_nth", _ends, with_sql(oracle.cells("time", L), f"SELECT DISTINCT user_id, day, first_value(y) {_ew} AS entry, last_value(y) {_ew} AS exit, nth_value(y, 2) {_ew} AS second FROM (SELECT *, CAST(floor(x / 86400) AS INTEGER) AS day FROM cell)"))
add("op_sort_limit_offset", lambda s, d: tree(s, d, "lattice").leaves.select("leaf_id", "n").orderBy(F.desc("n"), "leaf_id").offset(5).limit(20), leaves_sql("lattice", "SELECT leaf_id, n FROM leaf ORDER BY n DESC, leaf_id LIMIT 20 OFFSET 5"))
add("op_topk_group", lambda s, d: tree(s, d, "move").leaves.withColumn("rank", F.row_number().over(Window.partitionBy("depth").orderBy(F.desc("n"), "leaf_id"))).where("rank <= 3").select("depth", "rank", "leaf_id", "n"),
    leaves_sql("move", f"SELECT CAST(depth AS INTEGER) AS depth, CAST(row_number() {_w} AS INTEGER) AS rank, leaf_id, n FROM leaf QUALIFY row_number() {_w} <= 3"))


def _skyline(s, d):
    """No other customer of the nation has both a smaller key and a balance as high: a running maximum decides."""
    w = Window.partitionBy("c_nationkey").orderBy("x").rowsBetween(Window.unboundedPreceding, -1)
    return pts(s, d, "cust", True).withColumn("best", F.max("y").over(w)).where("best IS NULL OR y > best").select("c_nationkey", "obj_id")


add("op_skyline", _skyline, with_sql(oracle.cells("cust", L), "SELECT c_nationkey, obj_id FROM cell a WHERE NOT EXISTS (SELECT 1 FROM cell b WHERE b.c_nationkey = a.c_nationkey AND b.x < a.x AND b.y >= a.y)"))

# ---------------------------------------------------------------- sets


def _sets(key: str, op: str, sql_op: str) -> None:
    def run(s, d):
        p = pts(s, d, "lattice")
        a, b = p.where("x <= 30 AND y <= 0.06").select("x", "y"), p.where("x >= 20 AND y >= 0.04").select("x", "y")
        return getattr(a, op)(b)

    add(key, run, f"WITH pts AS ({oracle.points('lattice')}) SELECT x, y FROM pts WHERE x <= 30 AND y <= 0.06 {sql_op} SELECT x, y FROM pts WHERE x >= 20 AND y >= 0.04")


for _key, _op, _sql in (("op_union", "union", "UNION ALL"), ("op_intersect", "intersect", "INTERSECT"), ("op_except", "subtract", "EXCEPT"), ("op_intersect_all", "intersectAll", "INTERSECT ALL"), ("op_except_all", "exceptAll", "EXCEPT ALL")):
    _sets(_key, _op, _sql)
add("op_distinct", lambda s, d: pts(s, d, "lattice").select("x", "y").distinct(), f"SELECT DISTINCT x, y FROM ({oracle.points('lattice')})")

# ---------------------------------------------------------------- scalar functions


def _paths(s, d):
    t = tree(s, d, "move").leaves
    label = path_label(F.col("depth"), prefix_at(F.col("z_lo"), F.col("depth"), L))
    up = F.when(F.length("label") > 0, F.expr("substring(label, 1, length(label) - 1)"))
    return t.select("leaf_id", label.alias("label")).select("leaf_id", up.alias("parent"), F.length("label").alias("depth"), F.startswith("label", F.lit("0")).alias("southwest"))


add("op_string_path", _paths, leaves_sql("move", f"SELECT leaf_id, CASE WHEN length(label) > 0 THEN substring(label, 1, length(label) - 1) END AS parent, CAST(length(label) AS INTEGER) AS depth, starts_with(label, '0') AS southwest FROM (SELECT leaf_id, {_label_sql(L)} AS label FROM leaf)"))
add("op_date_axis", lambda s, d: table(s, d, "events", "ts").select(F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day"), F.hour("ts").alias("hour")).groupBy("day", "hour").agg(F.count("*").alias("n")),
    "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(hour(ts) AS INTEGER) AS hour, count(*) AS n FROM events GROUP BY ALL")


def _bearing(s, d):
    from celldex.plans.workload import moves

    return moves(s, d).select("move_id", F.round(F.pmod(F.degrees(F.atan2(F.col("nx") - F.col("ox"), F.col("ny") - F.col("oy"))), F.lit(360.0)), 5).alias("bearing"), r6(F.hypot(F.col("nx") - F.col("ox"), F.col("ny") - F.col("oy"))).alias("length"))


add("op_math_bearing", _bearing, """SELECT move_id, round(((degrees(atan2(nx - ox, ny - oy)) % 360.0) + 360.0) % 360.0, 5) AS bearing, round(sqrt((nx - ox) * (nx - ox) + (ny - oy) * (ny - oy)), 6) AS length
  FROM (SELECT event_id AS move_id, value AS ox, lead(value, 1) OVER w AS oy, lead(value, 1) OVER w AS nx, lead(value, 2) OVER w AS ny FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)) WHERE ny IS NOT NULL""")
add("op_array_perimeter", lambda s, d: tree(s, d, "move").leaves.where("n > 0").select("leaf_id", F.explode(F.sequence("x0", "x1")).alias("ix"), F.col("y0").alias("iy")),
    leaves_sql("move", "SELECT leaf_id, CAST(unnest(range(x0, x1 + 1)) AS INTEGER) AS ix, CAST(y0 AS INTEGER) AS iy FROM leaf WHERE n > 0"))


def _norms(s, d):
    e = table(s, d, "embeddings", "vec_id", "embedding").withColumn("v", F.transform("embedding", lambda a: a.cast("double")))
    full = F.sqrt(F.aggregate("v", F.lit(0.0), lambda acc, a: acc + a * a))
    return e.select("vec_id", F.round(full, 5).alias("norm"), F.round(F.sqrt(F.col("v")[0] * F.col("v")[0] + F.col("v")[1] * F.col("v")[1]), 5).alias("norm2"))


add("op_array_embedding", _norms, "SELECT vec_id, round(sqrt(list_sum([CAST(a AS DOUBLE) * CAST(a AS DOUBLE) for a in embedding])), 5) AS norm, round(sqrt(CAST(embedding[1] AS DOUBLE) * CAST(embedding[1] AS DOUBLE) + CAST(embedding[2] AS DOUBLE) * CAST(embedding[2] AS DOUBLE)), 5) AS norm2 FROM embeddings")


def _hist(s, d):
    by = tree(s, d, "move").leaves.groupBy("depth").agg(F.count("*").alias("n"))  # at most levels + 1 rows
    m = by.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("depth", "n")))).alias("m"))
    return m.select(F.explode(F.transform_values("m", lambda k, v: v * 2)).alias("depth", "doubled"))


add("op_map_histogram", _hist, leaves_sql("move", "SELECT CAST(depth AS INTEGER) AS depth, 2 * count(*) AS doubled FROM leaf GROUP BY depth"))
add("op_json_props", lambda s, d: table(s, d, "events", "event_id", "value", "props").withColumn("k", F.get_json_object("props", "$.k").cast("int")).where("k < 50 AND value < 100").select("event_id", "k", F.to_json(F.struct("event_id", "k")).alias("doc")),
    "SELECT event_id, k, '{\"event_id\":' || event_id || ',\"k\":' || k || '}' AS doc FROM (SELECT event_id, value, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events) WHERE k < 50 AND value < 100")
add("op_struct_box", lambda s, d: tree(s, d, "move").leaves.select("leaf_id", F.struct("x0", "y0", "x1", "y1").alias("box")).where(F.col("box.x1") - F.col("box.x0") >= 4).select("leaf_id", "box.*"),
    leaves_sql("move", "SELECT leaf_id, CAST(x0 AS INTEGER) AS x0, CAST(y0 AS INTEGER) AS y0, CAST(x1 AS INTEGER) AS x1, CAST(y1 AS INTEGER) AS y1 FROM leaf WHERE x1 - x0 >= 4"))


def _subqueries(s, d):
    o, c = table(s, d, "orders", "o_custkey", "o_totalprice"), table(s, d, "customer", "c_custkey", "c_acctbal", "c_nationkey")
    mean = c.agg(F.avg("c_acctbal")).scalar()
    rich = o.where((F.col("o_custkey") == F.col("c_custkey").outer()) & (F.col("o_totalprice") > 400000))
    some = table(s, d, "nation", "n_nationkey", "n_regionkey").where("n_regionkey IN (1, 3)").select("n_nationkey")
    return c.where(rich.exists() & F.col("c_nationkey").isin(some) & (F.col("c_acctbal") > mean)).select("c_custkey")


add("op_exists_in_scalar", _subqueries, "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey IN (1, 3)) AND c_acctbal > (SELECT avg(c_acctbal) FROM customer)")


def _descent(s, d, m):
    """All probes' descents as one recursive query; it ends at leaves, after as many steps as the tree is high."""
    t, p = tree(s, d, "move"), quadtree.probe_cells(probe_rows(s, d, "move", m), space("move"))
    return s.sql(
        f"""WITH RECURSIVE walk (q_id, z, depth, node_id) AS (
          SELECT q_id, z, 0, 0L FROM {{p}} UNION ALL
          SELECT w.q_id, w.z, w.depth + 1, 4 * w.node_id + 1 + (shiftright(w.z, 2 * ({L} - 1 - w.depth)) & 3) FROM walk w JOIN {{t}} n ON n.node_id = w.node_id AND NOT n.is_leaf)
        SELECT q_id, depth, node_id FROM walk""", p=p.select("q_id", "z"), t=t.pinned().nodes.select("node_id", "is_leaf"))


add_probed("op_recursive_descent", _descent, with_sql(oracle.tree("move", L, CAP), oracle.probes("move", L, N_PROBES), f"""SELECT p.q_id, CAST(d AS INTEGER) AS depth, {oracle.node('d', f'p.ix >> ({L} - d)', f'p.iy >> ({L} - d)', L)} AS node_id FROM probe p JOIN leaf l ON {oracle.HOLDS} JOIN (SELECT unnest(range(0, {L + 1})) AS d) ON d <= l.depth"""))
add("op_sample", lambda s, d: pts(s, d, "order").where(hash_order(F.col("obj_id")) % 100 < 7).select("obj_id"), f"SELECT obj_id FROM ({oracle.points('order')}) WHERE ((obj_id * 48271) % 2147483647) % 100 < 7")
add("op_sample_bernoulli", lambda s, d: pts(s, d, "order").select("obj_id").sample(0.1, seed=11))
add("op_labels_range", lambda s, d: pts(s, d, "doc", True).where("x BETWEEN 200 AND 5000").join(table(s, d, "labels"), F.col("obj_id") == F.col("doc_id")).select("doc_id", "lang", "quality", "toxic"),
    f"SELECT doc_id, lang, quality, toxic FROM ({oracle.points('doc')}) p JOIN labels ON obj_id = doc_id WHERE x BETWEEN 200 AND 5000")
add("op_parent_counts", lambda s, d: tree(s, d, "move").leaves.groupBy(parent_id(F.col("leaf_id")).alias("parent_id")).agg(F.count("*").alias("leaves"), F.sum("n").alias("n")), leaves_sql("move", "SELECT (leaf_id - 1) // 4 AS parent_id, count(*) AS leaves, CAST(sum(n) AS BIGINT) AS n FROM leaf GROUP BY ALL"))
