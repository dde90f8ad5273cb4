"""Bounded streams over events, each with the SQL of its batch twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from celldex.plans import oracle
from celldex.plans.catalog import CAP, L, N_PROBES, add, add_knn, add_probed, probe_rows, range_rows, rounded, space, tree, with_sql
from celldex.plans.operator_queries import loc
from celldex.sources.points import table
from celldex.streaming import live

DEPTH = 4
_start = "strftime({0}, '%Y-%m-%d %H:%M')"


def stream(s: SparkSession, d: str) -> DataFrame:
    return live.events(s, f"{d}/events*.parquet")  # a file source takes folders or patterns


def by_day(s: SparkSession, d: str, per_batch: int = 8) -> DataFrame:
    """The same events from a file for each day, some files in a micro-batch."""
    to = f"{live.shared_folder(s)}/days"
    e = table(s, d, "events").withColumn("day", F.to_date("ts"))
    e.repartition("day").write.partitionBy("day").parquet(to)
    return live.events(s, f"{to}/*", per_batch)


def routed(s: SparkSession, d: str) -> DataFrame:
    return live.route(stream(s, d), tree(s, d, "time"))


def minute(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm"))


add("stream_route", lambda s, d: live.run(routed(s, d).select("obj_id", "leaf_id")), loc("time", "SELECT obj_id, leaf_id FROM loc"))
add("stream_maintain", lambda s, d: live.maintain(by_day(s, d), space("time"), CAP).leaves.select("leaf_id", "depth", "n"), with_sql(oracle.tree("time", L, CAP), "SELECT leaf_id, CAST(depth AS INTEGER) AS depth, n FROM leaf"))
add("stream_overfull", lambda s, d: live.run(live.overfull_nodes(by_day(s, d), space("time"), DEPTH, 40)), with_sql(oracle.cells("time", L), f"SELECT {oracle.code(f'ix >> {L - DEPTH}', f'iy >> {L - DEPTH}', DEPTH)} AS prefix, TRUE AS told FROM cell GROUP BY 1 HAVING count(*) > 40"))
add("stream_last_place", lambda s, d: live.run(live.last_places(by_day(s, d)), "update", ["user_id"]), with_sql(oracle.cells("time", L), "SELECT user_id, obj_id, x, y FROM cell QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY ts DESC, obj_id DESC) = 1"))
add("stream_tumbling", lambda s, d: minute(live.run(live.density(routed(s, d), "1 hour"), "complete")), loc("time", f"SELECT {_start.format('date_trunc(\'hour\', ts)')} AS start, leaf_id, count(*) AS n FROM loc GROUP BY ALL"))
add("stream_sliding", lambda s, d: minute(live.run(live.density(routed(s, d), "1 hour", "15 minutes"), "complete")), loc("time", f"SELECT {_start.format('time_bucket(INTERVAL 15 MINUTE, ts) - i * INTERVAL 15 MINUTE')} AS start, leaf_id, count(*) AS n FROM loc CROSS JOIN (SELECT unnest(range(0, 4)) AS i) GROUP BY ALL"))
add("stream_dwell", lambda s, d: minute(live.run(live.dwell(live.route(stream(s, d), tree(s, d, "time", 2)), "6 hours"), "complete")), with_sql(
    oracle.tree("time", 2, CAP), f"loc AS (SELECT p.*, l.leaf_id FROM cell p JOIN leaf l ON {oracle.HOLDS})",
    "cut AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id, leaf_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM loc)",
    "ses AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id, leaf_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM cut)",
    f"SELECT user_id, leaf_id, {_start.format('min(ts)')} AS start, count(*) AS n FROM ses GROUP BY user_id, leaf_id, nth"))
add("stream_dedupe", lambda s, d: live.run(live.deduplicated(stream(s, d).union(stream(s, d))).select("obj_id")), with_sql(oracle.cells("time", L), "SELECT obj_id FROM cell"))
add_probed("stream_ranges", lambda s, d, m: live.run(live.standing_ranges(stream(s, d), range_rows(s, d, "time", m), space("time"))), with_sql(oracle.cells("time", L), oracle.probes("time", L, N_PROBES), oracle.ranges("time", L, (1, 2, 4, 8, 16, 32, 64)), f"SELECT r.q_id, p.obj_id FROM box r JOIN cell p ON {oracle.HIT}"))
add_knn("stream_knn", lambda s, d, m, k: rounded(live.standing_knn(by_day(s, d, 16), probe_rows(s, d, "time", m), space("time"), k, CAP)), with_sql(oracle.cells("time", L), oracle.probes("time", L, N_PROBES), oracle.knn(8), "SELECT q_id, CAST(rank AS INTEGER) AS rank, obj_id, round(dist, 6) AS dist FROM ans"))


def _pairs(s, d):
    return live.run(live.followed_by(stream(s, d).where("event_type = 'view'"), stream(s, d).where("event_type = 'purchase'"), "1 hour"))


add("stream_followed_by", _pairs, "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
