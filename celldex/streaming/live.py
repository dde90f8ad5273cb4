"""The index under a stream of points: routing, upkeep, standing queries, windows, and how a bounded stream is run.

Static sides are the tree's tables; a stream joins them on node numbers as a batch does. State that outlives a
micro-batch is kept by Spark (aggregates, joins, grouped state) or as one written version of the cells' counts.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import LongType, StructField, StructType

from celldex.functions.cells import prefix_at
from celldex.functions.space import Space, with_cells
from celldex.operators.grid import covered_cells, range_cells
from celldex.operators.directory import find
from celldex.operators.quadtree import Tree, from_cells
from celldex.sources.points import EPOCH_2024

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def shared_folder(spark: SparkSession) -> str:
    """A new folder under the one all executors share."""
    import tempfile

    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    base = base or tempfile.mkdtemp(prefix="celldex-stream-")
    return f"{base}/stream-{uuid.uuid4().hex}"


def events(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """A stream of events: obj_id, x (seconds), y, at (timestamp), user_id, event_type."""
    reader = spark.readStream.schema(EVENTS)
    if files_per_batch is not None:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    e = reader.parquet(path).where("ts IS NOT NULL AND value IS NOT NULL")
    at = F.col("ts").cast("timestamp")
    return e.select(F.col("event_id").alias("obj_id"), ((F.unix_micros(at) - EPOCH_2024) / 1000000.0).alias("x"), F.col("value").alias("y"), at.alias("at"), "user_id", "event_type")


def run(stream: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """All that a bounded stream gives, as a table. Each micro-batch overwrites its own folder, so a batch
    that is run again leaves no second copy. ``update`` needs keys: the last row of each key counts; ``complete``
    keeps the last batch alone."""
    spark, base = stream.sparkSession, shared_folder(stream.sparkSession)

    def keep(batch: DataFrame, batch_id: int) -> None:
        to = f"{base}/out" if mode == "complete" else f"{base}/out/batch={batch_id}"
        batch.write.mode("overwrite").parquet(to)

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    schema = stream.schema if mode == "complete" else StructType([*stream.schema.fields, StructField("batch", LongType())])
    got = spark.read.schema(schema).parquet(f"{base}/out")
    if mode == "update":
        rest = [c for c in stream.columns if c not in keys]
        return got.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("__row")).select(*keys, "__row.*")
    return got if mode == "complete" else got.drop("batch")


def route(stream: DataFrame, tree: Tree) -> DataFrame:
    """Each live point with its leaf: one equi-join with the leaves of a snapshot."""
    return find(with_cells(stream, tree.space, "drop"), tree).drop("visits")


def maintain(stream: DataFrame, space: Space, capacity: int, deleted: str | None = None) -> Tree:
    """The tree after a stream of inserts (rows with ``deleted`` true take a point away).

    A version of the cells' counts is written for each batch from the version before, under the batch's
    number, so a repeated batch writes the same version again.
    """
    spark, base = stream.sparkSession, shared_folder(stream.sparkSession)
    last = {"id": -1}

    def fold(batch: DataFrame, batch_id: int) -> None:
        sign = F.when(F.expr(deleted), -1).otherwise(1) if deleted else F.lit(1)
        now = with_cells(batch, space, "drop").groupBy("z").agg(F.sum(sign).cast("long").alias("n"))
        if batch_id > 0:
            now = now.unionByName(spark.read.parquet(f"{base}/counts/v{batch_id - 1}"))
        now.groupBy("z").agg(F.sum("n").alias("n")).where("n > 0").write.mode("overwrite").parquet(f"{base}/counts/v{batch_id}")
        last["id"] = max(last["id"], batch_id)

    stream.writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).foreachBatch(fold).start().awaitTermination()
    cells = spark.read.parquet(f"{base}/counts/v{last['id']}") if last["id"] >= 0 else spark.createDataFrame([], "z long, n long")
    return from_cells(cells, space, capacity)


def overfull_nodes(stream: DataFrame, space: Space, depth: int, capacity: int) -> DataFrame:
    """prefix, told: a row when the count of a node of one depth passes the capacity, once for each node.

    Counts are kept in grouped state, one number and one flag for each node; rows are only counted.
    """

    def count(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, told = state.get if state.exists else (0, False)
        n += sum(len(p) for p in parts)
        passed = n > capacity and not told
        state.update((n, told or passed))
        if passed:
            yield pd.DataFrame({"prefix": [key[0]], "told": [True]})

    rows = with_cells(stream, space, "drop").select(prefix_at(F.col("z"), depth, space.levels).alias("prefix"))
    return rows.groupBy("prefix").applyInPandasWithState(count, "prefix long, told boolean", "n long, told boolean", "append", GroupStateTimeout.NoTimeout)


def last_places(stream: DataFrame) -> DataFrame:
    """user_id and the newest point of each user; an older event that comes later changes nothing."""
    newest = F.max(F.struct("at", "obj_id", "x", "y")).alias("p")
    return stream.groupBy("user_id").agg(newest).select("user_id", "p.obj_id", "p.x", "p.y")


def density(routed: DataFrame, width: str, slide: str | None = None, delay: str = "2 hours") -> DataFrame:
    """start, leaf_id, n of tumbling windows, or of sliding ones if ``slide`` is given."""
    w = F.window("at", width, slide) if slide else F.window("at", width)
    return routed.withWatermark("at", delay).groupBy(w.alias("w"), "leaf_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "leaf_id", "n")


def dwell(routed: DataFrame, gap: str = "30 minutes", delay: str = "2 hours") -> DataFrame:
    """user_id, leaf_id, start, n of a user's stays in a leaf: events less than a gap apart."""
    s = F.session_window("at", gap)
    return routed.withWatermark("at", delay).groupBy(s.alias("w"), "user_id", "leaf_id").agg(F.count("*").alias("n")).select("user_id", "leaf_id", F.col("w.start").alias("start"), "n")


def deduplicated(stream: DataFrame, delay: str = "2 hours") -> DataFrame:
    return stream.withWatermark("at", delay).dropDuplicatesWithinWatermark(["obj_id"])


def standing_ranges(stream: DataFrame, ranges: DataFrame, space: Space) -> DataFrame:
    """q_id, obj_id of live points inside standing ranges, met by cell."""
    cells = covered_cells(range_cells(ranges, space)).select("q_id", "z").join(ranges.select("q_id", "qx", "qy", "qw", "qh"), "q_id")
    hit = "x BETWEEN qx AND qx + qw AND y BETWEEN qy AND qy + qh"
    return with_cells(stream, space, "drop").join(cells, "z").where(hit).select("q_id", "obj_id")


def followed_by(first: DataFrame, second: DataFrame, within: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    """first_id, second_id: pairs of a user's events of two streams, the second at most so long after the first."""
    a = first.withWatermark("at", delay).select(F.col("obj_id").alias("first_id"), F.col("user_id").alias("ua"), F.col("at").alias("ta"))
    b = second.withWatermark("at", delay).select(F.col("obj_id").alias("second_id"), F.col("user_id").alias("ub"), F.col("at").alias("tb"))
    return a.join(b, F.expr(f"ua = ub AND tb >= ta AND tb <= ta + INTERVAL {within}")).select("first_id", "second_id")


def refresh_neighbors(stream: DataFrame, answer: Callable[[DataFrame, int], None]) -> None:
    """Standing k-NN: hand each micro-batch of new points to a function that refreshes the answers it touches."""
    base = shared_folder(stream.sparkSession)
    stream.writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).foreachBatch(answer).start().awaitTermination()


def standing_knn(stream: DataFrame, probes: DataFrame, space: Space, k: int, capacity: int) -> DataFrame:
    """q_id, rank, obj_id, dist of standing probes after a bounded stream of inserts: in each batch the nearest
    of the new points are ranked with the answers before, which is all that a probe needs to keep."""
    from celldex.operators import knn
    from celldex.operators.quadtree import build

    spark, base, last = stream.sparkSession, shared_folder(stream.sparkSession), {"id": -1}

    def merge(batch: DataFrame, batch_id: int) -> None:
        new = batch.select("obj_id", "x", "y")
        got = knn.refine(probes, build(new, space, capacity, outside="drop"), new, k).select("q_id", "obj_id", "dist")
        if batch_id > 0:
            got = got.unionByName(spark.read.parquet(f"{base}/answers/v{batch_id - 1}").select("q_id", "obj_id", "dist"))
        knn.top(got, k).write.mode("overwrite").parquet(f"{base}/answers/v{batch_id}")
        last["id"] = max(last["id"], batch_id)

    refresh_neighbors(stream, merge)
    return spark.read.parquet(f"{base}/answers/v{last['id']}").select("q_id", "rank", "obj_id", "dist")


__all__ = ["deduplicated", "density", "dwell", "events", "followed_by", "last_places", "maintain", "overfull_nodes", "refresh_neighbors", "route", "run", "standing_knn", "standing_ranges"]
