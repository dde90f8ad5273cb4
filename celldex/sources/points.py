"""Point sets over the given tables, generated points, and readers for files of points."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from celldex.functions.ordering import hash_order, numbered
from celldex.functions.space import Space, inside

EPOCH_2024, EPOCH_1995 = 1704067200000000, 788918400000000
SHIP_ORDER = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")


@dataclass(frozen=True)
class PointSet:
    name: str
    table: str
    extent: tuple[float, float, float, float]
    payload: tuple[str, ...] = ()

    def space(self, levels: int) -> Space:
        return Space(*self.extent, levels)


POINT_SETS = {
    p.name: p
    for p in (
        PointSet("move", "events", (0.0, 0.0, 1024.0, 1024.0), ("user_id", "ts")),
        PointSet("time", "events", (0.0, 0.0, 2592000.0, 1024.0), ("user_id", "event_type", "props")),
        PointSet("ship", "lineitem", (0.0, 0.0, 131072.0, 2560.0), ("l_partkey", "l_suppkey", "l_returnflag")),
        PointSet("order", "orders", (0.0, 0.0, 512000.0, 2560.0), ("o_custkey", "o_orderpriority")),
        PointSet("lattice", "lineitem", (0.0, 0.0, 64.0, 0.125)),
        PointSet("vec", "embeddings", (-1.0, -1.0, 1.0, 1.0), ("label",)),
        PointSet("cust", "customer", (0.0, -1024.0, 16384.0, 15360.0), ("c_nationkey", "c_mktsegment")),
        PointSet("doc", "documents", (0.0, 0.0, 262144.0, 16384.0), ("lang", "source")),
    )
}


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def instants(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """table() with local times read as the instants they are in UTC: Spark would turn each into a calendar date and back,
    for some tenths of a microsecond, every time its number is wanted."""
    df = table(spark, sf_dir, name)
    read = T.StructType([T.StructField(f.name, T.TimestampType() if isinstance(f.dataType, T.TimestampNTZType) else f.dataType) for f in df.schema])
    return df if read == df.schema else spark.read.schema(read).option("datetimeRebaseMode", "CORRECTED").parquet(f"{sf_dir}/{name}.parquet")


def micros(col: str):
    return F.unix_micros(F.col(col).cast("timestamp"))


def point_set(spark: SparkSession, sf_dir: str, name: str, payload: bool = False, at_once: bool = False) -> DataFrame:
    """obj_id, x, y (and the payload columns) of one of POINT_SETS; rows without a place are left out. at_once: to be written (numbered)."""
    p = POINT_SETS[name]
    more = [F.col(c) for c in p.payload] if payload else []
    t = instants(spark, sf_dir, p.table) if name in ("time", "ship", "order") else table(spark, sf_dir, p.table)
    if name == "move":
        t = t.withColumn("nxt", F.expr("lead(value) OVER (PARTITION BY user_id ORDER BY event_id)"))
        out = t.select(F.col("event_id").alias("obj_id"), F.col("value").alias("x"), F.col("nxt").alias("y"), *more)
    elif name == "time":
        out = t.select(F.col("event_id").alias("obj_id"), ((micros("ts") - EPOCH_2024) / 1000000.0).alias("x"), F.col("value").alias("y"), *more)
    elif name in ("ship", "lattice"):
        t = numbered(t, "obj_id", *SHIP_ORDER, at_once=at_once)
        x, y = (F.col("l_extendedprice"), (micros("l_shipdate") - EPOCH_1995) / 86400000000.0) if name == "ship" else (F.col("l_quantity"), F.col("l_discount"))
        out = t.select("obj_id", x.alias("x"), y.alias("y"), *more)
    elif name == "order":
        out = t.select(F.col("o_orderkey").alias("obj_id"), F.col("o_totalprice").alias("x"), ((micros("o_orderdate") - EPOCH_1995) / 86400000000.0).alias("y"), *more)
    elif name == "vec":
        out = t.select(F.col("vec_id").alias("obj_id"), F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"), *more)
    elif name == "cust":
        out = t.select(F.col("c_custkey").alias("obj_id"), F.col("c_custkey").cast("double").alias("x"), F.col("c_acctbal").alias("y"), *more)
    else:
        out = t.select(F.col("doc_id").alias("obj_id"), F.col("n_chars").cast("double").alias("x"), F.col("doc_id").cast("double").alias("y"), *more)
    return out.where("x IS NOT NULL AND y IS NOT NULL AND NOT isnan(x) AND NOT isnan(y)")


def points_from_rows(spark: SparkSession, rows: list[tuple[int, float, float]]) -> DataFrame:
    return spark.createDataFrame(rows, "obj_id long, x double, y double")


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "obj_id long, x double, y double", space: Space | None = None) -> tuple[DataFrame, DataFrame]:
    """(points, counts): usable points of a file, and a one-row count of all rows and of those left out."""
    raw = spark.read.format(fmt).schema(schema).load(path) if fmt != "parquet" else spark.read.schema(schema).parquet(path)
    ok = F.coalesce(~F.isnan("x") & ~F.isnan("y") & (F.abs("x") < float("inf")) & (F.abs("y") < float("inf")), F.lit(False))
    if space is not None:
        ok = ok & inside(F.col("x"), F.col("y"), space)
    return raw.where(ok), raw.agg(F.count("*").alias("n"), F.count_if(~ok).alias("left_out"))


def uniform_points(spark: SparkSession, n: int, space: Space, seed: int = 7) -> DataFrame:
    return spark.range(n).select(
        F.col("id").alias("obj_id"),
        (F.lit(space.min_x) + F.rand(seed) * (space.max_x - space.min_x)).alias("x"),
        (F.lit(space.min_y) + F.rand(seed + 1) * (space.max_y - space.min_y)).alias("y"),
    )


def clustered_points(spark: SparkSession, n: int, space: Space, clusters: int = 16, spread: float = 0.01, seed: int = 7) -> DataFrame:
    """Normal clouds around centres whose popularity falls with their number; clamped to the space."""
    rank = F.floor(F.pow(F.rand(seed), 2.5) * clusters)
    w, h = space.max_x - space.min_x, space.max_y - space.min_y
    cx = F.pmod(F.hash(rank, F.lit(seed)), F.lit(100003)) / 100003.0
    cy = F.pmod(F.hash(rank, F.lit(seed + 9)), F.lit(100003)) / 100003.0
    x = F.lit(space.min_x) + (cx + F.randn(seed + 2) * spread) * w
    y = F.lit(space.min_y) + (cy + F.randn(seed + 3) * spread) * h
    return spark.range(n).select(F.col("id").alias("obj_id"), F.least(F.greatest(x, F.lit(space.min_x)), F.lit(space.max_x)).alias("x"), F.least(F.greatest(y, F.lit(space.min_y)), F.lit(space.max_y)).alias("y"))


def sample_points(points: DataFrame, n: int) -> DataFrame:
    """n points, the same ones every time, in the fixed shuffled order of their numbers."""
    return points.orderBy(hash_order(F.col("obj_id")), "obj_id").limit(n)
