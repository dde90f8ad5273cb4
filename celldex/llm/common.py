"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid
from collections.abc import Iterable, Iterator
from pathlib import Path

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Code points handled together by the numpy kernels; bounds their temporary arrays.
CHUNK_CHARS = 1 << 18


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def prepare(spark: SparkSession) -> SparkSession:
    """Make this package importable for Python workers, and a checkpoint folder known.

    The folder is the one named in ``spark.checkpoint.dir``. Where that is unset, a session on one
    machine (tests) gets a temporary one; on a cluster that is an error, for no other folder is known
    to be shared. What this session writes there is deleted when the session's JVM ends.
    """
    sc = spark.sparkContext
    root = str(Path(__file__).resolve().parents[2])
    known = sc.environment.get("PYTHONPATH", "")
    if root not in known.split(os.pathsep):
        sc.environment["PYTHONPATH"] = os.pathsep.join(x for x in (root, known) if x)
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="celldex-checkpoint-"))
        _delete_at_end(spark, sc._jsc.sc().getCheckpointDir().get())
    return spark


def _delete_at_end(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share, as a URI without a trailing slash."""
    prepare(spark)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Write df once to the shared checkpoint folder and go on from there."""
    prepare(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """Like cut(), as compressed columns: for tables of many small rows, read again in part."""
    path = f"{shared_dir(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: What operators remember in a worker from one task to the next, by the operator's name.
CACHES: dict[str, dict] = {}
_TRIM = getattr(ctypes.CDLL(None), "malloc_trim", None)


def doc_chunks(
    batches: Iterable[pa.RecordBatch], text: int = 1, max_chars: int = CHUNK_CHARS, keep: str = ""
) -> Iterator[tuple[list[list], list[str]]]:
    """Lists of the other columns and of texts, in runs of about max_chars; null text: empty.

    A text is never cut: one longer than max_chars makes a run of its own. Spark uses a worker again for
    other operators, so what these left in CACHES goes first (but for that of keep), and at the end free
    memory goes back to the system.
    """
    for name, cache in CACHES.items():
        if name != keep:
            cache.clear()
    yield from _chunks(batches, text, max_chars)
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def _chunks(batches: Iterable[pa.RecordBatch], text: int, max_chars: int) -> Iterator[tuple[list[list], list[str]]]:
    for batch in batches:
        column = batch.column(text)
        sizes = pc.fill_null(pc.utf8_length(column), 0).to_pylist()
        lo = size = 0
        for i, n in enumerate([*sizes, max_chars + 1]):
            if i > lo and size + n > max_chars:
                # only the run at hand becomes Python objects
                yield (
                    [batch.column(c).slice(lo, i - lo).to_pylist() for c in range(batch.num_columns) if c != text],
                    [t or "" for t in column.slice(lo, i - lo).to_pylist()],
                )
                lo, size = i, 0
            size += n


def range_bounds(df: DataFrame, key: str, parts: int) -> list[int]:
    """Values of an integer key that cut df into at most ``parts`` runs of like row counts.

    At most parts - 1 numbers reach the driver, however many rows there are.
    """
    if parts < 2:
        return []
    at = [i / parts for i in range(1, parts)]
    got = df.agg(F.percentile_approx(F.col(key).cast("long"), at, 100_000)).first()[0]
    return sorted(set(got or []))


def run_of(key: Column, bounds: list[int]) -> Column:
    """Number of bounds <= key, as int; null keys: 0."""
    if not bounds:
        return F.lit(0)
    tree = _steps(key, bounds, 0, len(bounds))
    return F.coalesce(tree, F.lit(0)).cast("int")


def _steps(key: Column, bounds: list[int], lo: int, hi: int) -> Column:
    if lo == hi:
        return F.lit(lo)
    mid = (lo + hi) // 2
    return F.when(key < bounds[mid], _steps(key, bounds, lo, mid)).when(
        key >= bounds[mid], _steps(key, bounds, mid + 1, hi)
    )


#: Share of the rows above which a key is hot (1 / HOT of them), and parts that its rows are dealt into.
HOT, SALTS = 4096, 64


def hot_keys(counted: DataFrame) -> DataFrame:
    """Of keys with their number of rows n, those with more than 1 / HOT of all rows."""
    total = counted.agg(F.sum("n")).first()[0] or 0
    return counted.where(F.col("n") > total / HOT)


def join_split(left: DataFrame, right: DataFrame, on: list[str], hot: DataFrame, spread: list[str]) -> DataFrame:
    """Inner join of left with right, which has one row for each key ``on``, in which rows of hot keys
    are dealt over SALTS tasks by the columns ``spread``.

    hot: the keys with more than 1 / HOT of left's rows, so at most HOT rows, which are broadcast.
    """
    few = F.broadcast(hot.select(*on, F.lit(True).alias("salt_hot")))
    salt = F.when(F.col("salt_hot"), F.pmod(F.xxhash64(*spread), F.lit(SALTS))).otherwise(F.lit(0)).cast("int")
    every = F.explode(F.when(F.col("salt_hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0))))
    a = left.join(few, on, "left").withColumn("salt", salt).drop("salt_hot")
    b = right.join(few, on, "left").withColumn("salt", every).drop("salt_hot")
    return a.join(b, [*on, "salt"]).drop("salt")


def free_names(df: DataFrame, *wanted: str) -> list[str]:
    """Names like the wanted ones that no column of df has."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out
