"""Numbers for rows in an order, without a single-partition sort."""

from __future__ import annotations

import math
from itertools import accumulate

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from celldex.functions.cells import numbers

RUNS_A_TASK, MAX_RUNS = 8, 1000
#: Runs of equal width serve if none holds more than this many times its share.
UNEVEN = 3


def numbered(df: DataFrame, name: str, key: str, *then: str, at_once: bool = False) -> DataFrame:
    """df with the place, from 1, of each row in the order of (key, *then).

    The values of ``key`` are cut into runs, some for each task so that tasks are alike; rows are numbered
    within their run, and the numbers of rows before each run, at most MAX_RUNS of them, are added.
    at_once: a run is a task that sorts its rows by key and counts them as they go by. That is faster, but goes on
    where nobody reads the numbers; the result is for writing as it is, with as many tasks.
    """
    tasks = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    run, counts = _runs(df, key, min(tasks if at_once else RUNS_A_TASK * tasks, MAX_RUNS))
    before = numbers(list(accumulate((counts.get(i, 0) for i in range(max(counts, default=0))), initial=0)))
    if at_once:
        dealt = df.withColumn("__run", run).repartitionById(max(counts, default=0) + 1, "__run").sortWithinPartitions(key, *then)
        nth = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)) + 1
    else:
        dealt = df.withColumn("__run", run)
        nth = F.row_number().over(Window.partitionBy("__run").orderBy(key, *then))
    return dealt.withColumn(name, (F.get(before, F.col("__run")) + nth).cast("long")).drop("__run")


def _runs(df: DataFrame, key: str, runs: int) -> tuple[Column, dict[int, int]]:
    """The run of a row's key (null: the first), and the number of rows of each run.

    Runs are of equal width between the ends, one product for a row; only where these are uneven they end at quantiles.
    """
    v = F.col(key).cast("double")
    low, high = df.agg(F.min(v), F.max(v)).first()
    if low is not None and math.isfinite(high - low):
        run = F.floor((v - low) * (runs / (high - low) if high > low else 0.0)).cast("int")
        run = F.coalesce(F.least(run, F.lit(runs - 1)), F.lit(0))
        counts = _counts(df, run)
        if high == low or max(counts.values()) * runs <= UNEVEN * sum(counts.values()):
            return run, counts
    bounds = sorted(set(df.agg(F.percentile_approx(v, [i / runs for i in range(1, runs)] or [0.5], 10_000)).first()[0] or []))
    run = _run(F.col(key), bounds)
    return run, _counts(df, run)


def _counts(df: DataFrame, run: Column) -> dict[int, int]:
    return dict(df.groupBy(run.alias("run")).agg(F.count("*")).collect())


def _run(key: Column, bounds: list[float]) -> Column:
    """How many of the bounds are at most key (null: none), by halving: a few comparisons a row, and one
    constant in the plan however many bounds there are."""
    table, steps = numbers(bounds, "double"), [1 << b for b in reversed(range(len(bounds).bit_length()))]
    if not steps:
        return F.lit(0)

    def halve(at: Column, step: Column) -> Column:
        return F.when(F.get(table, at + step - 1) <= key, at + step).otherwise(at)

    return F.aggregate(numbers(steps, "int"), F.lit(0), halve)


def hash_order(key: Column) -> Column:
    """A fixed shuffle of integer keys that any SQL engine can repeat."""
    return (key * 48271) % 2147483647
