"""Connected components of an undirected graph, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.llm.common import cut


#: Edges that one task handles.
TASK_EDGES = 200_000


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """node, component (the least node of its component), for every node of an edge (a, b).

    Each round links every node with the least of its neighbours and itself: first its larger
    neighbours, then its smaller ones. The graph becomes stars around the least nodes after a number
    of rounds logarithmic in its size. Nothing is gathered but one count and checksum a round; the
    minimum is a combined aggregate, and the join back is one that Spark can split at a hot node.
    Tasks are as many as TASK_EDGES asks for, so a small graph does not write many tiny files a round.
    Null ends and loops are left out; no edge gives no row.
    """
    links = cut(
        edges.where("a IS NOT NULL AND b IS NOT NULL AND a <> b")
        .select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        .distinct()
    )
    tasks = links.count() // TASK_EDGES + 1
    links = links.coalesce(tasks)
    seen = None
    for _ in range(max_rounds):
        links = cut(_small(_large(links, tasks), tasks))
        now = links.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s")).first()
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError("components did not settle")
    top = links.select(F.col("b").alias("node")).distinct()
    return links.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(top.withColumn("component", F.col("node")))


def _large(links: DataFrame, tasks: int) -> DataFrame:
    """Larger neighbours of a node go to the least of it and its neighbours."""
    both = links.select(F.col("a").alias("u"), F.col("b").alias("v")).union(links.select("b", "a"))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    moved = both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b")
    return moved.coalesce(tasks).distinct().coalesce(tasks)


def _small(links: DataFrame, tasks: int) -> DataFrame:
    """Smaller neighbours of a node, and it, go to the least of them."""
    least = links.groupBy("a").agg(F.min("b").alias("m"))
    moved = links.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    kept = least.select("a", F.col("m").alias("b"))
    return moved.union(kept).where("a <> b").coalesce(tasks).distinct().coalesce(tasks)
