"""Connected components by alternating large-star and small-star rounds."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut_lineage

#: Edges a task should have at least; fewer edges are worked on by fewer tasks.
EDGES_A_TASK = 100_000


def _large(edges: DataFrame, tasks: int) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))).coalesce(tasks)
    low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")).coalesce(tasks)
    return both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").coalesce(tasks).distinct()


def _small(edges: DataFrame, tasks: int) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).coalesce(tasks)
    low = down.groupBy("u").agg(F.min("v").alias("m")).coalesce(tasks)
    links = down.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return links.unionByName(low.select("u", F.col("m").alias("v"))).coalesce(tasks).distinct()


def components(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """(node, component) of every node in edges (u, v): component is the smallest node reachable.

    Loops and repeated edges do no harm; no edges give no rows. Each round's edges
    go to the checkpoint folder; the rounds end when a round changes nothing. Rounds
    grow with the squared logarithm of a component's size; more than ``max_rounds``
    is an error, never an unfinished answer.
    """
    now = cut_lineage(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    mark = lambda df: tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    seen = mark(now)
    for k in itertools.count():
        if not seen[0]:
            break
        if k >= max_rounds:
            raise RuntimeError(f"components are not settled after {max_rounds} rounds")
        tasks = -(-2 * seen[0] // EDGES_A_TASK)
        now = cut_lineage(_small(_large(now, tasks), tasks).coalesce(tasks))
        new = mark(now)
        if new == seen:
            break
        seen = new
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
