"""Topological levels by peeling, one round of joins for each level."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.session import cut


def _peel(edges: DataFrame, vertices: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vid, level): longest path from a source; and the edges that are left, none in a DAG."""
    left, rest = cut(vertices.select("vid").distinct()), cut(edges.select("src", "dst"))
    done, level = None, 0
    while not left.isEmpty():
        free = cut(left.join(rest.select(F.col("dst").alias("vid")), "vid", "left_anti"))
        if free.isEmpty():
            break
        one = free.withColumn("level", F.lit(level))
        done = one if done is None else done.union(one)
        left = cut(left.join(free, "vid", "left_anti"))
        rest = cut(rest.join(free.select(F.col("vid").alias("src")), "src", "left_anti"))
        level += 1
    if done is None:
        done = vertices.select("vid", F.lit(0).alias("level")).limit(0)
    return done, rest


def topo_levels(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """vid, level (longest path from a source), height (longest path to a sink). A cycle is an error."""
    level, rest = _peel(edges, vertices)
    if not rest.isEmpty():
        raise ValueError("the graph has a cycle: condense it first")
    height, _ = _peel(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), vertices)
    return level.join(height.withColumnRenamed("level", "height"), "vid")


def cycle_edges(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges that stay when all that can be peeled is: empty exactly for a DAG."""
    return _peel(edges, vertices)[1]


def assert_dag(edges: DataFrame, vertices: DataFrame) -> None:
    if not cycle_edges(edges, vertices).isEmpty():
        raise ValueError("the graph has a cycle: condense it first")
