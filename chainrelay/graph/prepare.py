"""Edge normalisation, profiles and ordered successors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def normalize_edges(edges: DataFrame) -> DataFrame:
    """Edges as a set without self-loops and without null ends."""
    return edges.select("src", "dst").where("src <> dst").distinct()


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct()


def density(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """One row: vertices, edges, and edges per vertex."""
    v = vertices.agg(F.countDistinct("vid").alias("vertices"))
    e = normalize_edges(edges).agg(F.count("*").alias("edges"))
    return v.join(F.broadcast(e)).withColumn("density", F.round(F.col("edges") / F.col("vertices"), 6))


def degree_profile(edges: DataFrame) -> DataFrame:
    """vid, in_degree, out_degree, role (source, sink, inner) of every vertex that has an edge."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("vid"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
    sums = ends.groupBy("x.vid").agg(F.sum("x.i").alias("in_degree"), F.sum("x.o").alias("out_degree"))
    return sums.withColumn("role", F.when(F.col("in_degree") == 0, "source").when(F.col("out_degree") == 0, "sink").otherwise("inner"))


def successors(edges: DataFrame, topo: DataFrame) -> DataFrame:
    """src, dst, place: the immediate successors of each vertex in topological order, from 1."""
    order = topo.select(F.col("vid").alias("dst"), "level")
    return edges.join(order, "dst").withColumn("place", F.row_number().over(Window.partitionBy("src").orderBy("level", "dst"))).select("src", "dst", "place")
