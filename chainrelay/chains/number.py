"""Positions along chains by pointer doubling."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.session import cut


def number_chains(vertices: DataFrame, links: DataFrame) -> DataFrame:
    """links (a, b): b follows a; each vertex has one link in and one out at most. -> vid, cid (the head's vid), oid from 1."""
    at = vertices.select("vid").join(links.select(F.col("b").alias("vid"), F.col("a").alias("up")), "vid", "left")
    at = cut(at.select("vid", F.coalesce("up", "vid").alias("up"), F.when(F.col("up").isNull(), 0).otherwise(1).alias("d")))
    while True:  # each round doubles how far up is
        over = at.select(F.col("vid").alias("up"), F.col("up").alias("upper"), F.col("d").alias("more"))
        new = cut(at.join(over, "up").select("vid", F.col("upper").alias("up"), (F.col("d") + F.col("more")).alias("d"), (F.col("more") > 0).alias("moved")))
        at = new.select("vid", "up", "d")
        if new.where("moved").isEmpty():
            return at.select("vid", F.col("up").alias("cid"), (F.col("d") + 1).cast("int").alias("oid"))
