"""Anchors, relay graphs and their feasible pairs, all from the contour alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.contour.columns import Reach, columns_of


def anchors(contour: DataFrame) -> DataFrame:
    """side, vid: distinct starts and arrivals of cells."""
    if found := columns_of(contour, Reach.cells):  # each block's are distinct before they move
        return found.of_parts(Reach.anchors, "into int, vid long").select(F.when(F.col("into") == 1, "in").otherwise("out").alias("side"), "vid").distinct()
    return contour.select(F.lit("out").alias("side"), F.col("p_vid").alias("vid")).union(contour.select(F.lit("in"), "q_vid")).distinct()


def entries(contour: DataFrame) -> DataFrame:
    """p_vid, relay, entry_oid: a start's arrivals on other chains, and its own place on its own chain."""
    return contour.select("p_vid", F.col("q_cid").alias("relay"), F.col("q_oid").alias("entry_oid")).union(contour.select("p_vid", "p_cid", "p_oid").distinct())


def exits(contour: DataFrame) -> DataFrame:
    """q_vid, relay, exit_oid: the mirror image."""
    return contour.select("q_vid", F.col("p_cid").alias("relay"), F.col("p_oid").alias("exit_oid")).union(contour.select("q_vid", "q_cid", "q_oid").distinct())


def relay_vertices(contour: DataFrame) -> DataFrame:
    """relay, side, vid: the two vertex sets of each relay graph; a chain's own anchors belong to it."""
    out, into = entries(contour), exits(contour)
    return out.select("relay", F.lit("out").alias("side"), F.col("p_vid").alias("vid")).union(into.select("relay", F.lit("in"), "q_vid")).distinct()


def relay_candidates(contour: DataFrame, feasible: bool = True) -> DataFrame:
    """relay, p_vid, q_vid, entry_oid, exit_oid: contour pairs that a relay can carry.

    A pair is carried only if its entry isn't after its exit. feasible=False leaves that test out and exists to show that answers go wrong.
    """
    pairs = contour.select("p_vid", "q_vid")
    # the first join has a row for each two cells of a vertex: starts or arrivals, whichever has fewer
    twos = lambda end: contour.groupBy(end).count().agg(F.sum(F.col("count") * F.col("count"))).first()[0] or 0
    if twos("q_vid") < twos("p_vid"):
        met = pairs.join(exits(contour), "q_vid").join(entries(contour), ["p_vid", "relay"])
    else:
        met = pairs.join(entries(contour), "p_vid").join(exits(contour), ["q_vid", "relay"])
    return (met.where("entry_oid <= exit_oid") if feasible else met).select("relay", "p_vid", "q_vid", "entry_oid", "exit_oid")


def relay_join(label_out: DataFrame, label_in: DataFrame) -> DataFrame:
    """relay, u, v of all pairs that some relay joins: an equi join on the relay with the order test."""
    a = label_out.select(F.col("vid").alias("u"), "relay", "entry_oid")
    b = label_in.select(F.col("vid").alias("v"), "relay", "exit_oid")
    return a.join(b, "relay").where("entry_oid <= exit_oid").select("relay", "u", "v")
