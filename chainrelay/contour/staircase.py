"""Staircases between chains: pruning, checks, segments, and the contour from a frontier of first reaches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay.contour.columns import Reach, columns_of
from chainrelay.graph.closure import among
from chainrelay.schema import CELL


def dominates(x: Column, y: Column, x2: Column, y2: Column) -> Column:
    """Cell (x, y) makes (x2, y2) redundant: it starts no earlier and arrives no later."""
    return (x >= x2) & (y <= y2)


def prune(cells: DataFrame) -> DataFrame:
    """Of cells (p_*, q_*) those that no other cell of the same two chains dominates.

    First the earliest arrival of each vertex and chain, combined before the shuffle; then a suffix minimum on the same partitioning.
    """
    least = cells.groupBy("p_cid", "q_cid", "p_oid").agg(F.min(F.struct("q_oid", "q_vid", "p_vid")).alias("m")).select("p_cid", "q_cid", "p_oid", "m.*")
    after = Window.partitionBy("p_cid", "q_cid").orderBy("p_oid").rowsBetween(1, Window.unboundedFollowing)
    best = least.repartition("p_cid", "q_cid").withColumn("later", F.min("q_oid").over(after))
    return best.where("later IS NULL OR later > q_oid").select(*CELL)


def located(pairs: DataFrame, chain: DataFrame) -> DataFrame:
    """Pairs (src, dst) of different chains as cells."""
    p = chain.select(F.col("vid").alias("p_vid"), F.col("cid").alias("p_cid"), F.col("oid").alias("p_oid"))
    q = chain.select(F.col("vid").alias("q_vid"), F.col("cid").alias("q_cid"), F.col("oid").alias("q_oid"))
    return pairs.select(F.col("src").alias("p_vid"), F.col("dst").alias("q_vid")).join(p, "p_vid").join(q, "q_vid").where("p_cid <> q_cid").select(*CELL)


def first_reach(closure: DataFrame, chain: DataFrame) -> DataFrame:
    """vid, relay, entry_oid: the first position of each other chain that a vertex reaches."""
    return located(closure, chain).groupBy(F.col("p_vid").alias("vid"), F.col("q_cid").alias("relay")).agg(F.min("q_oid").alias("entry_oid"))


def contour_from_frontier(frontier: DataFrame, chain: DataFrame) -> DataFrame:
    """The contour from first reaches by one scan along each chain."""
    ends = chain.select(F.col("vid").alias("q_vid"), F.col("cid").alias("relay"), F.col("oid").alias("entry_oid"))
    starts = chain.select("vid", F.col("cid").alias("p_cid"), F.col("oid").alias("p_oid"))
    cells = frontier.join(starts, "vid").join(ends, ["relay", "entry_oid"])
    after = Window.partitionBy("p_cid", "relay").orderBy("p_oid").rowsBetween(1, Window.unboundedFollowing)
    kept = cells.withColumn("later", F.min("entry_oid").over(after)).where("later IS NULL OR later > entry_oid")
    return kept.select(F.col("vid").alias("p_vid"), "p_cid", "p_oid", "q_vid", F.col("relay").alias("q_cid"), F.col("entry_oid").alias("q_oid"))


def check_staircase(contour: DataFrame, closure: DataFrame | None = None) -> DataFrame:
    """check, violations: strict in both columns, no cell within a chain, and with a closure every cell reachable."""
    w = Window.partitionBy("p_cid", "q_cid").orderBy("p_oid")
    rows = [("strict", contour.withColumn("prev", F.lag("q_oid").over(w)).withColumn("same", F.lag("p_oid").over(w)).where("prev >= q_oid OR same = p_oid")), ("between_chains", contour.where("p_cid = q_cid"))]
    if closure is not None:
        true = among(closure, contour.select(F.col("p_vid").alias("src"), F.col("q_vid").alias("dst")))
        rows.append(("reachable", contour.join(true.select(F.col("src").alias("p_vid"), F.col("dst").alias("q_vid")), ["p_vid", "q_vid"], "left_anti")))
    out = None
    for name, bad in rows:
        one = bad.agg(F.count("*").alias("violations")).select(F.lit(name).alias("check"), "violations")
        out = one if out is None else out.union(one)
    return out


def contour_segments(contour: DataFrame, chain: DataFrame) -> DataFrame:
    """side, cid, other_cid, lo, hi, oid: ranges of a chain that share an entry (out) into, or an exit (in) from, another chain."""
    w = Window.partitionBy("p_cid", "q_cid").orderBy("p_oid")
    last = chain.groupBy(F.col("cid").alias("q_cid")).agg(F.max("oid").alias("size"))
    out = contour.select(F.lit("out").alias("side"), F.col("p_cid").alias("cid"), F.col("q_cid").alias("other_cid"), (F.lag("p_oid", 1, 0).over(w) + 1).alias("lo"), F.col("p_oid").alias("hi"), F.col("q_oid").alias("oid"))
    into = contour.join(last, "q_cid").select(F.lit("in").alias("side"), F.col("q_cid").alias("cid"), F.col("p_cid").alias("other_cid"), F.col("q_oid").alias("lo"), F.coalesce(F.lead("q_oid").over(w) - 1, F.col("size")).alias("hi"), F.col("p_oid").alias("oid"))
    return out.union(into)


def pair_graph(contour: DataFrame, chain: DataFrame, i: int, j: int) -> DataFrame:
    """src, dst: two chains' own links and the cells from the first to the second; their closure is that between the two chains."""
    w = Window.partitionBy("cid").orderBy("oid")
    own = chain.where(F.col("cid").isin(i, j)).select("vid", F.lead("vid").over(w).alias("next")).where("next IS NOT NULL").select(F.col("vid").alias("src"), F.col("next").alias("dst"))
    return own.union(contour.where((F.col("p_cid") == i) & (F.col("q_cid") == j)).select("p_vid", "q_vid"))


def contour_heads(contour: DataFrame) -> DataFrame:
    """For each pair of chains the cell of smallest arrival."""
    if found := columns_of(contour, Reach.cells):  # a block has all cells of its pairs
        return found.of_parts(Reach.heads, "p_vid long, p_cid long, p_oid int, q_vid long, q_cid long, q_oid int").select("p_cid", "q_cid", "p_vid", "p_oid", "q_vid", "q_oid")
    return contour.groupBy("p_cid", "q_cid").agg(F.min(F.struct("q_oid", "p_oid", "p_vid", "q_vid")).alias("m")).select("p_cid", "q_cid", "m.p_vid", "m.p_oid", "m.q_vid", "m.q_oid")
