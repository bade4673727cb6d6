"""The contour without the closure: by levels from the sinks, or by squaring staircases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay.contour.lookup import contour_lookup
from chainrelay.contour.staircase import located, prune
from chainrelay.schema import CELL
from chainrelay.session import cut


def contour_squaring(edges: DataFrame, chain: DataFrame) -> DataFrame:
    """Doubles the number of chain changes each round, new cells against all, until nothing is new.

    The number of rounds follows the logarithm of the number of chains, not the height of the graph.
    """
    known = new = cut(prune(located(edges, chain)))
    while not new.isEmpty():
        step = _through(new, known).union(_through(known, new))
        better = cut(prune(known.union(step)))
        new = cut(better.join(known.select("p_vid", "q_vid"), ["p_vid", "q_vid"], "left_anti").select(*CELL))
        known = better
    return known


def _through(first: DataFrame, second: DataFrame) -> DataFrame:
    """Cells that go on from the arrival of `first` by a cell of `second`."""
    points = first.select("p_vid", "p_cid", "p_oid", F.col("q_cid").alias("cid"), F.col("q_oid").alias("oid"))
    on = contour_lookup(points, second).where("relay <> p_cid")
    return on.select("p_vid", "p_cid", "p_oid", F.col("entry_vid").alias("q_vid"), F.col("relay").alias("q_cid"), F.col("entry_oid").alias("q_oid"))


def contour_levels(edges: DataFrame, chain: DataFrame, topo: DataFrame, prune_siblings: bool = False) -> DataFrame:
    """From the sinks up, one round for each height: a vertex takes its successors and what the contour so far says of these.

    prune_siblings follows, of several successors on one chain, the first only; the result is the same.
    """
    at = edges.join(topo.select(F.col("vid").alias("src"), "height"), "src")
    q = chain.select(F.col("vid").alias("dst"), F.col("cid").alias("d_cid"), F.col("oid").alias("d_oid"))
    p = chain.select(F.col("vid").alias("src"), F.col("cid").alias("p_cid"), F.col("oid").alias("p_oid"))
    steps = at.join(q, "dst").join(p, "src")
    if prune_siblings:
        steps = steps.withColumn("k", F.row_number().over(Window.partitionBy("src", "d_cid").orderBy("d_oid"))).where("k = 1").drop("k")
    steps = cut(steps)
    top = steps.agg(F.max("height")).first()[0] or 0
    done = None
    for h in range(1, top + 1):
        own = steps.where(F.col("height") == h)
        direct = own.where("p_cid <> d_cid").select(F.col("src").alias("p_vid"), "p_cid", "p_oid", F.col("dst").alias("q_vid"), F.col("d_cid").alias("q_cid"), F.col("d_oid").alias("q_oid"))
        cells = direct
        if done is not None:
            points = own.select(F.col("src").alias("p_vid"), "p_cid", "p_oid", F.col("d_cid").alias("cid"), F.col("d_oid").alias("oid"))
            on = contour_lookup(points, done).where("relay <> p_cid").select("p_vid", "p_cid", "p_oid", F.col("entry_vid").alias("q_vid"), F.col("relay").alias("q_cid"), F.col("entry_oid").alias("q_oid"))
            cells = prune(direct.union(on).union(done))
        else:
            cells = prune(cells)
        done = cut(cells)
    return done if done is not None else located(edges, chain).limit(0)


def closure_from_contour(contour: DataFrame, chain: DataFrame) -> DataFrame:
    """All reachable (src, dst), src <> dst, rebuilt from the contour: the size of the closure, so for small graphs."""
    later = chain.alias("a").join(chain.alias("b"), F.expr("a.cid = b.cid AND a.oid < b.oid")).select(F.col("a.vid").alias("src"), F.col("b.vid").alias("dst"))
    points = chain.select(F.col("vid").alias("src"), "cid", "oid")
    on = contour_lookup(points, contour).select("src", "relay", "entry_oid")
    far = on.join(chain.select(F.col("vid").alias("dst"), F.col("cid").alias("relay"), "oid"), "relay").where("oid >= entry_oid").select("src", "dst")
    return later.union(far)
