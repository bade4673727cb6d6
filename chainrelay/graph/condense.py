"""Strongly connected components by forward colours and backward reach, trimming first."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.session import cut


def _trim(v: DataFrame, e: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Vertices without incoming or outgoing edges are components of their own; again until none is left."""
    single = v.limit(0)
    while True:
        core = cut(v.join(e.select(F.col("src").alias("vid")), "vid", "left_semi").join(e.select(F.col("dst").alias("vid")), "vid", "left_semi"))
        out = cut(v.join(core, "vid", "left_anti"))
        if out.isEmpty():
            return v, e, single
        single = single.union(out)
        e = cut(e.join(core.withColumnRenamed("vid", "src"), "src", "left_semi").join(core.withColumnRenamed("vid", "dst"), "dst", "left_semi"))
        v = core


def condense(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vid, comp) with comp the smallest vid of the component, and the edges (src, dst) between components."""
    e = all_edges = cut(edges.select("src", "dst").where("src <> dst").distinct())
    v = cut(e.select(F.col("src").alias("vid")).union(e.select("dst")).distinct())
    comps = []
    while True:
        v, e, single = _trim(v, e)
        comps.append(single.select("vid", F.col("vid").alias("comp")))
        if v.isEmpty():
            break
        colour = cut(v.select("vid", F.col("vid").alias("c")))
        while True:  # the smallest id that reaches each vertex
            offer = e.join(colour.withColumnRenamed("vid", "src"), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("c").alias("n"))
            new = cut(colour.join(offer, "vid", "left").select("vid", F.least("c", F.coalesce("n", "c")).alias("c"), (F.coalesce("n", "c") < F.col("c")).alias("moved")))
            colour, moved = new.select("vid", "c"), not new.where("moved").isEmpty()
            if not moved:
                break
        inner = cut(e.join(colour.select(F.col("vid").alias("src"), F.col("c").alias("a")), "src").join(colour.select(F.col("vid").alias("dst"), F.col("c").alias("b")), "dst").where("a = b").select("src", "dst"))
        found = front = cut(colour.where("vid = c"))
        while not front.isEmpty():  # back from each colour's root within the colour
            step = inner.join(front.select(F.col("vid").alias("dst"), "c"), "dst").select(F.col("src").alias("vid"), "c").distinct()
            front = cut(step.join(found, ["vid", "c"], "left_anti"))
            found = cut(found.union(front))
        comps.append(found.select("vid", F.col("c").alias("comp")))
        v = cut(v.join(found, "vid", "left_anti"))
        e = cut(e.join(v.withColumnRenamed("vid", "src"), "src", "left_semi").join(v.withColumnRenamed("vid", "dst"), "dst", "left_semi"))
    scc = comps[0]
    for c in comps[1:]:
        scc = scc.union(c)
    scc = cut(scc)
    a, b = scc.select(F.col("vid").alias("src"), F.col("comp").alias("a")), scc.select(F.col("vid").alias("dst"), F.col("comp").alias("b"))
    return scc, all_edges.join(a, "src").join(b, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()
