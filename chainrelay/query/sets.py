"""Reachability between sets of vertices, descendant paths over tags, and all descendants or ancestors of a vertex."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.contour.lookup import contour_lookup


def reach_join(a: DataFrame, b: DataFrame, index) -> DataFrame:
    """(u, v), u <> v, of vid sets a and b where v is reachable: the product is never formed, both meet on relays."""
    at = index.chain.select("vid", "cid", "oid")
    u, v = a.select("vid").distinct().join(at, "vid"), b.select("vid").distinct().join(at, "vid")
    out = index.label_out.select("cid", F.col("oid").alias("l_oid"), "relay", "entry_oid")
    into = index.label_in.select("cid", F.col("oid").alias("l_oid"), "relay", "exit_oid")
    x = u.join(out, "cid").where("l_oid >= oid").groupBy(F.col("vid").alias("u"), "relay").agg(F.min("entry_oid").alias("entry")).union(u.select("vid", "cid", "oid"))
    y = v.join(into, "cid").where("l_oid <= oid").groupBy(F.col("vid").alias("v"), "relay").agg(F.max("exit_oid").alias("leave")).union(v.select("vid", "cid", "oid"))
    return x.join(y, "relay").where("entry <= leave AND u <> v").select("u", "v").distinct()


def descendant_path(tags: list[str], vertices: DataFrame, index) -> DataFrame:
    """vid of vertices with the last tag that end a chain of descendants with the given tags."""
    at = vertices.where(F.col("tag") == tags[0]).select("vid").distinct()
    for tag in tags[1:]:
        at = reach_join(at, vertices.where(F.col("tag") == tag), index).select(F.col("v").alias("vid")).distinct()
    return at


def descendants(starts: DataFrame, contour: DataFrame, chain: DataFrame) -> DataFrame:
    """(vid, descendant): chains from the entry on, so the work follows the output."""
    points = starts.select("vid").join(chain, "vid").select(F.col("vid").alias("start"), "cid", "oid")
    on = contour_lookup(points, contour).select("start", F.col("relay").alias("cid"), F.col("entry_oid").alias("lo"))
    on = on.union(points.select("start", "cid", F.col("oid") + 1))
    return on.join(chain.select(F.col("vid").alias("descendant"), "cid", "oid"), "cid").where("oid >= lo").select(F.col("start").alias("vid"), "descendant")


def ancestors(ends: DataFrame, contour: DataFrame, chain: DataFrame) -> DataFrame:
    """(vid, ancestor): by the contour read backwards."""
    points = ends.select("vid").join(chain, "vid").select(F.col("vid").alias("end"), "cid", "oid")
    best = points.join(contour.select(F.col("q_cid").alias("cid"), "q_oid", F.col("p_cid").alias("other"), "p_oid"), "cid").where("q_oid <= oid").groupBy("end", "other").agg(F.max("p_oid").alias("hi"))
    best = best.select("end", F.col("other").alias("cid"), "hi").union(points.select("end", "cid", F.col("oid") - 1))
    return best.join(chain.select(F.col("vid").alias("ancestor"), "cid", "oid"), "cid").where("oid <= hi").select(F.col("end").alias("vid"), "ancestor")


def descendant_counts(starts: DataFrame, contour: DataFrame, chain: DataFrame) -> DataFrame:
    """(vid, descendants): how many vertices each reaches, itself left out, from entries and chain lengths without listing them."""
    points = starts.select("vid").distinct().join(chain, "vid").select(F.col("vid").alias("start"), "cid", "oid")
    on = contour_lookup(points, contour).select("start", F.col("relay").alias("cid"), F.col("entry_oid").alias("lo"))
    on = on.union(points.select("start", "cid", F.col("oid") + 1))
    size = chain.groupBy("cid").agg(F.max("oid").alias("size"))
    return on.join(size, "cid").groupBy(F.col("start").alias("vid")).agg(F.sum(F.col("size") - F.col("lo") + 1).cast("long").alias("descendants"))
