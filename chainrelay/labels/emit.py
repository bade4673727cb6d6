"""Labels of a selection, their checks, and the label costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.graph.closure import among
from chainrelay.labels.candidates import relay_join
from chainrelay.session import cut


def emit_labels(selection: DataFrame, candidates: DataFrame, chain: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vid, cid, oid, relay, entry_oid) and (vid, cid, oid, relay, exit_oid); a relay's own vertices need none."""
    full = candidates.join(selection.select("relay", "p_vid", "q_vid").distinct(), ["relay", "p_vid", "q_vid"], "left_semi")
    at = chain.select("vid", "cid", "oid")
    out = full.select(F.col("p_vid").alias("vid"), "relay", "entry_oid").distinct().join(at, "vid").where("cid <> relay").select("vid", "cid", "oid", "relay", "entry_oid")
    into = full.select(F.col("q_vid").alias("vid"), "relay", "exit_oid").distinct().join(at, "vid").where("cid <> relay").select("vid", "cid", "oid", "relay", "exit_oid")
    return out, into


def with_own(label_out: DataFrame, label_in: DataFrame, chain: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Labels with each vertex's place on its own chain, which is never stored."""
    own = chain.selectExpr("vid", "cid", "oid", "cid AS relay", "oid AS at")
    return label_out.union(own), label_in.union(own)


def uncovered(contour: DataFrame, label_out: DataFrame, label_in: DataFrame, chain: DataFrame) -> DataFrame:
    """Contour pairs that no relay joins: empty for a complete labelling."""
    joined = relay_join(*with_own(label_out, label_in, chain)).select(F.col("u").alias("p_vid"), F.col("v").alias("q_vid"))
    return contour.join(joined, ["p_vid", "q_vid"], "left_anti")


def check_labels(label_out: DataFrame, label_in: DataFrame, contour: DataFrame, chain: DataFrame, closure: DataFrame) -> DataFrame:
    """check, violations: labels sound and unique, each a contour cell, monotone along chains, and the contour covered."""
    from pyspark.sql.window import Window

    spot = chain.select(F.col("cid").alias("relay"), F.col("oid").alias("at"), F.col("vid").alias("r_vid"))
    reach_out = label_out.join(spot.withColumnRenamed("at", "entry_oid"), ["relay", "entry_oid"]).select(F.col("vid").alias("src"), F.col("r_vid").alias("dst"))
    reach_in = label_in.join(spot.withColumnRenamed("at", "exit_oid"), ["relay", "exit_oid"]).select(F.col("r_vid").alias("src"), F.col("vid").alias("dst"))
    true = cut(among(closure, reach_out.union(reach_in)))
    cells = contour.select(F.col("p_vid").alias("src"), F.col("q_vid").alias("dst"))
    w = Window.partitionBy("cid", "relay").orderBy("oid")
    checks = [
        ("entry_sound", reach_out.join(true, ["src", "dst"], "left_anti")), ("exit_sound", reach_in.join(true, ["src", "dst"], "left_anti")),
        ("entry_unique", label_out.groupBy("vid", "relay").count().where("count > 1")), ("exit_unique", label_in.groupBy("vid", "relay").count().where("count > 1")),
        ("entry_in_contour", reach_out.join(cells, ["src", "dst"], "left_anti")), ("exit_in_contour", reach_in.join(cells, ["src", "dst"], "left_anti")),
        ("entry_monotone", label_out.withColumn("prev", F.lag("entry_oid").over(w)).where("prev >= entry_oid")), ("exit_monotone", label_in.withColumn("prev", F.lag("exit_oid").over(w)).where("prev >= exit_oid")),
        ("covered", uncovered(contour, label_out, label_in, chain)),
    ]
    out = None
    for name, bad in checks:
        one = bad.agg(F.count("*").alias("violations")).select(F.lit(name).alias("check"), "violations")
        out = one if out is None else out.union(one)
    return out


def costs(selection: DataFrame, label_out: DataFrame, label_in: DataFrame) -> DataFrame:
    """metric, value: cost_weighted counts all vertices of the chosen subgraphs, relay members too; cost_explicit the stored labels."""
    chosen = selection.select("relay", F.explode(F.array(F.struct(F.lit(0).alias("s"), F.col("p_vid").alias("v")), F.struct(F.lit(1).alias("s"), F.col("q_vid").alias("v")))).alias("x")).distinct()
    stored = label_out.select("vid").union(label_in.select("vid"))
    return chosen.agg(F.count("*").alias("value")).select(F.lit("cost_weighted").alias("metric"), "value").union(stored.agg(F.count("*").alias("value")).select(F.lit("cost_explicit").alias("metric"), "value"))


def label_single_chain(closure: DataFrame, members: DataFrame) -> DataFrame:
    """side, vid, at: with one chain (vid, oid) as the only relay, the place where others enter it and where they are left for."""
    entry = closure.join(members.select(F.col("vid").alias("dst"), "oid"), "dst").groupBy(F.col("src").alias("vid")).agg(F.min("oid").alias("at"))
    leave = closure.join(members.select(F.col("vid").alias("src"), "oid"), "src").groupBy(F.col("dst").alias("vid")).agg(F.max("oid").alias("at"))
    own = members.select("vid")
    return entry.join(own, "vid", "left_anti").select(F.lit("out").alias("side"), "vid", "at").union(leave.join(own, "vid", "left_anti").select(F.lit("in"), "vid", "at"))
