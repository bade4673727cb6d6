"""Reachability of a batch of pairs: by scanning labels, by segments, or straight from the contour."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay.contour.lookup import contour_lookup

BLOCK = 256


def locate(queries: DataFrame, chain: DataFrame) -> DataFrame:
    """qid, u, v with the chain places of both ends (u_cid, u_oid, v_cid, v_oid). A pair with an unknown end is left out."""
    a = chain.select(F.col("vid").alias("u"), F.col("cid").alias("u_cid"), F.col("oid").alias("u_oid"))
    b = chain.select(F.col("vid").alias("v"), F.col("cid").alias("v_cid"), F.col("oid").alias("v_oid"))
    return queries.select("qid", "u", "v").join(a, "u").join(b, "v").select("qid", "u", "v", "u_cid", "u_oid", "v_cid", "v_oid")


def same_chain(located: DataFrame) -> DataFrame:
    """located with known: true or false for pairs on one chain, null else."""
    return located.withColumn("known", F.when(F.col("u_cid") == F.col("v_cid"), F.col("u_oid") <= F.col("v_oid")))


def level_filter(located: DataFrame, topo: DataFrame) -> DataFrame:
    """Pairs whose start isn't higher than their end are decided as unreachable, unless they are on one chain."""
    a, b = topo.select(F.col("vid").alias("u"), F.col("height").alias("hu")), topo.select(F.col("vid").alias("v"), F.col("height").alias("hv"))
    marked = located.join(a, "u").join(b, "v")
    return marked.withColumn("known", F.coalesce("known", F.when(F.col("hu") <= F.col("hv"), False))).drop("hu", "hv")


def scan_entries(located: DataFrame, label_out: DataFrame) -> DataFrame:
    """qid, relay, entry: the best entry over own-chain vertices at or after u, and u's own place."""
    labels = label_out.select(F.col("cid").alias("u_cid"), "oid", "relay", "entry_oid")
    met = located.join(labels, "u_cid").where("oid >= u_oid").groupBy("qid", "relay").agg(F.min("entry_oid").alias("entry"))
    return met.union(located.select("qid", "u_cid", "u_oid"))


def scan_exits(located: DataFrame, label_in: DataFrame) -> DataFrame:
    """qid, relay, leave: the best exit over own-chain vertices at or before v, and v's own place."""
    labels = label_in.select(F.col("cid").alias("v_cid"), "oid", "relay", "exit_oid")
    met = located.join(labels, "v_cid").where("oid <= v_oid").groupBy("qid", "relay").agg(F.max("exit_oid").alias("leave"))
    return met.union(located.select("qid", "v_cid", "v_oid"))


def matched(entries: DataFrame, exits: DataFrame) -> DataFrame:
    """qid of pairs that some relay joins."""
    return entries.join(exits, ["qid", "relay"]).where("entry <= leave").select("qid").distinct()


def answered(queries: DataFrame, located: DataFrame, hits: DataFrame) -> DataFrame:
    """qid, u, v, reachable for every query."""
    known = located.where("known IS NOT NULL").select("qid", "known")
    both = queries.select("qid", "u", "v").join(hits.withColumn("hit", F.lit(True)), "qid", "left").join(known, "qid", "left")
    return both.select("qid", "u", "v", F.coalesce("known", "hit", F.lit(False)).alias("reachable"))


def _open(queries: DataFrame, chain: DataFrame, topo: DataFrame | None) -> DataFrame:
    found = same_chain(locate(queries, chain))
    return found if topo is None else level_filter(found, topo)


def reach_scan(queries: DataFrame, index, topo: DataFrame | None = None) -> DataFrame:
    found = _open(queries, index.chain, topo)
    todo = found.where("known IS NULL")
    return answered(queries, found, matched(scan_entries(todo, index.label_out), scan_exits(todo, index.label_in)))


def segments_out(label_out: DataFrame) -> DataFrame:
    """cid, lo, hi, labels: from each position, until the next labelled vertex of a relay, that vertex's entry holds. Equal ranges are one row."""
    w = Window.partitionBy("cid", "relay").orderBy("oid")
    cut = label_out.select("cid", (F.lag("oid", 1, 0).over(w) + 1).alias("lo"), F.col("oid").alias("hi"), F.struct("relay", "entry_oid").alias("x"))
    return merge_segments(cut)


def segments_in(label_in: DataFrame, chain: DataFrame) -> DataFrame:
    """cid, lo, hi, labels: the mirror image; the last range of a relay ends with the chain."""
    size = chain.groupBy("cid").agg(F.max("oid").alias("size"))
    w = Window.partitionBy("cid", "relay").orderBy("oid")
    cut = label_in.join(size, "cid").select("cid", F.col("oid").alias("lo"), F.coalesce(F.lead("oid").over(w) - 1, F.col("size")).alias("hi"), F.struct("relay", "exit_oid").alias("x"))
    return merge_segments(cut)


def merge_segments(cut: DataFrame) -> DataFrame:
    return cut.groupBy("cid", "lo", "hi").agg(F.array_sort(F.collect_list("x")).alias("labels"))


def stab(located: DataFrame, segments: DataFrame, cid: str, oid: str, block: int = BLOCK) -> DataFrame:
    """qid and the labels of every segment of its chain that holds its position; both sides meet on (chain, block)."""
    spread = segments.withColumn("block", F.explode(F.expr(f"sequence(lo div {block}, hi div {block})"))).withColumnRenamed("cid", cid)
    at = located.withColumn("block", F.expr(f"CAST({oid} div {block} AS BIGINT)"))
    return at.join(spread, [cid, "block"]).where(f"lo <= {oid} AND {oid} <= hi").select("qid", F.explode("labels").alias("x"))


def reach_segment(queries: DataFrame, index, topo: DataFrame | None = None) -> DataFrame:
    found = _open(queries, index.chain, topo)
    todo = found.where("known IS NULL")
    x = stab(todo, index.seg_out, "u_cid", "u_oid").select("qid", "x.relay", F.col("x.entry_oid").alias("entry")).union(todo.select("qid", "u_cid", "u_oid"))
    y = stab(todo, index.seg_in, "v_cid", "v_oid").select("qid", "x.relay", F.col("x.exit_oid").alias("leave")).union(todo.select("qid", "v_cid", "v_oid"))
    return answered(queries, found, matched(x, y))


def reach_segment_sorted(queries: DataFrame, index) -> DataFrame:
    """The same for low latency: each chain's labels as sorted arrays, searched by halving in an Arrow function, chain by chain with its queries."""
    import numpy as np
    import pandas as pd

    found = same_chain(locate(queries, index.chain))
    todo = found.where("known IS NULL")

    def best(side: str):
        def run(key, q: pd.DataFrame, labels: pd.DataFrame) -> pd.DataFrame:
            out = []
            for relay, own in labels.sort_values("oid").groupby("relay"):
                oid, val = own["oid"].to_numpy(), own["val"].to_numpy()
                at = np.searchsorted(oid, q["oid"].to_numpy(), side="left") if side == "out" else np.searchsorted(oid, q["oid"].to_numpy(), side="right") - 1
                ok = (at < len(oid)) if side == "out" else (at >= 0)
                out.append(pd.DataFrame({"qid": q["qid"].to_numpy()[ok], "relay": relay, "val": val[at[ok]]}))
            return pd.concat(out) if out else pd.DataFrame({"qid": [], "relay": [], "val": []})

        return run

    u = todo.select("qid", F.col("u_cid").alias("cid"), F.col("u_oid").alias("oid"))
    v = todo.select("qid", F.col("v_cid").alias("cid"), F.col("v_oid").alias("oid"))
    lo = index.label_out.select("cid", "oid", "relay", F.col("entry_oid").alias("val"))
    li = index.label_in.select("cid", "oid", "relay", F.col("exit_oid").alias("val"))
    shape = "qid long, relay long, val int"
    x = u.groupBy("cid").cogroup(lo.groupBy("cid")).applyInPandas(best("out"), shape).withColumnRenamed("val", "entry").union(u)
    y = v.groupBy("cid").cogroup(li.groupBy("cid")).applyInPandas(best("in"), shape).withColumnRenamed("val", "leave").union(v)
    return answered(queries, found, matched(x, y))


def reach_by_contour(queries: DataFrame, contour: DataFrame, chain: DataFrame) -> DataFrame:
    """No labels: what u first reaches of v's chain, compared with v."""
    found = same_chain(locate(queries, chain))
    points = found.where("known IS NULL").select("qid", "v_cid", "v_oid", F.col("u_cid").alias("cid"), F.col("u_oid").alias("oid"))
    hits = contour_lookup(points, contour).where("relay = v_cid AND entry_oid <= v_oid").select("qid").distinct()
    return answered(queries, found, hits)


def witness(queries: DataFrame, index) -> DataFrame:
    """qid, relay, entry, leave: for each pair that is reachable over a relay the smallest such relay."""
    todo = locate(queries, index.chain)
    met = scan_entries(todo, index.label_out).join(scan_exits(todo, index.label_in), ["qid", "relay"]).where("entry <= leave")
    return met.groupBy("qid").agg(F.min_by(F.struct("entry", "leave"), "relay").alias("x"), F.min("relay").alias("relay")).select("qid", "relay", "x.entry", "x.leave")


def touched_rows(queries: DataFrame, index) -> DataFrame:
    """metric, value: label rows that a batch reads by scan and by segments, in all."""
    todo = locate(queries, index.chain)
    a = todo.join(index.label_out.select(F.col("cid").alias("u_cid"), "oid"), "u_cid").where("oid >= u_oid").agg(F.count("*").alias("n"))
    b = todo.join(index.label_in.select(F.col("cid").alias("v_cid"), "oid"), "v_cid").where("oid <= v_oid").agg(F.count("*").alias("n"))
    c = stab(todo, index.seg_out, "u_cid", "u_oid").agg(F.count("*").alias("n"))
    d = stab(todo, index.seg_in, "v_cid", "v_oid").agg(F.count("*").alias("n"))
    scan = a.union(b).agg(F.sum("n").alias("value")).select(F.lit("scan").alias("metric"), "value")
    return scan.union(c.union(d).agg(F.sum("n").alias("value")).select(F.lit("segment").alias("metric"), "value"))


def reaches(index, u: int, v: int) -> bool:
    """One pair, by a one-row batch."""
    spark = index.chain.sparkSession
    return bool(reach_scan(spark.createDataFrame([(0, u, v)], "qid long, u long, v long"), index).first()["reachable"])


def chosen(queries: DataFrame, index, limit: float = 8.0) -> DataFrame:
    """Scan where chains hold few labels each, segments where they hold many; labels per chain decide, as both are exact."""
    row = index.label_out.groupBy("cid").count().agg(F.avg("count")).first()[0] or 0.0
    return reach_scan(queries, index) if row <= limit else reach_segment(queries, index)
