"""Hub labelling: each vertex keeps hubs that it reaches and hubs that reach it; a pair is reachable if they share one."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.labels.cover import cover_greedy, cover_ranked


def hub_candidates(closure: DataFrame, vertices: DataFrame) -> DataFrame:
    """relay (the hub), p_vid, q_vid: every reachable pair with every vertex between, its ends included. Far larger than the closure."""
    own = vertices.select(F.col("vid").alias("src"), F.col("vid").alias("dst"))
    all_ = closure.select("src", "dst").union(own)
    into, out = all_.select(F.col("src").alias("p_vid"), F.col("dst").alias("relay")), all_.select(F.col("src").alias("relay"), F.col("dst").alias("q_vid"))
    return into.join(out, "relay").where("p_vid <> q_vid").select("relay", "p_vid", "q_vid")


def hub_build(closure: DataFrame, vertices: DataFrame, densest: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(vid, hub) for reaching and (vid, hub) for being reached, by greedy cover of the closure; a vertex is its own hub without a label."""
    found = hub_candidates(closure, vertices)
    chosen = cover_ranked(found) if densest is None else cover_greedy(found, densest)
    out = chosen.where("p_vid <> relay").select(F.col("p_vid").alias("vid"), F.col("relay").alias("hub")).distinct()
    return out, chosen.where("q_vid <> relay").select(F.col("q_vid").alias("vid"), F.col("relay").alias("hub")).distinct()


def hub_pruned(edges: DataFrame, vertices: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Without a bound on size: hubs by falling degree, each searched both ways and pruned where earlier hubs already answer. One task."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        near: tuple[dict, dict] = ({}, {})
        every = set(pdf.loc[pdf["dst"].isna(), "src"].astype(int))
        for s, d in pdf.dropna()[["src", "dst"]].astype(int).itertuples(index=False):
            near[0].setdefault(s, []).append(d)
            near[1].setdefault(d, []).append(s)
            every |= {s, d}
        labels: tuple[dict, dict] = ({v: set() for v in every}, {v: set() for v in every})  # hubs reached, hubs that reach
        degree = lambda v: len(near[0].get(v, ())) * len(near[1].get(v, ()))
        rows = []
        for h in sorted(every, key=lambda v: (-degree(v), v)):
            for way in (0, 1):  # along edges: h reaches w, so w is reached from h
                stack, seen = [h], {h}
                while stack:
                    a = stack.pop()
                    for w in near[way].get(a, ()):
                        if w in seen:
                            continue
                        seen.add(w)
                        x, y = (h, w) if way == 0 else (w, h)
                        if (labels[0][x] | {x}) & (labels[1][y] | {y}):
                            continue
                        labels[1 - way][w].add(h)
                        rows.append((1 - way, w, h))
                        stack.append(w)
        return pd.DataFrame(rows, columns=["side", "vid", "hub"])

    rows = edges.select("src", "dst").union(vertices.select("vid", F.lit(None).cast("long")))
    both = rows.groupBy(F.lit(1).alias("all")).applyInPandas(run, "side int, vid long, hub long")
    return both.where("side = 0").select("vid", "hub"), both.where("side = 1").select("vid", "hub")


def reach_hub(queries: DataFrame, hubs: tuple[DataFrame, DataFrame]) -> DataFrame:
    out, into = hubs
    q = queries.select("qid", "u", "v")
    x = q.join(out.withColumnRenamed("vid", "u"), "u").select("qid", "hub").union(q.select("qid", "u"))
    y = q.join(into.withColumnRenamed("vid", "v"), "v").select("qid", "hub").union(q.select("qid", "v"))
    hit = x.join(y, ["qid", "hub"], "left_semi").select("qid").distinct().withColumn("hit", F.lit(True))
    return q.join(hit, "qid", "left").select("qid", "u", "v", F.coalesce("hit", F.lit(False)).alias("reachable"))
