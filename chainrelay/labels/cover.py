"""Covers of the contour by relay graphs: strict greedy in one task for small inputs, batched rounds beyond that."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay.labels import local
from chainrelay.session import cut

SELECTION = "round int, relay long, p_vid long, q_vid long"
#: Candidates up to this many are covered strictly in one task (about 100 bytes each there); more go in batched rounds.
STRICT_ROWS = 500_000
#: A relay graph of more edges than this gets its cores by rounds of joins instead of in one task.
GIANT_EDGES = 2_000_000


def _strict(candidates: DataFrame, run) -> DataFrame:
    def cover(pdf: pd.DataFrame) -> pd.DataFrame:
        relays: dict = {}
        for r, p, q in zip(pdf["relay"].tolist(), pdf["p_vid"].tolist(), pdf["q_vid"].tolist(), strict=True):
            relays.setdefault(r, []).append((p, q))
        return pd.DataFrame(run(relays), columns=["round", "relay", "p_vid", "q_vid"])

    return candidates.select("relay", "p_vid", "q_vid").groupBy(F.lit(1).alias("all")).applyInPandas(cover, SELECTION)


def cover_greedy(candidates: DataFrame, densest: str = "peel") -> DataFrame:
    """Basic greedy cover; densest: peel, exact or core. For small inputs."""
    return _strict(candidates, lambda relays: local.cover_greedy(relays, densest))


def cover_ranked(candidates: DataFrame, batch: bool | None = None, eps: float = 0.25) -> DataFrame:
    """Cover by top cores with rank bounds; batch None: strict up to STRICT_ROWS candidates, batched beyond."""
    if batch is None:
        batch = candidates.limit(STRICT_ROWS + 1).count() > STRICT_ROWS
    return cover_batched(candidates, eps) if batch else _strict(candidates, local.cover_ranked)


def _cored(pdf: pd.DataFrame) -> pd.DataFrame:
    found = local.cores(list(zip(pdf["p_vid"].tolist(), pdf["q_vid"].tolist(), strict=True)))
    return pd.DataFrame([(pdf["relay"].iloc[0], "out" if s == 0 else "in", v, c) for (s, v), c in found.items()], columns=["relay", "side", "vid", "core"])


def core_numbers(candidates: DataFrame, giant: int = GIANT_EDGES) -> DataFrame:
    """relay, side, vid, core of every vertex of every relay graph."""
    sizes = candidates.groupBy("relay").agg(F.count("*").alias("n"))
    big = sizes.where(F.col("n") > giant).select("relay")
    small = candidates.join(big, "relay", "left_anti").groupBy("relay").applyInPandas(_cored, "relay long, side string, vid long, core int")
    if big.isEmpty():
        return small
    return small.union(core_numbers_rounds(candidates.join(big, "relay", "left_semi")))


def core_numbers_rounds(candidates: DataFrame) -> DataFrame:
    """Core numbers as a fixpoint of h-indices over all relays at once: no relay graph is in one task.

    A vertex's neighbours with estimate at least x are counted by estimate, so a group holds distinct estimates and not neighbours.
    """
    pairs = cut(candidates.select("relay", F.col("p_vid").alias("p"), F.col("q_vid").alias("q")))
    both = pairs.select("relay", F.lit("out").alias("side"), F.col("p").alias("vid"), F.lit("in").alias("side2"), F.col("q").alias("vid2"))
    both = cut(both.union(pairs.select("relay", F.lit("in"), "q", F.lit("out"), "p")))
    est = cut(both.groupBy("relay", "side", "vid").agg(F.count("*").cast("int").alias("core")))
    while True:
        other = est.select("relay", F.col("side").alias("side2"), F.col("vid").alias("vid2"), F.col("core").alias("theirs"))
        met = both.join(other, ["relay", "side2", "vid2"]).groupBy("relay", "side", "vid", "theirs").agg(F.count("*").alias("n"))
        down = Window.partitionBy("relay", "side", "vid").orderBy(F.col("theirs").desc())
        h = met.withColumn("above", F.sum("n").over(down)).groupBy("relay", "side", "vid").agg(F.max(F.least("theirs", "above")).cast("int").alias("h"))
        new = cut(est.join(h, ["relay", "side", "vid"]).select("relay", "side", "vid", F.least("core", "h").alias("core"), (F.col("h") < F.col("core")).alias("moved")))
        est = new.select("relay", "side", "vid", "core")
        if new.where("moved").isEmpty():
            return est


def top_core(candidates: DataFrame, core: DataFrame | None = None) -> DataFrame:
    """relay, rank, p_vid, q_vid: the pairs of each relay graph's core of largest number."""
    core = core_numbers(candidates) if core is None else core
    rank = core.groupBy("relay").agg(F.max("core").alias("rank"))
    top = core.join(rank, "relay").where("core = rank")
    p = top.where("side = 'out'").select("relay", F.col("vid").alias("p_vid"), "rank")
    q = top.where("side = 'in'").select("relay", F.col("vid").alias("q_vid"))
    return candidates.select("relay", "p_vid", "q_vid").join(p, ["relay", "p_vid"]).join(q, ["relay", "q_vid"]).select("relay", "rank", "p_vid", "q_vid")


def cover_batched(candidates: DataFrame, eps: float = 0.25) -> DataFrame:
    """Rounds over rank buckets: all relays whose top core is within 1 + eps of the best give theirs at once.

    A pair that several give goes to the smallest relay; a relay that keeps too little of its density waits, but the smallest relay of a round never does. Only relays that lost
    pairs are computed anew.
    """
    left = cut(candidates.select("relay", "p_vid", "q_vid").distinct())
    tops = cut(top_core(left))
    turn, out = 0, None
    while not left.isEmpty():
        turn += 1
        best = tops.agg(F.max("rank")).first()[0]
        offered = tops.where(F.col("rank") * (1 + eps) >= best)
        own = offered.withColumn("first", F.min("relay").over(Window.partitionBy("p_vid", "q_vid"))).where("relay = first").drop("first")
        dense = own.groupBy("relay").agg((F.count("*") / (F.countDistinct("p_vid") + F.countDistinct("q_vid"))).alias("kept"))
        least = dense.agg(F.min("relay").alias("smallest"))
        good = dense.join(F.broadcast(least)).where((F.col("kept") >= best / (2 * (1 + eps)) / 2) | (F.col("relay") == F.col("smallest"))).select("relay")
        taken = cut(own.join(good, "relay", "left_semi").select(F.lit(turn).alias("round"), "relay", "p_vid", "q_vid"))
        out = taken if out is None else out.union(taken)
        gone = taken.select("p_vid", "q_vid")
        touched = left.join(gone, ["p_vid", "q_vid"], "left_semi").select("relay").distinct()
        left = cut(left.join(gone, ["p_vid", "q_vid"], "left_anti"))
        tops = cut(tops.join(touched, "relay", "left_anti").union(top_core(left.join(touched, "relay", "left_semi"))))
    return out if out is not None else candidates.select(F.lit(0).alias("round"), "relay", "p_vid", "q_vid").limit(0)


def relay_ratio(candidates: DataFrame) -> DataFrame:
    """relay, covered, weight, ratio of each whole relay graph."""
    sums = candidates.groupBy("relay").agg(F.count("*").alias("covered"), (F.countDistinct("p_vid") + F.countDistinct("q_vid")).alias("weight"))
    return sums.withColumn("ratio", F.round(F.col("covered") / F.col("weight"), 9))


def densest(candidates: DataFrame, how: str = "exact") -> DataFrame:
    """relay, p_vid, q_vid of each relay graph's densest subgraph: exact, peel (half the best at least), or core."""

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        found = local.PICK[how](sorted(zip(pdf["p_vid"].tolist(), pdf["q_vid"].tolist(), strict=True)))
        return pd.DataFrame([(pdf["relay"].iloc[0], p, q) for p, q in found], columns=["relay", "p_vid", "q_vid"])

    return candidates.groupBy("relay").applyInPandas(one, "relay long, p_vid long, q_vid long")


def densest_batch_peel(candidates: DataFrame, eps: float = 0.1) -> DataFrame:
    """The same within 2 (1 + eps) by rounds: all vertices of at most (1 + eps) x the mean degree go at once; the densest stage is kept."""
    left = cut(candidates.select("relay", "p_vid", "q_vid").distinct())
    stages, best, turn = [], None, 0
    while not left.isEmpty():
        p, q = left.groupBy("relay", "p_vid").agg(F.count("*").alias("dp")), left.groupBy("relay", "q_vid").agg(F.count("*").alias("dq"))
        size = left.groupBy("relay").agg(F.count("*").alias("m"), (F.countDistinct("p_vid") + F.countDistinct("q_vid")).alias("n"))
        stages.append(left)
        one = size.select("relay", F.lit(turn).alias("turn"), (F.col("m") / F.col("n")).alias("density"))
        best = one if best is None else best.union(one)
        limit = (1 + eps) * 2 * F.col("m") / F.col("n")
        left = cut(left.join(p, ["relay", "p_vid"]).join(q, ["relay", "q_vid"]).join(size, "relay").where((F.col("dp") > limit) & (F.col("dq") > limit)).select("relay", "p_vid", "q_vid"))
        turn += 1
    if best is None:
        return left
    pick = best.groupBy("relay").agg(F.max_by("turn", F.struct("density", -F.col("turn"))).alias("turn"))
    out = None
    for i, s in enumerate(stages):
        one = s.join(pick.where(F.col("turn") == i).select("relay"), "relay", "left_semi")
        out = one if out is None else out.union(one)
    return out
