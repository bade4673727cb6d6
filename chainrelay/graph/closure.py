"""The full transitive closure, for baselines and tests only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.contour.columns import Reach, columns_of
from chainrelay.session import cut


def closure(edges: DataFrame, mode: str = "seminaive") -> DataFrame:
    """All (src, dst) with a path. seminaive lengthens new pairs by an edge; squaring joins pairs with pairs."""
    e = cut(edges.select("src", "dst").distinct())
    known = new = e
    while not new.isEmpty():
        if mode == "seminaive":
            step = new.join(e.select(F.col("src").alias("dst"), F.col("dst").alias("far")), "dst").select("src", F.col("far").alias("dst"))
        else:
            step = known.join(known.select(F.col("src").alias("dst"), F.col("dst").alias("far")), "dst").select("src", F.col("far").alias("dst"))
        new = cut(step.distinct().join(known, ["src", "dst"], "left_anti"))
        known = cut(known.union(new))
    return known


def among(closure: DataFrame, pairs: DataFrame) -> DataFrame:
    """Those of few pairs (src, dst) that are in the closure: the pairs go to the closure, which is many times as large, and not the other way round; where that is made by columns, they are tested there and no others are handed on."""
    if found := columns_of(closure, Reach.pairs):
        return found.among(pairs)
    return closure.join(F.broadcast(pairs.select("src", "dst").distinct()), ["src", "dst"], "left_semi").distinct()
