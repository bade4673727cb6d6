"""Online search: breadth first for a whole batch by joins, depth first in an Arrow function over a shared adjacency."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.session import cut

#: Edges up to this many are sent to every executor for depth-first search (16 bytes each); more are refused.
DFS_EDGES = 5_000_000


def reach_bfs(queries: DataFrame, edges: DataFrame) -> DataFrame:
    """One frontier join a level for all pairs; pairs leave once they are answered."""
    e = cut(edges.select(F.col("src").alias("at"), F.col("dst").alias("next")))
    todo = queries.select("qid", "u", "v")
    hits = cut(todo.where("u = v").select("qid"))
    front = seen = cut(todo.where("u <> v").select("qid", "v", F.col("u").alias("at")))
    while not front.isEmpty():
        step = front.join(e, "at").select("qid", "v", F.col("next").alias("at")).distinct()
        step = cut(step.join(seen, ["qid", "v", "at"], "left_anti"))
        found = cut(step.where("at = v").select("qid"))
        hits = hits.union(found)
        front = cut(step.join(found, "qid", "left_anti"))
        seen = cut(seen.join(found, "qid", "left_anti").union(front))
    return todo.join(hits.withColumn("hit", F.lit(True)), "qid", "left").select("qid", "u", "v", F.coalesce("hit", F.lit(False)).alias("reachable"))


def reach_dfs(queries: DataFrame, edges: DataFrame) -> DataFrame:
    """For small graphs: every executor holds the adjacency, sorted by start, and searches pair by pair."""
    rows = edges.select("src", "dst").limit(DFS_EDGES + 1).toPandas()
    if len(rows) > DFS_EDGES:
        raise ValueError(f"depth-first search is for {DFS_EDGES} edges at most")
    order = np.lexsort((rows["dst"], rows["src"]))
    held = queries.sparkSession.sparkContext.broadcast((rows["src"].to_numpy()[order], rows["dst"].to_numpy()[order]))

    @F.pandas_udf("boolean")
    def found(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        src, dst = held.value
        for us, vs in parts:
            out = []
            for u, v in zip(us, vs, strict=True):
                stack, seen, hit = [u], {u}, u == v
                while stack and not hit:
                    a = stack.pop()
                    for b in dst[np.searchsorted(src, a) : np.searchsorted(src, a, side="right")]:
                        if b == v:
                            hit = True
                            break
                        if b not in seen:
                            seen.add(b)
                            stack.append(b)
                out.append(hit)
            yield pd.Series(out, dtype=bool)

    return queries.select("qid", "u", "v", found("u", "v").alias("reachable"))
