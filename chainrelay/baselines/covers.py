"""Covers with compressed closures: by chains, by spanning-tree intervals, and by a tree of paths.

The tree of paths is our reconstruction: paths of a minimum path cover, each with at most one parent path, the pair with most edges first. Along the edges between
a path and its parent, with own path first, a depth-first search numbers vertices so that within a subtree of paths a larger number means reachable.
"""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.contour.staircase import first_reach
from chainrelay.session import cut


def chaincover_build(closure: DataFrame, chain: DataFrame) -> DataFrame:
    """vid, relay, entry_oid: the first reach of every vertex on every other chain, stored whole."""
    return first_reach(closure, chain)


def reach_chaincover(queries: DataFrame, frontier: DataFrame, chain: DataFrame) -> DataFrame:
    q = queries.select("qid", "u", "v")
    a = chain.select(F.col("vid").alias("u"), F.col("cid").alias("uc"), F.col("oid").alias("uo"))
    b = chain.select(F.col("vid").alias("v"), F.col("cid").alias("relay"), F.col("oid").alias("vo"))
    met = q.join(a, "u").join(b, "v").join(frontier.select(F.col("vid").alias("u"), "relay", "entry_oid"), ["u", "relay"], "left")
    return met.select("qid", "u", "v", F.coalesce(F.when(F.col("uc") == F.col("relay"), F.col("uo") <= F.col("vo")).otherwise(F.col("entry_oid") <= F.col("vo")), F.lit(False)).alias("reachable"))


def treecover_build(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """vid, post, intervals: a spanning forest numbered in postorder; each vertex has its subtree's interval and what its successors have, merged. One task."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        every = sorted(pdf.loc[pdf["dst"].isna(), "src"].astype(int))
        after: dict = {v: [] for v in every}
        parent: dict = {}
        for s, d in pdf.dropna()[["src", "dst"]].astype(int).itertuples(index=False):
            after[s].append(d)
            parent[d] = min(s, parent.get(d, s))
        children: dict = {v: [] for v in every}
        for d, s in parent.items():
            children[s].append(d)
        post, low, n = {}, {}, 0
        for root in (v for v in every if v not in parent):
            stack = [(root, iter(sorted(children[root])))]
            start = {root: n + 1}
            while stack:
                v, rest = stack[-1]
                w = next(rest, None)
                if w is None:
                    n += 1
                    post[v], low[v] = n, start[v]
                    stack.pop()
                else:
                    start[w] = n + 1
                    stack.append((w, iter(sorted(children[w]))))
        done: dict = {}
        for root in every:  # successors first
            stack = [root]
            while stack:
                v = stack[-1]
                wait = [w for w in after[v] if w not in done]
                if v in done:
                    stack.pop()
                elif wait:
                    stack.extend(wait)
                else:
                    merged: list = []
                    for a, b in sorted([(low[v], post[v]), *(x for w in after[v] for x in done[w])]):
                        if merged and a <= merged[-1][1] + 1:
                            merged[-1] = (merged[-1][0], max(b, merged[-1][1]))
                        else:
                            merged.append((a, b))
                    done[v] = merged
                    stack.pop()
        return pd.DataFrame([(v, post[v], a, b) for v in every for a, b in done[v]], columns=["vid", "post", "lo", "hi"])

    rows = edges.select("src", "dst").union(vertices.select("vid", F.lit(None).cast("long")).distinct())
    return rows.groupBy(F.lit(1).alias("all")).applyInPandas(run, "vid long, post int, lo int, hi int")


def reach_treecover(queries: DataFrame, cover: DataFrame) -> DataFrame:
    q = queries.select("qid", "u", "v")
    met = q.join(cover.select(F.col("vid").alias("u"), "lo", "hi"), "u").join(cover.select(F.col("vid").alias("v"), "post").distinct(), "v")
    return met.groupBy("qid", "u", "v").agg(F.bool_or((F.col("lo") <= F.col("post")) & (F.col("post") <= F.col("hi"))).alias("reachable"))


@dataclass
class PathTree:
    place: DataFrame  # vid, cid, oid, x, lo, hi: own number, and the interval of its path among paths
    rest: DataFrame  # vid, relay, entry_oid: first reaches that the tree doesn't imply


def pathtree_place(edges: DataFrame, paths: DataFrame) -> DataFrame:
    """vid, cid, oid, x, lo, hi. Path pairs are weighed by joins; the tree and its numbering are made in one task."""
    at = lambda c: paths.select(F.col("vid").alias(c), F.col("cid").alias(f"{c}_c"), F.col("oid").alias(f"{c}_o"))
    rows = edges.join(at("src"), "src").join(at("dst"), "dst").select("src", "src_c", "dst", "dst_c")
    rows = rows.union(paths.select(F.col("vid"), F.col("cid"), F.lit(None).cast("long"), F.col("oid").cast("long")))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        own, path_of = {}, {}
        for r in pdf[pdf["dst"].isna()].sort_values(["src_c", "dst_c"]).itertuples():
            own.setdefault(int(r.src_c), []).append(int(r.src))
            path_of[int(r.src)] = int(r.src_c)
        links = pdf.dropna()[["src", "src_c", "dst", "dst_c"]].astype(int)
        across = links[links["src_c"] != links["dst_c"]]
        weight = across.groupby(["src_c", "dst_c"]).size().sort_index().sort_values(ascending=False, kind="stable")
        parent: dict = {}

        def root(p: int) -> int:
            while p in parent:
                p = parent[p]
            return p

        for (a, b), _ in weight.items():
            if b not in parent and root(a) != b:
                parent[b] = a
        children: dict = {p: [] for p in own}
        for b, a in parent.items():
            children[a].append(b)
        lo, hi, order, n = {}, {}, [], 0
        for top in sorted(p for p in own if p not in parent):
            stack = [(top, False)]
            while stack:
                p, closed = stack.pop()
                if closed:
                    hi[p] = n
                    continue
                n += 1
                lo[p] = n
                order.append(p)
                stack.append((p, True))
                stack.extend((c, False) for c in sorted(children[p], reverse=True))
        down: dict = {}
        for s, sc, d, dc in across.itertuples(index=False):
            if parent.get(dc) == sc:
                down.setdefault(s, []).append(d)
        follow = {a: b for vs in own.values() for a, b in zip(vs, vs[1:], strict=False)}
        x, left = {}, len(path_of)
        for p in order:
            for first in own[p]:
                if first in x:
                    continue
                stack, opened = [(first, iter(([follow[first]] if first in follow else []) + sorted(down.get(first, ()))))], {first}
                while stack:
                    v, rest = stack[-1]
                    w = next((w for w in rest if w not in x and w not in opened), None)
                    if w is None:
                        x[v], left = left, left - 1
                        stack.pop()
                    else:
                        opened.add(w)
                        stack.append((w, iter(([follow[w]] if w in follow else []) + sorted(down.get(w, ())))))
        return pd.DataFrame([(v, p, i + 1, x[v], lo[p], hi[p]) for p, vs in own.items() for i, v in enumerate(vs)], columns=["vid", "cid", "oid", "x", "lo", "hi"])

    return rows.groupBy(F.lit(1).alias("all")).applyInPandas(run, "vid long, cid long, oid int, x int, lo int, hi int")


#: a is above or on the path of b, and before it.
IMPLIED = "a.lo <= b.lo AND b.hi <= a.hi AND a.x <= b.x"


def pathtree_build(edges: DataFrame, paths: DataFrame, closure: DataFrame, reach: DataFrame | None = None) -> PathTree:
    """reach: the first reaches of the paths, if they are known without a join of the closure."""
    place = cut(pathtree_place(edges, paths))
    reach = (first_reach(closure, paths) if reach is None else reach).join(paths.select(F.col("vid").alias("r_vid"), F.col("cid").alias("relay"), F.col("oid").alias("entry_oid")), ["relay", "entry_oid"])
    both = reach.join(place.alias("a"), F.col("a.vid") == reach["vid"]).join(place.alias("b"), F.col("b.vid") == reach["r_vid"])
    return PathTree(place, cut(both.where(f"NOT ({IMPLIED})").select(reach["vid"], "relay", "entry_oid")))


def pathtree_unsound(tree: PathTree, closure: DataFrame) -> DataFrame:
    """Pairs that the tree implies and the closure hasn't: none, if the numbering is right."""
    a, b = tree.place.alias("a"), tree.place.alias("b")
    implied = a.join(b, F.expr(f"{IMPLIED} AND a.vid <> b.vid")).select(F.col("a.vid").alias("src"), F.col("b.vid").alias("dst"))
    return implied.join(closure, ["src", "dst"], "left_anti")


def reach_pathtree(queries: DataFrame, tree: PathTree) -> DataFrame:
    q = queries.select("qid", "u", "v")
    met = q.join(tree.place.alias("a"), F.expr("u = a.vid")).join(tree.place.alias("b"), F.expr("v = b.vid"))
    met = met.select("qid", "u", "v", F.expr(IMPLIED).alias("implied"), F.col("b.cid").alias("relay"), F.col("b.oid").alias("vo"))
    both = met.join(tree.rest.select(F.col("vid").alias("u"), "relay", "entry_oid"), ["u", "relay"], "left")
    return both.select("qid", "u", "v", (F.col("implied") | F.coalesce(F.col("entry_oid") <= F.col("vo"), F.lit(False))).alias("reachable"))
