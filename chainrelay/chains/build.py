"""Chain decompositions: natural, trivial, greedy, and minimum path or chain covers by maximum matching."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay.chains.number import number_chains
from chainrelay.graph.closure import among
from chainrelay.session import cut


def chains_by_key(rows: DataFrame, vid: str, key: str, *order: str) -> DataFrame:
    """A chain for each key, in the stated order. The key, an integer, is the chain's id: no global ranking."""
    return rows.select(F.col(vid).alias("vid"), F.col(key).cast("long").alias("cid"), F.row_number().over(Window.partitionBy(key).orderBy(*order, vid)).alias("oid"))


def chains_trivial(vertices: DataFrame) -> DataFrame:
    """Every vertex a chain of its own."""
    return vertices.select("vid", F.col("vid").alias("cid"), F.lit(1).alias("oid"))


def greedy_links(edges: DataFrame) -> DataFrame:
    """A maximal matching (a, b): in each round a free tail proposes one free head by hash, a head takes the smallest proposer."""
    open_ = cut(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.xxhash64("src", "dst").alias("h")))
    links = None
    while not open_.isEmpty():
        offer = open_.groupBy("a").agg(F.min_by("b", F.struct("h", "b")).alias("b"))
        taken = cut(offer.groupBy("b").agg(F.min("a").alias("a")).select("a", "b"))
        links = taken if links is None else links.union(taken)
        open_ = cut(open_.join(taken.select("a"), "a", "left_anti").join(taken.select("b"), "b", "left_anti"))
    return cut(links) if links is not None else edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).limit(0)


def chains_greedy(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Greedy chains along the given pairs: edges, or a closure, when members needn't be adjacent."""
    return number_chains(vertices, greedy_links(edges))


def maximum_links(edges: DataFrame) -> DataFrame:
    """A maximum matching (a, b) of tails to heads: augmenting paths of forests of alternating trees, all roots at once.

    In a phase every free tail roots a tree; a head joins one tree only, so the paths found don't meet. A phase without a path proves maximality.
    """
    pairs = cut(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).distinct())
    links = greedy_links(edges)
    while True:
        tails = pairs.select("a").distinct().join(links.select("a"), "a", "left_anti")
        front = cut(tails.select(F.col("a").alias("root"), "a", F.expr("CAST(array() AS array<struct<a: bigint, b: bigint>>)").alias("path")))
        claimed, ended = None, None
        while not front.isEmpty():
            reach = front.join(pairs, "a").select("root", "a", "b", "path")
            if claimed is not None:
                reach = reach.join(claimed, "b", "left_anti")
            own = cut(reach.groupBy("b").agg(F.min_by(F.struct("root", "a", "path"), F.struct("root", "a")).alias("x")).select("b", "x.root", F.concat("x.path", F.array(F.struct("x.a", "b"))).alias("path")))
            claimed = own.select("b") if claimed is None else claimed.union(own.select("b"))
            claimed = cut(claimed)
            free = cut(own.join(links.select("b"), "b", "left_anti").groupBy("root").agg(F.min_by("path", "b").alias("path")))
            ended = free if ended is None else ended.union(free)
            grown = own.join(links.select("b", F.col("a").alias("next")), "b").join(ended.select("root"), "root", "left_anti")
            front = cut(grown.select("root", F.col("next").alias("a"), "path"))
        if ended is None or (ended := cut(ended)).isEmpty():
            return links
        new = ended.select(F.explode("path").alias("p")).select("p.a", "p.b")
        links = cut(links.join(new.select("a"), "a", "left_anti").union(new))


def chains_min(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """A minimum path cover of edges; of a closure, a minimum chain cover."""
    return number_chains(vertices, maximum_links(edges))


def largest_antichain(vertices: DataFrame, closure: DataFrame) -> DataFrame:
    """As many pairwise unreachable vertices as a minimum chain cover has chains, from the alternating reach of free tails."""
    links = maximum_links(closure)
    tails = vertices.select(F.col("vid").alias("a")).join(links.select("a"), "a", "left_anti")
    left, heads, front = cut(tails), None, cut(tails)
    while not front.isEmpty():
        b = front.join(closure.select(F.col("src").alias("a"), F.col("dst").alias("b")), "a").select("b").distinct()
        b = cut(b if heads is None else b.join(heads, "b", "left_anti"))
        heads = b if heads is None else cut(heads.union(b))
        front = cut(b.join(links, "b").select("a").join(left, "a", "left_anti").distinct())
        left = cut(left.union(front))
    out = left.withColumnRenamed("a", "vid")
    return out if heads is None else out.join(heads.withColumnRenamed("b", "vid"), "vid", "left_anti")


def check_chains(chain: DataFrame, vertices: DataFrame, closure: DataFrame) -> DataFrame:
    """check, violations: disjoint, covering, gap-free, consecutive members reachable."""
    w = Window.partitionBy("cid").orderBy("oid")
    twice = chain.groupBy("vid").count().where("count > 1")
    missing = vertices.select("vid").distinct().join(chain, "vid", "left_anti")
    gaps = chain.withColumn("k", F.row_number().over(w)).where("k <> oid")
    steps = chain.withColumn("prev", F.lag("vid").over(w)).where("prev IS NOT NULL").select(F.col("prev").alias("src"), F.col("vid").alias("dst"))
    broken = steps.join(among(closure, steps), ["src", "dst"], "left_anti")
    out = None
    for name, rows in (("disjoint", twice), ("covering", missing), ("gap_free", gaps), ("reachable", broken)):
        one = rows.agg(F.count("*").alias("violations")).select(F.lit(name).alias("check"), "violations")
        out = one if out is None else out.union(one)
    return out


def chain_stats(chain: DataFrame) -> DataFrame:
    """length, chains: the histogram of chain lengths; the width is the sum of chains."""
    return chain.groupBy("cid").agg(F.count("*").alias("length")).groupBy("length").agg(F.count("*").alias("chains"))
