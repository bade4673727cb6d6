"""Methods on small random and degenerate graphs against plain search."""

import random

import pytest
from pyspark.sql import functions as F

from chainrelay.baselines import covers, hub, search
from chainrelay.chains import build as chains
from chainrelay.contour import build as contours
from chainrelay.contour.lookup import contour_lookup
from chainrelay.graph import condense, topo
from chainrelay.graph.closure import closure
from chainrelay.index import store
from chainrelay.labels import local
from chainrelay.query import answer


def reach(n, edges):
    near = {v: set() for v in range(n)}
    for a, b in edges:
        near[a].add(b)
    out = {v: set() for v in range(n)}
    for v in range(n - 1, -1, -1):
        for w in near[v]:
            out[v] |= {w} | out[w]
    return out


def random_dag(n, m, seed):
    rng = random.Random(seed)
    return sorted({tuple(sorted(rng.sample(range(n), 2))) for _ in range(m)})


def beside(*parts):
    """Disjoint union."""
    edges, at = [], 0
    for n, es in parts:
        edges += [(a + at, b + at) for a, b in es]
        at += n
    return at, edges


CHAIN, ANTICHAIN, COMPLETE = (5, [(i, i + 1) for i in range(4)]), (3, []), (5, [(i, j) for i in range(5) for j in range(i + 1, 5)])
GRAPHS = {
    "sparse": (18, random_dag(18, 24, 1)), "dense": (16, random_dag(16, 60, 2)), "parts": beside(CHAIN, ANTICHAIN, COMPLETE, (4, [(0, 1), (0, 2), (2, 3)])),
    "two": (8, [(0, 1), (1, 2), (4, 5), (4, 6), (6, 7)]), "none": (2, []),
}


def frames(spark, name):
    n, edges = GRAPHS[name]
    v = spark.createDataFrame([(i, "v") for i in range(n)], "vid long, tag string")
    return v, spark.createDataFrame(edges, "src long, dst long"), {(a, b) for a, s in reach(n, edges).items() for b in s}


@pytest.mark.parametrize("name", ["sparse", "dense", "parts", "none"])
def test_index_answers_all_pairs(spark, name):
    v, e, true = frames(spark, name)
    n = GRAPHS[name][0]
    asked = spark.createDataFrame([(a * n + b, a, b) for a in range(n) for b in range(n)], "qid long, u long, v long")
    index = store.build(e, chains.chains_greedy(v, e))
    for method in (answer.reach_scan, answer.reach_segment):
        got = {(r.u, r.v): r.reachable for r in method(asked, index).collect()}
        assert got == {(a, b): a == b or (a, b) in true for a in range(n) for b in range(n)}
    assert {(r.src, r.dst) for r in contours.closure_from_contour(index.contour, index.chain).collect()} == true


@pytest.mark.parametrize("name", ["dense"])
def test_levels_and_squaring_agree(spark, name):
    v, e, _ = frames(spark, name)
    chain = chains.chains_greedy(v, e)
    t = topo.topo_levels(e, v)
    rows = lambda df: sorted(map(tuple, df.collect()))
    a = rows(contours.contour_squaring(e, chain))
    assert a == rows(contours.contour_levels(e, chain, t)) == rows(contours.contour_levels(e, chain, t, True))


def test_without_order_test_answers_go_wrong(spark):
    v, e, true = frames(spark, "dense")
    n = GRAPHS["dense"][0]
    asked = spark.createDataFrame([(a * n + b, a, b) for a in range(n) for b in range(n)], "qid long, u long, v long")
    index = store.build(e, chains.chains_greedy(v, e), feasible=False)
    wrong = [r for r in answer.reach_scan(asked, index).collect() if r.reachable != (r.u == r.v or (r.u, r.v) in true)]
    assert all(not r.reachable for r in wrong)  # labels stay sound; only pairs get lost


def test_baselines_agree(spark):
    v, e, true = frames(spark, "sparse")
    n = GRAPHS["sparse"][0]
    asked = spark.createDataFrame([(a * n + b, a, b) for a in range(n) for b in range(0, n, 3)], "qid long, u long, v long")
    c = closure(e)
    assert {tuple(r) for r in c.collect()} == true == {tuple(r) for r in closure(e, "squaring").collect()}
    chain = chains.chains_greedy(v, e)
    tree = covers.pathtree_build(e, chain, c)
    for got in (
        search.reach_bfs(asked, e), search.reach_dfs(asked, e), hub.reach_hub(asked, hub.hub_pruned(e, v)), hub.reach_hub(asked, hub.hub_build(c, v)),
        covers.reach_chaincover(asked, covers.chaincover_build(c, chain), chain), covers.reach_treecover(asked, covers.treecover_build(e, v)), covers.reach_pathtree(asked, tree),
    ):
        assert all(r.reachable == (r.u == r.v or (r.u, r.v) in true) for r in got.collect())
    assert covers.pathtree_unsound(tree, c).isEmpty()


def test_condense_and_cycles(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (3, 4), (4, 5), (5, 4), (5, 5), (6, 1)], "src long, dst long")
    scc, dag = condense.condense(e)
    assert {tuple(r) for r in scc.collect()} == {(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (6, 6)}
    assert {tuple(r) for r in dag.collect()} == {(1, 4), (6, 1)}
    with pytest.raises(ValueError):
        topo.topo_levels(e, scc.select("vid"))


def test_minimum_chains_match_largest_antichain(spark):
    v, e, _ = frames(spark, "sparse")
    c = closure(e)
    width = chains.chains_min(v, c).select("cid").distinct().count()
    anti = {r.vid for r in chains.largest_antichain(v, c).collect()}
    assert width == len(anti)


def test_local_subgraphs():
    edges = [(p, q) for p in range(4) for q in range(10, 14)] + [(9, 10), (0, 20)]
    assert local.density(local.exact(edges)) == pytest.approx(2.0)
    assert local.density(local.peeled(edges)) >= 1.0
    assert local.top_core(edges)[0] == 4
    for run in (local.cover_ranked, lambda r: local.cover_greedy(r, "exact")):
        got = {(p, q) for _, _, p, q in run({1: edges, 2: edges[:3]})}
        assert got == set(edges)


def test_lookup_across_blocks(spark):
    cells = spark.createDataFrame([(5, 1, 5, 100, 2, 1), (900, 1, 900, 101, 2, 7)], "p_vid long, p_cid long, p_oid int, q_vid long, q_cid long, q_oid int")
    points = spark.createDataFrame([(1, 1), (1, 5), (1, 6), (1, 700), (1, 900), (1, 901)], "cid long, oid int")
    assert {r.oid: r.entry_oid for r in contour_lookup(points, cells).collect()} == {1: 1, 5: 1, 6: 7, 700: 7, 900: 7}


def test_store_round_trip(spark, tmp_path):
    v, e, _ = frames(spark, "two")
    index = store.build(e, chains.chains_greedy(v, e))
    store.write(index, f"file://{tmp_path}/i")
    back = store.read(spark, f"file://{tmp_path}/i")
    for part in ("chain", "contour", "label_out", "label_in"):
        assert sorted(map(tuple, getattr(index, part).collect())) == sorted(map(tuple, getattr(back, part).collect()))
    assert answer.reaches(back, 4, 7) and not answer.reaches(back, 0, 7)
    assert not e.where(F.col("src") == 99).count()


def test_passages_meet_every_document_that_contains_them(spark, tmp_path):
    """Short items, items with double blanks, line breaks or tabs, and an item that ends inside a word."""
    from chainrelay.sources import edges as sources

    docs = ["solo star", "we see one two threes here", "a b  c d", "say x y\nz now", "tab p\tq r s", "double  blank", "none of it"]
    items = ["solo", "one two three", "a b  c", "x y\nz", "p\tq r", "e  b", "absent words stay away", None, "see one"]
    frame = spark.createDataFrame([(i, "s", "en", t, len(t)) for i, t in enumerate(docs)], "doc_id long, source string, lang string, text string, n_chars long")
    frame.write.parquet(f"file://{tmp_path}/documents.parquet")
    spark.createDataFrame(list(enumerate(items)), "item_id long, text string").write.parquet(f"file://{tmp_path}/benchmark.parquet")
    item = 7 * sources.LAYER
    got = sources.bench_passages().edges(spark, f"file://{tmp_path}").where(F.col("src") >= item).collect()
    assert sorted((r.src - item, r.dst) for r in got) == [(i, d) for i, x in enumerate(items) for d, t in enumerate(docs) if x is not None and x in t]
