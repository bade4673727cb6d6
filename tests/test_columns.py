"""First reaches, contour and closure by columns against search, in one block and in many."""

import pytest
from pyspark.sql import functions as F

from chainrelay.baselines import hub
from chainrelay.chains import build as chains
from chainrelay.contour import build as contours
from chainrelay.contour import columns, staircase
from chainrelay.contour.lookup import contour_lookup
from chainrelay.graph.closure import among
from chainrelay.labels import candidates
from chainrelay.metrics import size
from chainrelay.sources import edges as sources
from tests.test_graphs import GRAPHS, frames


@pytest.mark.parametrize(("name", "held"), [("dense", 1 << 22), ("dense", 40), ("parts", 64)])
def test_columns_agree_with_search_and_squaring(spark, monkeypatch, name, held):
    monkeypatch.setattr(columns, "HELD", held)
    v, e, true = frames(spark, name)
    chain = chains.chains_greedy(v, e)
    place = {r.vid: (r.cid, r.oid) for r in chain.collect()}
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert len(GRAPHS[name][1]) and rows(columns.closure_columns(e, chain)) == sorted(true)
    first: dict = {}
    for a, b in true:
        if place[a][0] != place[b][0]:
            first[a, place[b][0]] = min(place[b][1], first.get((a, place[b][0]), 99))
    assert rows(columns.first_reach_columns(e, chain)) == sorted((*k, n) for k, n in first.items())
    assert rows(columns.contour_columns(e, chain)) == rows(contours.contour_squaring(e, chain))


@pytest.mark.parametrize(("name", "held"), [("dense", 1 << 22), ("dense", 40), ("parts", 64)])
def test_scan_lookup_and_segments_by_columns_are_those_by_joins(spark, monkeypatch, name, held):
    monkeypatch.setattr(columns, "HELD", held)
    v, e, _ = frames(spark, name)
    chain = chains.chains_greedy(v, e)
    rows = lambda df: sorted(map(tuple, df.collect()))
    cells = columns.contour_columns(e, chain)
    assert rows(cells) == rows(staircase.contour_from_frontier(columns.first_reach_columns(e, chain), chain))
    looked = contour_lookup(chain, cells).select("vid", "relay", "entry_oid", "entry_vid")
    assert rows(looked) and rows(columns.lookup_columns(e, chain)) == rows(looked)
    segments = staircase.contour_segments(cells, chain)
    assert columns.segments_columns(e, chain).dtypes == segments.dtypes and rows(columns.segments_columns(e, chain)) == rows(segments)


@pytest.mark.parametrize(("name", "held"), [("dense", 1 << 23), ("dense", 40), ("parts", 64)])
def test_hubs_by_columns_are_those_of_pruned_searches(spark, monkeypatch, name, held):
    monkeypatch.setattr(columns, "HUBS_HELD", held)
    v, e, _ = frames(spark, name)
    rows = lambda df: sorted(map(tuple, df.collect()))
    got, expected = columns.hub_columns(e, v), hub.hub_pruned(e, v)
    assert rows(got[0]) and [rows(x) for x in got] == [rows(x) for x in expected]


def test_columns_refuse_a_cycle(spark):
    e = spark.createDataFrame([(1, 2), (2, 1)], "src long, dst long")
    with pytest.raises(Exception, match="cycle"):
        columns.closure_columns(e, chains.chains_trivial(spark.createDataFrame([(1,), (2,)], "vid long"))).collect()


def test_turns_by_place_are_chains_of_their_graph(spark, sf):
    """Few chains, every turn on one of them, each member reached from the one before."""
    natural, places = sources.conv_turns(), sources.conv_turns(by_place=True)
    edges, chain = places.edges(spark, sf), places.chains(spark, sf)
    found = chains.check_chains(chain, places.vertices(spark, sf), columns.closure_columns(edges, natural.chains(spark, sf)))
    assert {r.violations for r in found.collect()} == {0} and chain.select("cid").distinct().count() <= 16


@pytest.mark.parametrize(("name", "held"), [("dense", 1 << 22), ("parts", 64)])
def test_operators_take_from_columns_what_they_take_from_rows(spark, monkeypatch, name, held):
    monkeypatch.setattr(columns, "HELD", held)
    v, e, _ = frames(spark, name)
    chain = chains.chains_greedy(v, e)
    rows = lambda df: sorted(map(tuple, df.collect()))
    cells, all_pairs, reach = columns.contour_columns(e, chain), columns.closure_columns(e, chain), columns.first_reach_columns(e, chain)
    plain, plain_pairs = cells.select("*"), all_pairs.select("*")
    assert rows(candidates.anchors(cells)) == rows(candidates.anchors(plain))
    assert rows(staircase.contour_heads(cells)) == rows(staircase.contour_heads(plain))
    asked = v.select(F.col("vid").alias("src")).crossJoin(v.select(F.col("vid").alias("dst"))).union(spark.createDataFrame([(-5, -6)], "src long, dst long"))
    assert rows(among(all_pairs, asked)) == rows(among(plain_pairs, asked)) != []
    assert rows(size.contour_vs_closure(cells, reach, all_pairs)) == rows(size.contour_vs_closure(plain, reach.select("*"), plain_pairs))
    assert rows(size.cover_bound(cells)) == rows(size.cover_bound(plain))


def test_blocks_dont_move_the_graph(spark, monkeypatch):
    """A copy of the graph for each block went over the disks, which grew with the cube of the conversations."""
    monkeypatch.setattr(columns, "HELD", 40)
    v, e, _ = frames(spark, "dense")
    chain = chains.chains_greedy(v, e)
    for made in (columns.contour_columns(e, chain), columns.closure_columns(e, chain), columns.segments_columns(e, chain), *columns.hub_columns(e, v)):
        assert "Exchange" not in made._jdf.queryExecution().executedPlan().toString()


def test_turns_on_the_longer_chain_are_few_chains_of_their_graph(spark, tmp_path):
    """Long conversations among short ones: no chain for each of their turns."""
    sizes = [40, 3, 3, 3, 3, 30, 3]
    rows = [(c, t, ("user", "assistant")[t % 2], "x") for c, n in enumerate(sizes) for t in range(n)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    longer = sources.conv_turns(longer=True)
    edges, chain = longer.edges(spark, str(tmp_path)), longer.chains(spark, str(tmp_path))
    found = chains.check_chains(chain, longer.vertices(spark, str(tmp_path)), columns.closure_columns(edges, sources.conv_turns().chains(spark, str(tmp_path))))
    assert {r.violations for r in found.collect()} == {0} and chain.select("cid").distinct().count() == 5
