"""The running example as its prose gives it: four chains, a staircase, labels, segments and two queries."""

import pytest
from pyspark.sql import functions as F

from chainrelay.contour.staircase import contour_segments
from chainrelay.index.store import Index
from chainrelay.query import answer

CHAINS = {1: range(1, 6), 2: range(6, 10), 3: range(10, 16), 4: range(16, 21)}
PLACE = {v: (c, i + 1) for c, vs in CHAINS.items() for i, v in enumerate(vs)}


@pytest.fixture(scope="module")
def index(spark):
    chain = spark.createDataFrame([(v, c, o) for v, (c, o) in PLACE.items()], "vid long, cid long, oid int")
    label = lambda rows, last: spark.createDataFrame([(v, *PLACE[v], *PLACE[w]) for v, w in rows], f"vid long, cid long, oid int, relay long, {last} int")
    out = label([(3, 6), (4, 9), (7, 12), (14, 9)], "entry_oid")
    into = label([(17, 11), (18, 13), (19, 14), (19, 9)], "exit_oid")
    cells = spark.createDataFrame([(p, *PLACE[p], q, *PLACE[q]) for p, q in ((11, 17), (13, 18), (14, 19))], "p_vid long, p_cid long, p_oid int, q_vid long, q_cid long, q_oid int")
    return Index(chain, cells, out, into)


def test_segments_of_a_staircase(index):
    rows = contour_segments(index.contour, index.chain).collect()
    at = lambda c, o: CHAINS[c][o - 1]
    assert {(at(3, r.lo), at(3, r.hi), at(4, r.oid)) for r in rows if r.side == "out"} == {(10, 11, 17), (12, 13, 18), (14, 14, 19)}
    assert {(at(4, r.lo), at(4, r.hi), at(3, r.oid)) for r in rows if r.side == "in"} == {(17, 17, 11), (18, 18, 13), (19, 20, 14)}


def test_label_segments(index):
    rows = index.seg_out.where("cid = 1").select("lo", "hi", F.col("labels")[0]["entry_oid"].alias("e")).collect()
    assert {(r.lo, r.hi, r.e) for r in rows} == {(1, 3, 1), (4, 4, 4)}


@pytest.mark.parametrize("method", [answer.reach_scan, answer.reach_segment, answer.reach_segment_sorted])
def test_queries(spark, index, method):
    asked = spark.createDataFrame([(0, 2, 20), (1, 6, 19), (2, 20, 2), (3, 9, 10), (4, 1, 5), (5, 5, 1), (6, 7, 7)], "qid long, u long, v long")
    got = {r.qid: r.reachable for r in method(asked, index).collect()}
    assert got == {0: True, 1: True, 2: False, 3: False, 4: True, 5: False, 6: True}
