"""Candidates of relays where one start has most cells."""

from chainrelay.labels import candidates


def test_candidates_join_the_end_of_fewer_cells_first(spark):
    """One start with 400 cells: 160,000 pairs of its cells are never rows."""
    cells = [(0, 0, 1, 100 + c, c, 1) for c in range(1, 401)] + [(100 + c, c, 1, 1000 + c, 1000, c) for c in range(1, 401)]
    contour = spark.createDataFrame(cells, "p_vid long, p_cid long, p_oid int, q_vid long, q_cid long, q_oid int")
    found = candidates.relay_candidates(contour)
    ent, ext = {}, {}
    for p, pc, po, q, qc, qo in cells:
        ent.setdefault(p, {})[qc] = qo
        ent[p][pc] = po
        ext.setdefault(q, {})[pc] = po
        ext[q][qc] = qo
    want = sorted((r, p, q, ent[p][r], ext[q][r]) for p, _, _, q, _, _ in cells for r in ent[p] if r in ext[q] and ent[p][r] <= ext[q][r])
    assert sorted(map(tuple, found.collect())) == want
    joins = [x for x in found._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Join Inner" in x]
    assert "p_vid" in joins[0] and "p_vid" not in joins[1]
