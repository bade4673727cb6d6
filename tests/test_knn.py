"""Nearest earlier vectors by blocks against the comparison of all pairs."""

import math
import random

from chainrelay.sources import edges as sources


def test_blocks_have_the_nearest_of_all_pairs(spark, tmp_path, monkeypatch):
    """Several blocks, equal and opposite vectors, vectors whose scores tie, and one that is null."""
    monkeypatch.setattr(sources, "VECTORS", 25)
    rng = random.Random(3)
    rows = [(i, [float(rng.randint(-3, 3)) for _ in range(3)] + [1.0]) for i in range(0, 240, 2)] + [(301, None)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"file://{tmp_path}/embeddings.parquet")
    got = {(r.src, r.dst) for r in sources.embed_knn(4).edges(spark, f"file://{tmp_path}").collect()}
    score = lambda a, b: round(sum(x * y for x, y in zip(a, b, strict=True)), 9) / math.sqrt(sum(x * x for x in a))
    want = {(a, b) for b, y in rows if y for a in [a for _, a in sorted((-score(x, y), a) for a, x in rows if x and a < b)[:4]]}
    assert got == want | {(a, 301) for a in (0, 2, 4, 6)}
    plan = sources.embed_knn(4).edges(spark, f"file://{tmp_path}")._jdf.queryExecution().toString()
    assert "FlatMapGroupsInArrow" in plan
