"""The pipeline's stages on a small corpus against what each must do."""

import random

import corpus_pipeline


def test_stages(spark, docs, tmp_path):
    rng = random.Random(7)
    text = lambda n: "\n".join(" ".join(f"w{rng.randrange(5000)}" for _ in range(20)) for _ in range(n))
    passage = " ".join(f"bench{i}" for i in range(30))
    clean = [text(6) for _ in range(30)]
    base = docs(*clean, clean[0], passage, f"{passage} {text(1)}", None, "")
    base.write.parquet(f"file://{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, passage)], "item_id long, text string").write.parquet(f"file://{tmp_path}/benchmark.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"file://{tmp_path}/labels.parquet")
    got = spark.read.parquet(f"file://{tmp_path}/documents.parquet")
    columns, ids = got.columns, {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, got, f"file://{tmp_path}").write.parquet(f"file://{tmp_path}/{k}")
        got = spark.read.parquet(f"file://{tmp_path}/{k}")
        ids[name] = [r.doc_id for r in got.collect()]
        assert got.columns[: len(columns)] == columns
    assert sorted(ids["toxicity"]) == sorted(ids["line_dedup"]) == list(range(35))  # no labels: none is toxic
    assert set(range(30)) <= set(ids["near_dedup"]) and len([i for i in ids["near_dedup"] if i in (30, 33, 34)]) == 1  # the copy has no lines left: one of the empty texts stays
    assert set(ids["decontamination"]) == set(ids["near_dedup"]) - {31, 32}
    assert set(ids["mixing"]) <= set(ids["decontamination"]) and len(set(ids["mixing"])) > 10
