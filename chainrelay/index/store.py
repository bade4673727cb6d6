"""The index: chains, contour, labels and segments; built, written with a manifest, and read again."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chainrelay import schema
from chainrelay.contour.build import contour_squaring
from chainrelay.labels.candidates import relay_candidates
from chainrelay.labels.cover import cover_greedy, cover_ranked
from chainrelay.labels.emit import emit_labels
from chainrelay.query.answer import segments_in, segments_out
from chainrelay.session import cut

VERSION = 1
_PARTS = {"chain": schema.CHAIN, "contour": schema.CONTOUR, "label_out": schema.LABEL_OUT, "label_in": schema.LABEL_IN}


@dataclass
class Index:
    chain: DataFrame
    contour: DataFrame
    label_out: DataFrame
    label_in: DataFrame
    selection: DataFrame | None = None
    candidates: DataFrame | None = None
    feasible: bool = True

    @property
    def seg_out(self) -> DataFrame:
        return segments_out(self.label_out)

    @property
    def seg_in(self) -> DataFrame:
        return segments_in(self.label_in, self.chain)


def build(edges: DataFrame, chain: DataFrame, cover: str = "ranked", feasible: bool = True, contour: DataFrame | None = None) -> Index:
    """Contour, candidates, cover and labels. cover: ranked, batched, or basic-peel, basic-exact, basic-core."""
    chain = cut(chain.select(F.col("vid").cast("long").alias("vid"), F.col("cid").cast("long").alias("cid"), F.col("oid").cast("int").alias("oid")))
    contour = cut(contour_squaring(edges, chain) if contour is None else contour)
    candidates = cut(relay_candidates(contour, feasible))
    if cover.startswith("basic"):
        selection = cover_greedy(candidates, cover.partition("-")[2] or "peel")
    else:
        selection = cover_ranked(candidates, batch=True if cover == "batched" else None)
    selection = cut(selection)
    label_out, label_in = emit_labels(selection, candidates, chain)
    return Index(chain, contour, cut(label_out), cut(label_in), selection, candidates, feasible)


def write(index: Index, path: str) -> None:
    """Parquet dealt by chain, so that a batch's labels are found by pruning, and a one-row manifest that is written last."""
    spark = index.chain.sparkSession
    for name in _PARTS:
        df = getattr(index, name)
        key = "p_cid" if name == "contour" else "cid"
        df.withColumn("cid_block", F.pmod(F.xxhash64(key), F.lit(16)).cast("int")).repartition("cid_block").sortWithinPartitions("cid_block", key).write.mode("overwrite").partitionBy("cid_block").parquet(f"{path}/{name}")
    manifest = json.dumps({"version": VERSION, "rows": {n: getattr(index, n).count() for n in _PARTS}})
    spark.createDataFrame([(manifest,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def read(spark: SparkSession, path: str) -> Index:
    found = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    if found["version"] != VERSION:
        raise ValueError(f"index version {found['version']} isn't {VERSION}")
    get = lambda n: spark.read.schema(f"{_PARTS[n]}, cid_block int").parquet(f"{path}/{n}").drop("cid_block")
    return Index(*[get(n) for n in _PARTS])


def bucketed(index: Index, prefix: str, buckets: int = 16) -> None:
    """Labels as tables bucketed by chain: joins with queries on the chain don't move them."""
    for name in ("label_out", "label_in"):
        getattr(index, name).write.mode("overwrite").bucketBy(buckets, "cid").sortBy("oid").saveAsTable(f"{prefix}_{name}")
