"""Exact top-k inner products by distributed histogram selection.

Queries go out in blocks of a bounded number. A pass scores every candidate against a block; a task counts, for each query,
the bins of its own k best scores that are still in question (no lower score of a task can be the kth of all), the counts
are summed over tasks, and the bin that holds the kth score becomes the next range, until it is one integer. A last pass keeps
what is above that threshold and, of equal scores, a task's smallest vec_ids, as many as are wanted; the order is score, then vec_id.

Components are floor(256 x). Vectors that are null or hold null, NaN or infinite components take no part, nor do null vec_ids or
pairs of unlike length. Rows with a query's vec_id are its own and no candidates; equal repeated rows are one query but a
candidate each. A query with fewer than k candidates returns all; an empty table returns nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SCALE = 256
QUERY_EVERY = 50
TOP = 5
#: Queries of one block; with 64 components 2 MB go to each executor.
BLOCK = 4096
BINS = 4096
_NONE = np.iinfo(np.int64).min + 1


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, v): v holds floor(256 x) as long."""
    sound = "embedding IS NOT NULL AND vec_id IS NOT NULL AND forall(embedding, x -> x IS NOT NULL AND NOT isnan(x) AND abs(x) < double('infinity'))"
    return vectors.where(sound).select(F.col("vec_id").cast("long").alias("vec_id"), F.expr(f"transform(embedding, x -> CAST(floor({SCALE} * CAST(x AS DOUBLE)) AS LONG))").alias("v"))


def _matrices(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """ids and one matrix for each length of vector in the batch."""
    ids, column = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1)
    sizes = np.diff(column.offsets.to_numpy())
    flat = column.flatten().to_numpy(zero_copy_only=False)
    starts = np.concatenate(([0], np.cumsum(sizes)))[:-1]
    for d in np.unique(sizes):
        who = np.flatnonzero(sizes == d)
        yield ids[who], flat[starts[who][:, None] + np.arange(d)]


def _products(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Exact integer inner products; by doubles where these can hold every partial sum."""
    d = q.shape[1]
    if d == 0:
        return np.zeros((len(q), len(c)), np.int64)
    if float(np.abs(q).max()) * float(np.abs(c).max()) * d < 2.0**53:
        return (q.astype(float) @ c.astype(float).T).astype(np.int64)
    return q @ c.T


def _scored(batches, q_ids: np.ndarray, q: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Candidate ids and scores (queries x candidates), the least integer for a query's own rows."""
    step = max(1, 4_000_000 // max(1, len(q_ids)))
    for batch in batches:
        for ids, c in _matrices(batch):
            if c.shape[1] != q.shape[1]:
                continue
            for i in range(0, len(ids), step):
                s = _products(q, c[i : i + step])
                s[q_ids[:, None] == ids[None, i : i + step]] = _NONE
                yield ids[i : i + step], s


def _best(held: np.ndarray, s: np.ndarray, k: int) -> np.ndarray:
    both = np.concatenate((held, s), axis=1)
    return np.partition(both, both.shape[1] - k, axis=1)[:, -k:] if both.shape[1] > k else both


def _counted(block, state, k):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (q_ids, q), (lo, hi, width) = block.value, state
        held = np.full((len(q_ids), k), _NONE, np.int64)
        for _, s in _scored(batches, q_ids, q):
            s[s > hi[:, None]] = _NONE
            held = _best(held, s, k)
        row, col = np.nonzero(held >= lo[:, None])
        bins = (held[row, col] - lo[row]) // width[row]
        yield pa.RecordBatch.from_arrays([pa.array(row.astype(np.int32)), pa.array(bins)], names=["q", "bin"])

    return run


def _kept(block, floor, want):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        q_ids, q = block.value
        ties: list[np.ndarray] = [np.zeros(0, np.int64)] * len(q_ids)
        for ids, s in _scored(batches, q_ids, q):
            row, col = np.nonzero((s > floor[:, None]) & (s > _NONE))
            yield pa.RecordBatch.from_arrays([pa.array(q_ids[row]), pa.array(ids[col]), pa.array(s[row, col])], names=["query_id", "vec_id", "score"])
            at = (s == floor[:, None]) & (s > _NONE)
            for i in np.flatnonzero(at.any(axis=1)):
                ties[i] = np.sort(np.concatenate((ties[i], ids[at[i]])))[: want[i]]
        n = np.array([len(t) for t in ties], dtype=np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(q_ids, n)), pa.array(np.concatenate(ties) if len(ties) else np.zeros(0, np.int64)), pa.array(np.repeat(floor, n))], names=["query_id", "vec_id", "score"])

    return run


def _block_top(vectors: DataFrame, rows: list, reach: float, k: int) -> DataFrame:
    spark = vectors.sparkSession
    q_ids, q = np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], np.int64).reshape(len(rows), -1)
    block = spark.sparkContext.broadcast((q_ids, q))
    edge = np.ceil(np.sqrt((q.astype(float) ** 2).sum(axis=1)) * reach * (1 + 1e-9)).astype(np.int64) + 1
    lo, hi, want = -edge, edge.copy(), np.full(len(rows), k)
    few = np.zeros(len(rows), bool)
    while True:
        open_ = (lo < hi) & ~few
        if not open_.any():
            break
        width = np.maximum(1, -(-(hi - lo + 1) // BINS))
        counts = vectors.mapInArrow(_counted(block, (lo, hi, width), k), "q int, bin long").groupBy("q", "bin").agg(F.count("*").alias("n"))
        so_far = Window.partitionBy("q").orderBy(F.col("bin").desc())
        wanted = spark.createDataFrame([(i, int(w)) for i, w in enumerate(want)], "q int, want long")
        run = counts.join(F.broadcast(wanted), "q").withColumn("c", F.sum("n").over(so_far)).where("c >= want").groupBy("q").agg(F.max_by(F.struct("bin", F.expr("c - n AS above")), "bin").alias("x"))
        found = {r[0]: r[1] for r in run.collect()}  # one row for each query of the block
        for i in np.flatnonzero(open_):
            if int(i) not in found:
                few[i] = True  # fewer than k candidates
                continue
            at, above = found[int(i)]
            want[i] -= above
            lo[i], hi[i] = lo[i] + at * width[i], min(hi[i], lo[i] + (at + 1) * width[i] - 1)
    floor = np.where(few, _NONE, lo)
    return vectors.mapInArrow(_kept(block, floor, want), "query_id long, vec_id long, score long")


def top_products(vectors: DataFrame, every: int = QUERY_EVERY, k: int = TOP) -> DataFrame:
    """query_id, rank, vec_id, score: the k best of each query, all rows whose vec_id is divisible by `every`."""
    vecs = usable(vectors)
    asked = vecs.where(F.col("vec_id") % every == 0).distinct().withColumn("d", F.size("v"))
    sizes = [(r[0], r[1]) for r in asked.groupBy("d").count().sort("d").collect()]
    reach = vecs.agg(F.max(F.sqrt(F.expr("aggregate(v, 0D, (a, x) -> a + CAST(x AS DOUBLE) * x)")))).first()[0]
    parts = []
    for d, n in sizes:
        blocks = -(-n // BLOCK)
        for b in range(blocks):
            rows = asked.where((F.col("d") == d) & (F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b)).select("vec_id", "v").collect()
            if rows:
                parts.append(_block_top(vecs, rows, reach or 0.0, k))
    if not parts:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return out.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op4_topk(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    return top_products(table(spark, sf_dir, "embeddings"))


OP4_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS DOUBLE)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id AND q.vec_id % 50 = 0),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
