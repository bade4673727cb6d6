"""SimHash near-duplicates: fingerprints, then links by meeting halfway, then components.

Two fingerprints at 3 or fewer differing bits are found so: the 64 bits are 4 blocks of 16. Without the block in which the
two differ most (at least 1 bit if they differ at all), at most 2 differing bits are left on 48 bits, so both are within
one bit, half of that radius, of a common midpoint. Every distinct fingerprint emits, for each dropped block, the 48
other bits and their 48 one-bit variants; the shuffle on these brings both to one bucket.

A bucket can hold at most 49 * 2^16 distinct fingerprints. It isn't expanded into pairs: members with equal dropped bits are
mutually linked (distance <= 2), as are groups whose dropped bits differ in one place (distance <= 3), so a star and at most
16 links for each group keep every connection; only members that agree on all 48 other bits can be 3 dropped bits apart, and
those are looked up by the 560 masks. Every link is verified by its distance before it leaves.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from chainrelay.llm.common import checkpointed, connected_components, restored, set_aside

RADIUS = 3
SEED = 42
SHINGLE = 3
_LANES = np.array([sum(1 << (8 * b) for b in range(8) if v >> b & 1) for v in range(256)], dtype=np.uint64)
_BITS = [np.uint64(1) << np.uint64(b) for b in range(48)]
_MASKS3 = np.array([(1 << a) | (1 << b) | (1 << c) for a, b, c in combinations(range(16), 3)], dtype=np.int64)


def shingle_hashes(text: bytes | None, k: int = SHINGLE) -> list[int]:
    """XXH64 of each run of k words, of the whole sequence where it is shorter; none without words."""
    words = (text or b"").lower().split()  # bytes: A-Z and the six ASCII white-space characters only
    if not words:
        return []
    hashed, n = xxhash.xxh64_intdigest, len(words)
    if n <= k:
        return [hashed(b" ".join(words), SEED)]
    flat = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    return [hashed(flat[s:e], SEED) for s, e in zip(starts[: n - k + 1].tolist(), ends[k - 1 :].tolist(), strict=True)]


def majority(groups: list[list[int]]) -> np.ndarray:
    """One fingerprint for each list of hashes: the bits that are set in over half of them."""
    out = np.zeros(len(groups), dtype=np.uint64)
    sizes = np.array([len(g) for g in groups], dtype=np.int64)
    full = np.flatnonzero(sizes)
    if not len(full):
        return out
    sizes = sizes[full]
    h = np.fromiter((x for i in full for x in groups[i]), np.uint64, int(sizes.sum()))
    starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    parts = -(-sizes // 255)  # a byte-wide lane holds at most 255
    part_of = np.repeat(np.arange(len(full)), parts)
    first_part = np.concatenate(([0], np.cumsum(parts)[:-1]))
    cuts = starts[part_of] + 255 * (np.arange(len(part_of)) - first_part[part_of])
    bits = np.empty((len(full), 64), dtype=bool)
    for j, column in enumerate(h.view(np.uint8).reshape(-1, 8).T):
        lanes = np.add.reduceat(_LANES[column], cuts)
        counts = np.add.reduceat(lanes.view(np.uint8).reshape(-1, 8).astype(np.int64), first_part, axis=0)
        bits[:, 8 * j : 8 * j + 8] = 2 * counts > sizes[:, None]
    out[full] = np.packbits(bits, axis=1, bitorder="little").view(np.uint64).ravel()
    return out


def with_fingerprint(docs: DataFrame, name: str = "fp") -> DataFrame:
    """docs with one more column, the signed 64-bit fingerprint of text. No words, null: zero."""
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, done, i = batch.column("text"), [], 0
            while i < len(texts):
                groups, held = [], 0
                while i < len(texts) and held < 400_000:  # bounds the working memory beyond one document
                    value = texts[i].as_py()
                    groups.append(shingle_hashes(None if value is None else value.encode()))
                    held, i = held + len(groups[-1]), i + 1
                done.append(majority(groups))
            fps = np.concatenate(done) if done else np.zeros(0, np.uint64)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(fps.view(np.int64))], names=[*batch.schema.names, name])

    return docs.mapInArrow(run, schema)


def _without(fp: np.ndarray, block: int) -> np.ndarray:
    """The 48 bits that stay without a block, and the 16 of that block."""
    low = fp & np.uint64((1 << (16 * block)) - 1)
    high = (fp >> np.uint64(16 * block + 16)) << np.uint64(16 * block) if block < 3 else np.zeros_like(fp)
    return low | high


def variants(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        every = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        for i in range(0, len(every), 2000):
            fp = every[i : i + 2000]
            keys = []
            for block in range(4):
                rest = _without(fp, block) | np.uint64(block << 48)
                keys.append(rest)
                keys.extend(rest ^ bit for bit in _BITS)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.tile(fp, len(keys)).view(np.int64))], names=["bucket", "fp"])


def bucket_links(bucket: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links within whole buckets of distinct members; both arrays uint64, sorted by bucket."""
    fresh = np.concatenate(([True], bucket[1:] != bucket[:-1]))
    run = np.cumsum(fresh) - 1
    sizes = np.bincount(run)
    many = sizes[run] > 1
    bucket, fp, run = bucket[many], fp[many], run[many]
    if not len(fp):
        return fp, fp
    block = (bucket >> np.uint64(48)).astype(np.int64)
    dropped = np.choose(block, [(fp >> np.uint64(16 * b)) & np.uint64(0xFFFF) for b in range(4)]).astype(np.int64)
    group = (run.astype(np.int64) << 16) | dropped
    order = np.argsort(group, kind="stable")
    group, fp, bucket, block = group[order], fp[order], bucket[order], block[order]
    head = np.concatenate(([True], group[1:] != group[:-1]))
    rep = np.flatnonzero(head)
    own = rep[np.cumsum(head) - 1]
    a, b = [fp[own][~head]], [fp[~head]]
    keys = group[rep]
    for bit in range(16):
        other = keys ^ (1 << bit)
        at = np.minimum(np.searchsorted(keys, other), len(keys) - 1)
        hit = (keys[at] == other) & (keys < other)
        a.append(fp[rep[hit]])
        b.append(fp[rep[at[hit]]])
    rest = np.choose(block, [_without(fp, k) for k in range(4)])
    exact = np.flatnonzero(rest == (bucket & np.uint64((1 << 48) - 1)))  # members that are the bucket's own 48 bits
    runs = group[exact] >> 16
    cuts = np.flatnonzero(np.concatenate(([True], runs[1:] != runs[:-1], [True])))
    for s, e in zip(cuts[:-1], cuts[1:], strict=True):
        if e - s < 2:
            continue
        who = exact[s:e]
        low = group[who] & 0xFFFF
        place = np.full(1 << 16, -1, dtype=np.int64)
        place[low] = who
        for mask in _MASKS3:
            to = place[low ^ mask]
            hit = (to >= 0) & (low < (low ^ mask))
            if hit.any():
                a.append(fp[who[hit]])
                b.append(fp[to[hit]])
    a, b = np.concatenate(a), np.concatenate(b)
    near = np.bitwise_count(a ^ b) <= RADIUS
    return a[near], b[near]


def _links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kept_b, kept_f, held = [], [], 0

    def out(b: np.ndarray, f: np.ndarray) -> pa.RecordBatch:
        x, y = bucket_links(b, f)
        return pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(y.view(np.int64))], names=["a", "b"])

    for batch in batches:
        kept_b.append(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64))
        kept_f.append(batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64))
        held += batch.num_rows
        if held < 200_000:
            continue
        b, f = np.concatenate(kept_b), np.concatenate(kept_f)
        changes = np.flatnonzero(b[1:] != b[:-1])
        if not len(changes):
            kept_b, kept_f, held = [b], [f], 0
            continue
        cut = int(changes[-1]) + 1
        yield out(b[:cut], f[:cut])
        kept_b, kept_f, held = [b[cut:].copy()], [f[cut:].copy()], 0
    if kept_b:
        b, f = np.concatenate(kept_b), np.concatenate(kept_f)
        if len(b):
            yield out(b, f)


def fingerprint_links(fps: DataFrame) -> DataFrame:
    """Distinct fingerprints (fp) -> links (a, b) that connect exactly those that the radius connects."""
    spread = fps.select("fp").where("fp IS NOT NULL").distinct().mapInArrow(variants, "bucket long, fp long")
    return spread.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_links, "a long, b long").distinct()


def simhash_components(docs: DataFrame) -> DataFrame:
    """(doc_id, text) -> doc_id, fp, root (the smallest fingerprint of the component), component_id.

    component_id is the smallest doc_id of the component; a null doc_id counts only where there is no other. Repeated rows are
    rows of their own with the same component. An empty table gives an empty result.
    """
    marks = checkpointed(with_fingerprint(docs.select("doc_id", "text")).select("doc_id", "fp"))
    roots = connected_components(fingerprint_links(marks))
    placed = marks.join(roots, marks["fp"] == roots["node"], "left").select("doc_id", "fp", F.coalesce("root", "fp").alias("root"))
    least = placed.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    return placed.join(least, "root").select("doc_id", "fp", "root", "component_id")


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """One row of each component: that of the smallest doc_id, ties to the smallest row; same columns as docs."""
    own, names = set_aside(docs, "doc_id", "text")
    marked = with_fingerprint(own, "_fp")
    marks = checkpointed(marked.select("doc_id", F.col("_fp").alias("fp")))
    roots = connected_components(fingerprint_links(marks))
    root_of = lambda d, fp: d.join(roots, d[fp] == roots["node"], "left").withColumn("_root", F.coalesce("root", fp)).drop("node", "root")
    least = root_of(marks, "fp").groupBy("_root").agg(F.min("doc_id").alias("_least"))
    first = root_of(marked, "_fp").join(least, "_root").where("doc_id <=> _least")
    row = F.struct(*own.columns)
    return restored(first.groupBy("_root").agg(F.min(row).alias("_row")).select("_row.*"), docs, names)


def op5_simhash(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    found = simhash_components(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
