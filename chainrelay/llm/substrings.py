"""Substring dedup by seed and extend: every word in a run of 35 words that also starts elsewhere goes.

Seeds: of every 24 neighbouring 12-word hashes the least is an anchor, so equal runs of 35 words have an equal anchor at an
equal place. Documents meet on anchors that occur more than once; a filter of fixed size spares the others. Extension: each such anchor is grown both ways over the
runs that it anchors, at most 24 of them; equal anchors with equal whole surroundings are settled as one class, and only
where an anchor has several surroundings are its runs compared one by one, a row for each distinct surrounding. So a group of g
copies costs g rows and not g^2 pairs. Overlapping runs that stay are the maximal repeats.

Words are compared by 64-bit hashes, runs by the 64 bits of their anchor and 64 of their own. Texts are known by their md5;
exact copies are one text with a count, and all of a copied text of 35 words or more goes. Null text has no words. Repeated
rows are copies of each other. An empty table gives an empty result; other columns aren't read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from chainrelay.llm.common import checkpointed, may_hold, mix64, residue_filter, restored, set_aside

RUN = 35
GRAM = 12
SPAN = RUN - GRAM + 1
CHUNK = 1 << 20
_U = np.uint64
_P, _Q = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
#: Bytes of the longest word that is hashed along with others.
LONG = 64
#: Masks of the first 0 to 8 bytes of a number.
_FIRST = np.array([(1 << 8 * n) - 1 for n in range(9)], dtype=np.uint64)
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    """base ** (0 .. n-1) modulo 2^64; kept for chunks of the usual size."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        have = np.ones(max(n, 1 << 16), dtype=np.uint64)
        have[1:] = _U(base)
        have = np.multiply.accumulate(have)
        if n <= 2 * CHUNK:
            _powers[base] = have
    return have[:n]


def _sums(x: np.ndarray, base: int) -> np.ndarray:
    out = np.zeros(len(x) + 1, dtype=np.uint64)
    np.cumsum(x * _power(base, len(x)), out=out[1:])
    return out


def _between(sums: np.ndarray, start: np.ndarray, end: np.ndarray, base: int) -> np.ndarray:
    """The hash of x[start:end], wherever that lies."""
    return (sums[end] - sums[start]) * _power(pow(base, -1, 1 << 64), len(sums))[start]


def chunk_words(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of all texts, and the index of each text's first word (one more at the end)."""
    hashes, starts = hashed_words(b" ".join(texts))
    return hashes, np.searchsorted(starts, np.concatenate(([0], np.cumsum([len(t) + 1 for t in texts]))))


def hashed_words(joined: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and starts of the words of one text. A word is hashed by eight bytes at a time, words of over LONG bytes each by itself."""
    joined += b" " * (16 - len(joined) % 8)  # whole numbers of 8 bytes, one of them beyond the last word
    flat = np.frombuffer(joined, dtype=np.uint8)
    blank = (flat - np.uint8(9) <= 4) | (flat == 32)
    edge = np.flatnonzero(blank[1:] != blank[:-1]) + 1
    if not blank[0]:
        edge = np.concatenate(([0], edge))
    starts, ends = edge[0::2], edge[1::2]
    size, eights = ends - starts, flat.view("<u8")
    hashes = mix64(_eight(eights, starts, size) + size.astype(np.uint64) * _U(_Q))
    row, at, rest = np.arange(len(size)), starts, size
    for _ in range(8, LONG, 8):
        on = rest > 8
        row, at, rest = row[on], at[on] + 8, rest[on] - 8
        if not len(row):
            break
        hashes[row] = mix64(hashes[row] * _U(_P) + _eight(eights, at, rest))
    for i in np.flatnonzero(size > LONG).tolist():
        hashes[i] = xxhash.xxh64_intdigest(joined[starts[i] : ends[i]])
    return hashes, starts


def _eight(eights: np.ndarray, at: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The 8 bytes from each place on as one number, those from `size` on as zero; eights are the bytes by eight."""
    word, shift = at >> 3, ((at & 7) << 3).astype(np.uint64)
    return (eights[word] >> shift | eights[word + 1] << (_U(63) - shift) << _U(1)) & _FIRST[np.minimum(size, 8)]


class Runs:
    """Runs of one chunk of texts: their own hashes, anchors, and the ranges of runs that share an anchor."""

    def __init__(self, texts: list[bytes]):
        words, self.bounds = chunk_words(texts)
        self.sums = _sums(words, _Q)
        n = len(words)
        text_of = np.repeat(np.arange(len(texts)), np.diff(self.bounds))
        at = np.arange(max(0, n - RUN + 1))
        at = at[text_of[at] == text_of[at + RUN - 1]] if len(at) else at
        self.at, self.text_of = at, text_of
        if not len(at):
            self.first = self.last = self.anchor = np.zeros(0, np.int64)
            return
        grams = mix64(_between(self.sums, np.arange(n - GRAM + 1), np.arange(GRAM, n + 1), _Q))
        view = np.lib.stride_tricks.sliding_window_view(grams, SPAN)
        least = np.empty(len(at), np.int64)
        for i in range(0, len(at), 1 << 17):
            part = at[i : i + (1 << 17)]
            dense = view[part[0] : part[-1] + 1] if part[-1] - part[0] + 1 == len(part) else view[part]
            least[i : i + len(part)] = part + np.argmin(dense, axis=1)
        fresh = np.concatenate(([True], (least[1:] != least[:-1]) | (text_of[at[1:]] != text_of[at[:-1]])))
        cut = np.flatnonzero(fresh)
        self.anchor, self.first = least[cut], at[cut]
        self.last = at[np.concatenate((cut[1:], [len(at)])) - 1]
        self.hash = grams[self.anchor]

    def run_hash(self, start: np.ndarray, length: int | np.ndarray = RUN) -> np.ndarray:
        return mix64(_between(self.sums, start, start + length, _Q) ^ _U(0x5851F42D4C957F2D))


def _chunks(*columns: pa.Array) -> Iterator[tuple[list, ...]]:
    """The columns (texts first) in runs of about CHUNK bytes, each with one text at least."""
    held, size = [], 0
    for i in range(0, len(columns[0]), 256):
        texts, *others = (c.slice(i, 256) for c in columns)
        for row in zip(texts.cast(pa.binary()).to_pylist(), *(c.to_pylist() for c in others), strict=True):
            held.append(row)
            size += len(row[0])
            if size >= CHUNK:
                yield tuple(map(list, zip(*held, strict=True)))
                held, size = [], 0
    if held:
        yield tuple(map(list, zip(*held, strict=True)))


def _anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for (texts,) in _chunks(batch.column("text")):
            runs = Runs(texts)
            if len(runs.anchor):
                text = runs.text_of[runs.anchor]
                keys = np.array([int.from_bytes(hashlib.md5(t, usedforsecurity=False).digest()[:8], "little") for t in texts], np.uint64)
                occurs = mix64(keys[text] + (runs.anchor - runs.bounds[text]).astype(np.uint64) * _U(_P))
                yield pa.RecordBatch.from_arrays([pa.array(runs.hash.view(np.int64)), pa.array(occurs.view(np.int64))], names=["h", "occurs"])


def _extended(held):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = held.value
        for batch in batches:
            for (texts,) in _chunks(batch.column("text")):
                runs = Runs(texts)
                if not len(runs.anchor):
                    continue
                on = may_hold(bits, runs.hash)
                anchor, first, last = runs.anchor[on], runs.first[on], runs.last[on]
                if not len(anchor):
                    continue
                text, count = runs.text_of[anchor], last - first + 1
                shape = ((anchor - first) << 8 | count).astype(np.uint64)
                around = mix64(runs.run_hash(first, count + RUN - 1) + shape * _U(_P))
                each = np.repeat(first, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(count))).astype(np.int32)), pa.array(runs.run_hash(each).view(np.int64)))
                keys = [hashlib.md5(t, usedforsecurity=False).digest() for t in texts]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(runs.hash[on].view(np.int64)), pa.array(around.view(np.int64)), pa.array(keys, pa.binary()).take(pa.array(text)), pa.array((first - runs.bounds[text]).astype(np.int32)), lists],
                    names=["h", "c", "d", "lo", "runs"],
                )

    return run


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n_words, n_gone, digests, kept_texts = [], [], [], []
        for text, copies, marks in zip(*(batch.column(c) for c in ("text", "copies", "marks")), strict=True):
            words = (text.as_py() or "").encode().split()  # bytes: the six ASCII white-space characters only
            gone = np.zeros(len(words) + 1, dtype=np.int64)
            if (copies.as_py() or 1) > 1 and len(words) >= RUN:
                gone[0] = 1
            else:
                for m in marks.as_py() or ():
                    starts = [m["lo"] + j for j in m["js"]] if m["js"] is not None else range(m["lo"], m["lo"] + m["n"])
                    for s in starts:
                        gone[s] += 1
                        gone[s + RUN] -= 1
            cover = np.cumsum(gone)[:-1] > 0
            kept = [w for w, g in zip(words, cover.tolist(), strict=True) if not g] if cover.any() else words
            out = b" ".join(kept)
            n_words.append(len(words))
            n_gone.append(len(words) - len(kept))
            digests.append(hashlib.sha256(out).hexdigest())
            kept_texts.append(out.decode())
        own = [n for n in batch.schema.names if n not in ("copies", "marks")]
        cols = [pa.array(n_words, pa.int64()), pa.array(n_gone, pa.int64()), pa.array(digests, pa.string()), pa.array(kept_texts, pa.string())]
        yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in own], *cols], names=[*own, "n_words", "n_removed", "kept_sha256", "kept"])


def repeats_removed(docs: DataFrame) -> DataFrame:
    """docs with n_words, n_removed, kept_sha256 and kept, a row for each row."""
    known = docs.select("text", F.unhex(F.md5("text")).alias("d")).where("text IS NOT NULL")
    anchors = known.select("text").mapInArrow(_anchors, "h long, occurs long")
    shared = anchors.groupBy("h").agg(F.min("occurs").alias("a"), F.max("occurs").alias("b")).where("a <> b")
    held = docs.sparkSession.sparkContext.broadcast(residue_filter(shared.select("h")))
    # the filter lets some anchors through that aren't shared; these stay alone below
    grown = checkpointed(known.select("text").mapInArrow(_extended(held), "h long, c long, d binary, lo int, runs array<long>"))
    held.destroy()
    occurs = F.xxhash64("d", "lo")
    around = checkpointed(grown.groupBy("h", "c").agg(F.min(occurs).alias("a"), F.max(occurs).alias("b"), F.max_by("runs", occurs).alias("runs")))
    several = around.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    single = around.join(several, "h", "left_semi").select("h", "c", "a", "b", F.posexplode("runs").alias("j", "r"))
    again = single.groupBy("h", "r").agg(F.min("a").alias("a"), F.max("b").alias("b")).where("a <> b").select("h", "r")
    some = single.where("a = b").join(again, ["h", "r"], "left_semi").groupBy("h", "c").agg(F.collect_set("j").alias("js"))
    found = around.where("a <> b").select("h", "c", F.lit(None).cast("array<int>").alias("js")).union(some)
    places = grown.select("h", "c", "d", "lo", F.size("runs").alias("n")).join(found, ["h", "c"])
    marks = places.groupBy("d").agg(F.collect_set(F.struct("lo", "n", "js")).alias("marks"))
    copies = known.groupBy("d").agg(F.count("*").alias("copies")).where("copies > 1")
    about = marks.join(copies, "d", "full").withColumnRenamed("d", "_d")
    own, names_in = set_aside(docs, "text")
    keyed = own.withColumn("_k", F.unhex(F.md5("text")))
    both = keyed.join(about, keyed["_k"] == about["_d"], "left").drop("_k", "_d")
    names = [T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType()), T.StructField("kept", T.StringType())]
    out = both.mapInArrow(_cut, T.StructType([*own.schema.fields, *names]))
    return restored(out, docs, names_in, "n_words", "n_removed", "kept_sha256", "kept")


def op2_substrings(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return repeats_removed(docs).select("doc_id", "n_words", "n_removed", "kept_sha256")


OP2_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT r, i, md5(array_to_string(w[i:i + 34], ' ')) AS g FROM (SELECT r, w, unnest(range(1, CAST(len(w) - 33 AS BIGINT))) AS i FROM d WHERE len(w) >= 35)),
t AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY g) AS n FROM g) WHERE n > 1),
gone AS (SELECT DISTINCT r, unnest(range(i, i + 35)) AS p FROM t),
kept AS (SELECT r, string_agg(x, ' ' ORDER BY p) AS k, count(*) AS n FROM (SELECT r, unnest(w) AS x, unnest(range(1, CAST(len(w) + 1 AS BIGINT))) AS p FROM d) ANTI JOIN gone USING (r, p) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(kept.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(k, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (r)
"""
