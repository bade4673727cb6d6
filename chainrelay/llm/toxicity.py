"""Toxicity by gradient-boosted trees over dense features of the text, with isotonic calibration.

Labels are learned from rows whose crc32(doc_id as text) mod 5 isn't 0, at most TRAIN_ROWS of them, those of smallest hash.
A third of these gives the lexicon (words by the log-odds of standing in toxic documents), a third the trees, a third the calibration, so
no row judges what it shaped. Features: lexicon counts, densities and weights, as written and with obfuscation undone; nearness of
lexicon words to second-person words; capitals, punctuation and obfuscation rates. Nothing but the text is an input.

Null and empty texts are scored as texts without words. Labels that are null or whose document is missing aren't used; of several
labels of a document the greatest counts. Without labels of both kinds each score is the mean label, 0 where there is none.
Repeated rows get equal scores; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TRAIN_ROWS = 20_000
HELD_OUT = 5
LEXICON = 400
TREES, DEPTH, RATE, BINS = 80, 3, 0.15, 32
THRESHOLD = 0.5

#: Second-person words of the four languages.
SECOND = frozenset(w.encode() for w in "you your yours yourself yourselves u ur tu te toi ton ta tes vous votre vos du dich dir dein deine deinen deiner ihr euch euer eure sie usted ustedes ti tuyo vosotros os su sus".split())
_PLAIN = bytes.maketrans(bytes(range(128)), bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 else 32 for c in range(128)))
_LEET = bytes.maketrans(b"0134578@$!|+", b"oieastbasiit")
#: Runs start where none stands before and are taken whole, so that long ones stay linear.
_MASKED = re.compile(rb"(?<![A-Za-z\x80-\xff])[A-Za-z\x80-\xff]++(?:[0-9@$*!|+_.~^-]++[A-Za-z\x80-\xff]++)+|(?<![A-Za-z\x80-\xff0-9@$])[0-9@$]++[A-Za-z\x80-\xff]++(?:[0-9@$!]++[A-Za-z\x80-\xff]*+)*")
_SPACED = re.compile(rb"(?<![^\s])(?:[A-Za-z][ .*_-]){3,}[A-Za-z](?![^\s])")
_CAPITALS = bytes(range(65, 91))
_PUNCTUATION = bytes(c for c in range(33, 127) if not chr(c).isalnum())
_REPEAT = re.compile(rb"([A-Za-z!?*#$%&@])\1{2,}")
NAMES = ["hits", "density", "distinct", "weight", "weight_density", "strongest", "hidden", "hidden_density", "near_you", "you_density", "capitals", "shouted", "punctuation", "exclaimed", "masked", "repeats", "log_words", "word_length"]


def undone(found: bytes) -> list[bytes]:
    """Spellings of an obfuscated word: look-alikes read as letters, and other marks dropped."""
    read = found.translate(_LEET).lower()
    return [bytes(c for c in read if 97 <= c <= 122 or c >= 128), bytes(c for c in found.lower() if 97 <= c <= 122 or c >= 128)]


def plain_words(text: bytes) -> list[bytes]:
    return text.translate(_PLAIN).split()


def features(text: bytes, lexicon: dict[bytes, float]) -> list[float]:
    ws = plain_words(text)
    n = max(1, len(ws))
    at = [i for i, w in enumerate(ws) if w in lexicon]
    weights = [lexicon[ws[i]] for i in at]
    masked = _MASKED.findall(text) + _SPACED.findall(text)
    hidden = [max((lexicon.get(s, 0.0) for s in undone(m)), default=0.0) for m in masked]
    hidden = [h for h in hidden if h > 0]
    you = [i for i, w in enumerate(ws) if w in SECOND]
    near = 0.0
    if at and you:
        where = np.array(you)
        k = np.searchsorted(where, at)
        gap = np.minimum(np.abs(where[np.minimum(k, len(where) - 1)] - at), np.abs(where[np.maximum(k - 1, 0)] - at))
        near = float((1.0 / (1.0 + gap)).sum())
    size = max(1, len(text))
    capitals = size - len(text.translate(None, _CAPITALS))
    marks = len(text) - len(text.translate(None, _PUNCTUATION))
    shouted = len(re.findall(rb"\b[A-Z]{3,}\b", text))
    return [
        len(at), len(at) / n, len({ws[i] for i in at}), sum(weights), sum(weights) / n, max(weights, default=0.0), len(hidden), len(hidden) / n, near, len(you) / n,
        capitals / size, shouted / n, marks / size, text.count(b"!") / n, len(masked) / n, len(_REPEAT.findall(text)) / n, math.log1p(len(ws)), sum(map(len, ws)) / n,
    ]


@dataclass
class Trees:
    """Boosted regression trees on the logistic loss; splits by summed gradients over quantile bins."""

    start: float = 0.0
    trees: list = field(default_factory=list)

    @staticmethod
    def fit(x: np.ndarray, y: np.ndarray) -> Trees:
        mean = float(np.clip(y.mean(), 1e-4, 1 - 1e-4))
        out = Trees(math.log(mean / (1 - mean)))
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) for j in range(x.shape[1])]
        binned = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)
        score = np.full(len(y), out.start)
        for _ in range(TREES):
            p = 1 / (1 + np.exp(-score))
            tree = out._grow(binned, edges, y - p, p * (1 - p), np.arange(len(y)), 0)
            out.trees.append(tree)
            score += RATE * _leaf(tree, x)
        return out

    def _grow(self, binned, edges, g, h, rows, depth):
        G, H = g[rows].sum(), h[rows].sum()
        value = float(G / (H + 1.0))
        if depth == DEPTH or len(rows) < 20:
            return value
        best = (1e-3, None, None)
        for j, e in enumerate(edges):
            if not len(e):
                continue
            gs = np.cumsum(np.bincount(binned[rows, j], g[rows], len(e) + 1))[:-1]
            hs = np.cumsum(np.bincount(binned[rows, j], h[rows], len(e) + 1))[:-1]
            gain = gs**2 / (hs + 1) + (G - gs) ** 2 / (H - hs + 1) - G**2 / (H + 1)
            gain[(hs < 0.5) | (H - hs < 0.5)] = 0
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (float(gain[k]), j, k)
        if best[1] is None:
            return value
        low = binned[rows, best[1]] <= best[2]
        return (best[1], float(edges[best[1]][best[2]]), self._grow(binned, edges, g, h, rows[low], depth + 1), self._grow(binned, edges, g, h, rows[~low], depth + 1))

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        for tree in self.trees:
            out += RATE * _leaf(tree, x)
        return out


def _leaf(tree, x: np.ndarray) -> np.ndarray:
    if isinstance(tree, float):
        return np.full(len(x), tree)
    j, edge, low, high = tree
    return np.where(x[:, j] <= edge, _leaf(low, x), _leaf(high, x))


def isotonic(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the non-decreasing fit with least squares, pooled from the left; between knots it is linear."""
    order = np.argsort(margin, kind="stable")
    blocks: list[list[float]] = []  # mean, weight, first margin, last margin
    for m, v in zip(margin[order].tolist(), y[order].tolist(), strict=True):
        if blocks and blocks[-1][3] == m:
            b = blocks[-1]
            b[0], b[1] = (b[0] * b[1] + v) / (b[1] + 1), b[1] + 1
        else:
            blocks.append([v, 1.0, m, m])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            b, a = blocks.pop(), blocks[-1]
            a[0], a[1], a[3] = (a[0] * a[1] + b[0] * b[1]) / (a[1] + b[1]), a[1] + b[1], b[3]
    return np.array([v for b in blocks for v in (b[2], b[3])]), np.array([b[0] for b in blocks for _ in (0, 1)])


@dataclass
class Model:
    lexicon: dict[bytes, float]
    trees: Trees | None
    knots: tuple[np.ndarray, np.ndarray] | None
    mean: float

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.trees is None:
            return np.full(len(x), self.mean)
        m = self.trees.margin(x)
        if self.knots is None:
            return 1 / (1 + np.exp(-m))
        # ties of the fit at either end keep the order of the margins inside (0, 1)
        return np.clip(np.interp(m, *self.knots), 0.0, 1.0)


def is_held_out(doc_id) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % HELD_OUT == 0, F.lit(False))


def _feature_rows(lexicon):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [features((t.as_py() or "").encode(), lexicon.value) for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("part"), batch.column("toxic"), pa.array(rows, pa.list_(pa.float64()))], names=["part", "toxic", "x"])

    return run


def trained(docs: DataFrame, labels: DataFrame) -> Model:
    spark = docs.sparkSession
    hashed = F.xxhash64(F.col("doc_id").cast("string"), F.lit(1))
    usable = labels.where("doc_id IS NOT NULL AND toxic IS NOT NULL").where(~is_held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    # where there are very many labels only a share of hashes is sorted, half more than are wanted
    share = min(1.0, 1.5 * TRAIN_ROWS / max(1, labels.count()))
    chosen = usable.withColumn("h", hashed).where(F.pmod(F.xxhash64("h"), F.lit(1 << 30)) < int(share * (1 << 30))).sort("h", "doc_id").limit(TRAIN_ROWS).select("doc_id", "toxic", F.pmod("h", F.lit(3)).cast("int").alias("part"))
    # TRAIN_ROWS bounds what is broadcast
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("part", "toxic", "text").dropDuplicates(["part", "toxic", "text"]).persist()
    try:
        counts = {(r[0], r[1]): r[2] for r in rows.groupBy("part", "toxic").count().collect()}
        all_n, bad_n = sum(counts.values()), sum(n for (_, t), n in counts.items() if t)
        mean = bad_n / all_n if all_n else 0.0
        if any(not counts.get((p, t)) for p in range(3) for t in (0, 1)):
            return Model({}, None, None, mean)
        bad, good = counts[0, 1], counts[0, 0]

        def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ws = [(w.decode(errors="replace"), y) for t, y in zip(batch.column("text"), batch.column("toxic").to_pylist(), strict=True) for w in set(plain_words((t.as_py() or "").encode()))]
                yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in ws], pa.string()), pa.array([y for _, y in ws], pa.int32())], names=["w", "toxic"])

        odds = F.log((F.col("b") + 0.5) / (bad + 1.0)) - F.log((F.col("n") - F.col("b") + 0.5) / (good + 1.0))
        found = rows.where("part = 0").select("text", "toxic").mapInArrow(words, "w string, toxic int").groupBy("w").agg(F.sum("toxic").alias("b"), F.count("*").alias("n"))
        top = found.where("b >= 3").withColumn("o", odds).where("o > 1.5").sort((F.col("o") * F.sqrt("b")).desc(), "w").limit(LEXICON)
        lexicon = {r["w"].encode(): float(r["o"]) for r in top.collect()}
        held = spark.sparkContext.broadcast(lexicon)
        got = rows.where("part > 0").select("text", "part", "toxic").mapInArrow(_feature_rows(held), "part int, toxic int, x array<double>").collect()  # TRAIN_ROWS bounds these
    finally:
        rows.unpersist()
    got.sort(key=lambda r: (r[0], r[1], r[2]))
    x, y, part = np.array([r[2] for r in got]), np.array([r[1] for r in got], float), np.array([r[0] for r in got])
    trees = Trees.fit(x[part == 1], y[part == 1])
    return Model(lexicon, trees, isotonic(trees.margin(x[part == 2]), y[part == 2]), mean)


def with_score(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """docs with one more column, the calibrated score of text."""
    from pyspark.sql import types as T

    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.array([features((t.as_py() or "").encode(), held.value.lexicon) for t in batch.column("text")]).reshape(-1, len(NAMES))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(held.value.score(x), pa.float64())], names=[*batch.schema.names, name])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def op1_toxicity(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = with_score(docs, trained(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "score", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).alias("predicted"))
