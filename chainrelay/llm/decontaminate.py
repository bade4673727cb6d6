"""Benchmark decontamination by winnowing, in DataFrame functions only.

Of every 7 neighbouring 7-word hashes the least is kept, so each shared run of 13 words has a kept hash in common on both
sides. Kept hashes of documents meet those of the benchmark; each hit is extended to the windows of 13 words that hold it,
and a window counts when its 128-bit value is that of a benchmark window. Items of fewer than 13 words are one window of
their own length; each such length keeps every hash.

A document row is known by (doc_id, hash of text), so repeated rows get equal results and copies stay apart. Null text has
no words; null item_ids hit words but aren't listed. Empty tables give no hits. Extra columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainrelay.llm.common import restored, set_aside

WINDOW = 13
GRAM = 7
#: Benchmark hashes up to this many rows (16 bytes each) are broadcast; more are joined by a shuffle.
BROADCAST_ROWS = 1_000_000
_BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER), _BETWEEN), "")


def _gram(array: str, start: str, length: int | str) -> str:
    return f"xxhash64(slice({array}, {start}, {length}))"


def _kept(gram: int, span: int) -> Column:
    """Of the column w: packed (33 hash bits, 30 bits of the 1-based start) of the least hash of each `span` neighbours."""
    # each step is bound by a one-element transform, or it would be evaluated anew for every element
    packed = f"transform(sequence(1, size(w) - {gram - 1}), i -> shiftleft(shiftrightunsigned({_gram('w', 'i', gram)}, 31), 30) + i)"
    if span == 1:
        return F.expr(f"CASE WHEN size(w) >= {gram} THEN {packed} ELSE array() END")
    least = f"transform(sequence(1, size(h) - {span - 1}), i -> array_min(slice(h, i, {span})))"
    thinned = "filter(m, (x, i) -> i = 0 OR x <> m[i - 1])"
    return F.expr(f"CASE WHEN size(w) >= {gram + span - 1} THEN flatten(transform(transform(array({packed}), h -> {least}), m -> {thinned})) ELSE array() END")


def _plans(bench: DataFrame) -> list[tuple[int, int, int]]:
    """(window, gram, span) for each window length that the benchmark has; at most 13 of them."""
    short = [r[0] for r in bench.where(f"size(w) BETWEEN 1 AND {WINDOW - 1}").select(F.size("w")).distinct().sort(F.size("w")).collect()]
    return [(WINDOW, GRAM, WINDOW - GRAM + 1)] + [(n, n, 1) for n in short]


def _checked(small: DataFrame) -> DataFrame:
    return F.broadcast(small) if small.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else small


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, _t) of each document with a hit -> n_hit, n_items, items (sorted strings); _t is xxhash64 of the text."""
    bench = benchmark.select("item_id", words(F.col("text")).alias("w"))
    docs = docs.select("doc_id", F.xxhash64("text").alias("_t"), words(F.col("text")).alias("w"))
    windows, known = None, None
    for length, gram, span in _plans(bench):
        own = bench.where(f"size(w) >= {length}" if length == WINDOW else f"size(w) = {length}")
        held = f"transform(sequence(1, size(w) - {length - 1}), i -> struct({_gram('w', 'i', length)} AS a, {_gram('reverse(w)', f'size(w) - i - {length - 2}', length)} AS b))"
        if length == WINDOW:  # the reversed words are bound once
            held = f"flatten(transform(array(reverse(w)), r -> transform(sequence(1, size(w) - {length - 1}), i -> struct({_gram('w', 'i', length)} AS a, {_gram('r', f'size(w) - i - {length - 2}', length)} AS b))))"
        have = own.select("item_id", F.explode(F.expr(held)).alias("v")).select("item_id", F.lit(length).alias("len"), "v.a", "v.b").distinct()
        seeds = own.select(F.explode(_kept(gram, span)).alias("p")).select(F.expr("shiftrightunsigned(p, 30)").alias("g")).distinct()
        places = docs.select("doc_id", "_t", F.explode(_kept(gram, span)).alias("p")).select("doc_id", "_t", F.expr("shiftrightunsigned(p, 30)").alias("g"), F.expr("CAST(p & 1073741823 AS INT)").alias("at"))
        at = places.join(_checked(seeds), "g", "left_semi").groupBy("doc_id", "_t").agg(F.collect_set("at").alias("at"))
        at = at.withColumnsRenamed({"doc_id": "_d", "_t": "_u"})
        starts = f"array_distinct(flatten(transform(at, p -> CASE WHEN p >= 1 AND greatest(p - {span - 1}, 1) <= least(p, size(w) - {length - 1}) THEN sequence(greatest(p - {span - 1}, 1), least(p, size(w) - {length - 1})) ELSE array() END)))"
        seen = f"flatten(transform(array(reverse(w)), r -> transform({starts}, i -> struct(i AS i, {_gram('w', 'i', length)} AS a, {_gram('r', f'size(w) - i - {length - 2}', length)} AS b))))"
        near = docs.join(at, (F.col("doc_id").eqNullSafe(F.col("_d"))) & (F.col("_t") == F.col("_u"))).select("doc_id", "_t", F.explode(F.expr(seen)).alias("v"))
        near = near.select("doc_id", "_t", F.lit(length).alias("len"), "v.i", "v.a", "v.b").distinct()
        windows = near if windows is None else windows.union(near)
        known = have if known is None else known.union(have)
    hit = windows.join(_checked(known.select("len", "a", "b").distinct()), ["len", "a", "b"], "left_semi")
    merged = "aggregate(array_sort(s), named_struct('n', 0, 'e', 0), (c, x) -> named_struct('n', c.n + greatest(0, x.i + x.len - greatest(c.e, x.i)), 'e', greatest(c.e, x.i + x.len)), c -> c.n)"
    spans = hit.groupBy("doc_id", "_t").agg(F.collect_list(F.struct("i", "len")).alias("s")).select("doc_id", "_t", F.expr(merged).cast("long").alias("n_hit"))
    listed = hit.select("doc_id", "_t", "len", "a", "b").distinct().join(_checked(known.where("item_id IS NOT NULL")), ["len", "a", "b"])
    items = listed.groupBy("doc_id", "_t").agg(F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
    items = items.withColumnsRenamed({"doc_id": "_d", "_t": "_u"})
    both = spans.join(items, (F.col("doc_id").eqNullSafe(F.col("_d"))) & (F.col("_t") == F.col("_u")), "left")
    return both.select("doc_id", "_t", "n_hit", F.coalesce("items", F.expr("CAST(array() AS array<string>)")).alias("items"))


def judged(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs with n_words, n_hit, items and contaminated: hit words are at least a twentieth of its words, and one at least."""
    found = contamination(docs, benchmark).withColumnsRenamed({"doc_id": "_d", "_t": "_u"})
    own, names = set_aside(docs, "doc_id", "text")
    marked = own.withColumn("_t", F.xxhash64("text"))
    both = marked.join(found, (marked["doc_id"].eqNullSafe(found["_d"])) & (marked["_t"] == found["_u"]), "left").drop("_t", "_d", "_u")
    both = both.withColumn("n_words", F.size(words(F.col("text"))).cast("long")).withColumn("n_hit", F.coalesce("n_hit", F.lit(0).cast("long")))
    return restored(both.withColumn("contaminated", F.expr("n_hit > 0 AND 20 * n_hit >= n_words")), docs, names, "n_words", "n_hit", "items", "contaminated")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs that aren't contaminated, with the same columns."""
    own, names = set_aside(docs, "doc_id", "text")
    return restored(judged(own, benchmark).where("NOT contaminated"), docs, names)


def op6_decontaminate(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    # only counts go on from here: the texts themselves don't meet the hits again
    found = contamination(docs, table(spark, sf_dir, "benchmark")).withColumnsRenamed({"doc_id": "_d", "_t": "_u"})
    sized = docs.select("doc_id", F.xxhash64("text").alias("_t"), F.size(words(F.col("text"))).cast("long").alias("n_words"))
    both = sized.join(found, (sized["doc_id"].eqNullSafe(found["_d"])) & (sized["_t"] == found["_u"]), "left")
    n_hit = F.coalesce("n_hit", F.lit(0).cast("long"))
    return both.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.coalesce(F.size("items").cast("long"), F.lit(0).cast("long")).alias("n_items"),
        F.sha2(F.coalesce(F.array_join("items", ","), F.lit("")), 256).alias("items_sha256"), ((n_hit > 0) & (20 * n_hit >= F.col("n_words"))).alias("contaminated"),
    )


OP6_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bl AS (SELECT item_id, w, CASE WHEN len(w) < 13 THEN len(w) ELSE 13 END AS n FROM b WHERE len(w) > 0),
bw AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM (SELECT item_id, w, n, unnest(range(1, CAST(len(w) - n + 2 AS BIGINT))) AS i FROM bl)),
dw AS (SELECT r, i, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM (SELECT r, w, n, unnest(range(1, CAST(len(w) - n + 2 AS BIGINT))) AS i FROM d, (SELECT DISTINCT n FROM bl) WHERE len(w) >= n)),
h AS (SELECT r, i, n, item_id FROM dw JOIN bw USING (n, g)),
hw AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT r, i, n FROM h)) GROUP BY r),
hi AS (SELECT r, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS items FROM (SELECT DISTINCT r, CAST(item_id AS VARCHAR) AS s FROM h WHERE item_id IS NOT NULL) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hw USING (r) LEFT JOIN hi USING (r)
"""
