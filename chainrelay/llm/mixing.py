"""Mixing sources to target weights by Poisson replication, in DataFrame functions only.

A source's rate is target weight x rows of the mix / rows of the source. Each document's count inverts the Poisson
distribution of that rate at a uniform number from the md5 of seed and doc_id, so a rerun or a lost executor repeats
it; rows are exploded by their count, and a hash of (seed, doc_id, copy) deals and orders the copies over all partitions.

Without stated targets the weight of a source is the square root of its share, made to add up to 1. Sources that
aren't in stated targets get weight 0. A null source is a source of its own. A null doc_id hashes as the empty string. Repeated rows get equal
counts, each its own. An empty table gives an empty mix.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainrelay.llm.common import restored, set_aside

SEED = 9
#: Sources up to this many rows are broadcast; more are joined by a shuffle.
BROADCAST_ROWS = 100_000
#: Up to this rate the distribution is summed from 0; beyond it exp(-rate) nears the least double, so the sum starts 12 deviations below the mean and is scaled to 1.
LARGEST = 500.0


def uniform(*parts: Column | str) -> Column:
    """A number in (0, 1) from 48 bits of the md5 of the parts, joined by colons."""
    text = F.concat_ws(":", *[p if isinstance(p, Column) else F.lit(p) for p in parts])
    return (F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def rates(docs: DataFrame, targets: dict[str | None, float] | None = None, size: float = 1.0) -> DataFrame:
    """source -> n, rate; size: rows of the mix as a multiple of those of docs."""
    counted = docs.groupBy("source").agg(F.count("*").alias("n"))
    if targets is None:
        weighed = counted.withColumn("weight", F.sqrt(F.col("n").cast("double")))
    else:
        given = counted.sparkSession.createDataFrame([(s, float(w)) for s, w in targets.items()], "s string, weight double")
        weighed = counted.join(given, counted["source"].eqNullSafe(given["s"]), "left").drop("s").fillna(0.0, ["weight"])
    all_n, all_weight = weighed.agg(F.sum("n"), F.sum("weight")).first()
    times = float(size) * all_n / all_weight if all_weight else 0.0
    return weighed.select("source", "n", (F.lit(times) * F.col("weight") / F.col("n")).alias("rate"))


def mixed(docs: DataFrame, targets: dict[str | None, float] | None = None, size: float = 1.0, seed: int = SEED) -> DataFrame:
    """docs with copy (from 0) and mix_key, one row for each drawn copy, dealt and sorted by mix_key within partitions."""
    found = rates(docs, targets, size)
    # P(count <= k) for k from 0 until the tail is below 2^-52; the term count is over the mean by 12 deviations
    last = "CAST(rate + 12 * sqrt(rate) + 20 AS INT)"
    steps = lambda k, p, done: f"aggregate(sequence({k}, {last}), named_struct('p', {p}, 'c', array({p})), (s, k) -> named_struct('p', s.p * rate / k, 'c', concat(s.c, array(element_at(s.c, -1) + s.p * rate / k))), s -> {done})"
    # what is left out below is under 2^-64, less than the numbers tell apart
    least = f"CASE WHEN rate <= {LARGEST} THEN 0 ELSE CAST(rate - 12 * sqrt(rate) - 20 AS INT) END"
    near = steps("_least + 1", "1D", "transform(s.c, c -> c / element_at(s.c, -1))")
    found = found.withColumn("_least", F.expr(least))
    limits = found.select(F.col("source").alias("_s"), "_least", F.expr(f"CASE WHEN rate <= {LARGEST} THEN {steps(1, 'exp(-rate)', 's.c')} ELSE {near} END").alias("_c"))
    if limits.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        limits = F.broadcast(limits)
    own, names = set_aside(docs, "doc_id", "source")
    drawn = own.join(limits, own["source"].eqNullSafe(limits["_s"])).withColumn("_u", uniform(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    # so many limits are at or below the number: the smallest k with P(count <= k) above it
    times = F.expr("_least + size(filter(transform(array(_u), u -> transform(_c, c -> c <= u))[0], x -> x))")
    copies = drawn.withColumn("_n", times).where("_n > 0").drop("_s", "_c", "_u", "_least").withColumn("copy", F.explode(F.expr("sequence(0, _n - 1)"))).drop("_n")
    key = F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.col("copy")))
    keyed = copies.withColumn("mix_key", key)
    return restored(keyed, docs, names, "copy", "mix_key").repartition("mix_key").sortWithinPartitions("mix_key")


def op9_mix(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    return mixed(table(spark, sf_dir, "documents")).select("doc_id", "source", "lang", "text", "n_chars", F.col("copy").cast("long").alias("copy"), "mix_key")


def mixing_sql(docs: str = "documents", columns: str = "doc_id, source, lang, text, n_chars") -> str:
    return f"""
WITH RECURSIVE s AS (SELECT source, count(*) AS n, sqrt(CAST(count(*) AS DOUBLE)) AS weight FROM {docs} GROUP BY source),
r AS (SELECT source, (SELECT sum(n) FROM s) * weight / (SELECT sum(weight) FROM s) / n AS rate FROM s),
p AS (SELECT source, rate, 0 AS k, exp(-rate) AS p, exp(-rate) AS c FROM r
  UNION ALL SELECT source, rate, k + 1, p * rate / (k + 1), c + p * rate / (k + 1) FROM p WHERE k < CAST(floor(rate + 12 * sqrt(rate) + 20) AS INT)),
d AS (SELECT *, (CAST(('0x' || substr(md5('{SEED}:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 12)) AS BIGINT) + 0.5) / 281474976710656.0 AS u FROM {docs}),
t AS (SELECT d.*, (SELECT count(*) FROM p WHERE p.source IS NOT DISTINCT FROM d.source AND p.c <= d.u) AS times FROM d),
x AS (SELECT {columns}, unnest(range(0, times)) AS copy FROM t)
SELECT {columns}, CAST(copy AS BIGINT) AS copy, md5('{SEED}:' || coalesce(CAST(doc_id AS VARCHAR), '') || ':' || copy) AS mix_key FROM x
"""
