"""Batches of vertex pairs: pseudo-random ones by rank of the vertex id, and special ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay import lcg
from chainrelay.session import cut


def ranked(vertices: DataFrame) -> DataFrame:
    """(vid, r): r from 0 in the order of vid. Ranks are offsets of range partitions, so no single task sorts all vertices."""
    parts = cut(vertices.select("vid").distinct().repartitionByRange("vid").withColumn("part", F.spark_partition_id()))
    local = parts.withColumn("k", F.row_number().over(Window.partitionBy("part").orderBy("vid")) - 1)
    sizes = parts.groupBy("part").agg(F.count("*").alias("n"))  # a row for each partition
    before = sizes.withColumn("offset", F.sum("n").over(Window.orderBy("part")) - F.col("n")).select("part", "offset")
    return local.join(F.broadcast(before), "part").select("vid", (F.col("k") + F.col("offset")).alias("r"))


def query_batch(vertices: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """n pairs (qid, u, v) of vertices drawn with repetition."""
    spark = vertices.sparkSession
    v = ranked(vertices)
    size = v.agg(F.count("*").alias("size"))
    drawn = spark.range(n).withColumnRenamed("id", "qid").join(F.broadcast(size))
    at = lambda j: F.expr(lcg.partner_sql("qid", str(j), "size", lcg.SPARK_DIV))
    drawn = drawn.select("qid", at(seed).alias("ru"), at(seed + 1).alias("rv"))
    u, w = v.select(F.col("vid").alias("u"), F.col("r").alias("ru")), v.select(F.col("vid").alias("v"), F.col("r").alias("rv"))
    return drawn.join(u, "ru").join(w, "rv").select("qid", "u", "v")


def batch_sql(vertex_sql: str, n: int, seed: int = 1) -> str:
    """The same pairs as SQL: SELECT qid, u, v."""
    at = lambda j: lcg.partner_sql("qid", str(j), "size", lcg.DUCK_DIV)
    return f"""SELECT qid, a.vid AS u, b.vid AS v FROM (SELECT qid, {at(seed)} AS ru, {at(seed + 1)} AS rv FROM (SELECT unnest(range(0, {n})) AS qid), (SELECT count(DISTINCT vid) AS size FROM ({vertex_sql})))
      JOIN (SELECT vid, row_number() OVER (ORDER BY vid) - 1 AS r FROM (SELECT DISTINCT vid FROM ({vertex_sql}))) a ON a.r = ru JOIN (SELECT vid, row_number() OVER (ORDER BY vid) - 1 AS r FROM (SELECT DISTINCT vid FROM ({vertex_sql}))) b ON b.r = rv"""


def same_chain_pairs(chain: DataFrame) -> DataFrame:
    """Every vertex with the next three of its chain, both ways, and with itself."""
    w = Window.partitionBy("cid").orderBy("oid")
    after = chain.select("vid", *[F.lead("vid", i).over(w).alias(f"next{i}") for i in (1, 2, 3)])
    near = after.select("vid", F.explode(F.array("vid", "next1", "next2", "next3")).alias("other")).where("other IS NOT NULL")
    both = near.select(F.col("vid").alias("u"), F.col("other").alias("v")).union(near.select("other", "vid")).distinct()
    return both.select(F.xxhash64("u", "v").alias("qid"), "u", "v")
