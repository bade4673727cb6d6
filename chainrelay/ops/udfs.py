"""Functions of our own for SQL: a grouped aggregate, table functions, and a SQL function."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from chainrelay.session import table
from chainrelay.sources.edges import conv_turns


@udtf(returnType="oid int")
class ExpandSegment:
    """A row for each position of a segment."""

    def eval(self, lo: int, hi: int) -> Iterator[tuple[int]]:
        for oid in range(lo, hi + 1):
            yield (oid,)


@udtf(returnType="href string")
class Hrefs:
    def eval(self, html: str | None) -> Iterator[tuple[str]]:
        for m in re.finditer('href="([^"]*)"', html or ""):
            yield (m.group(1),)


def stairs_of(p: pd.Series, q: pd.Series) -> int:
    """How many of the points (p, q) of a chain pair no other dominates: a check of the windowed prune."""
    best, n = None, 0
    for a, b in sorted(zip(p, q, strict=True), key=lambda x: (-x[0], x[1])):
        if best is None or b < best:
            best, n = b, n + 1
    return n


def _stairs(spark: SparkSession, sf: str) -> DataFrame:
    count = F.pandas_udf(stairs_of, "int")
    f = conv_turns()
    c = f.chains(spark, sf)
    e = f.edges(spark, sf).join(c.select(F.col("vid").alias("src"), F.col("cid").alias("p_cid"), F.col("oid").alias("p")), "src").join(c.select(F.col("vid").alias("dst"), F.col("cid").alias("q_cid"), F.col("oid").alias("q")), "dst")
    return e.where("p_cid <> q_cid").groupBy("p_cid", "q_cid").agg(count("p", "q").alias("stairs"))


def _expanded(spark: SparkSession, sf: str) -> DataFrame:
    spark.udtf.register("expand_segment", ExpandSegment)
    conv_turns().chains(spark, sf).groupBy("cid").agg(F.min("oid").alias("lo"), F.max("oid").alias("hi")).createOrReplaceTempView("chain_ranges")
    return spark.sql("SELECT cid, x.oid FROM chain_ranges, LATERAL expand_segment(lo, hi) x")


def _hrefs(spark: SparkSession, sf: str) -> DataFrame:
    spark.udtf.register("hrefs", Hrefs)
    table(spark, sf, "pages").createOrReplaceTempView("pages_view")
    return spark.sql("SELECT page_id, h.href FROM pages_view, LATERAL hrefs(html) h")


def _dominated(spark: SparkSession, sf: str) -> DataFrame:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dominates(x INT, y INT, x2 INT, y2 INT) RETURNS BOOLEAN RETURN x >= x2 AND y <= y2")
    table(spark, sf, "part").createOrReplaceTempView("part_view")
    return spark.sql("SELECT p_partkey, dominates(p_size, 10, 25, 20) AS big FROM part_view")


def registered() -> dict[str, tuple[Callable, str]]:
    f = conv_turns()
    return {
        "udaf_stairs": (_stairs, f"WITH c AS ({f.chain_sql}), x AS (SELECT a.cid AS p_cid, b.cid AS q_cid, a.oid AS p, min(b.oid) AS q FROM ({f.sql}) e JOIN c a ON a.vid = src JOIN c b ON b.vid = dst WHERE a.cid <> b.cid GROUP BY ALL) SELECT p_cid, q_cid, CAST(count(*) AS INTEGER) AS stairs FROM (SELECT *, min(q) OVER (PARTITION BY p_cid, q_cid ORDER BY p ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS later FROM x) WHERE later IS NULL OR later > q GROUP BY ALL"),
        "udtf_expand_segment": (_expanded, f"SELECT cid, oid FROM ({f.chain_sql})"),
        "udtf_hrefs": (_hrefs, "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages"),
        "sql_dominates": (_dominated, "SELECT p_partkey, p_size >= 25 AS big FROM part"),
    }
