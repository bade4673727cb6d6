"""From a chain position to what it reaches on other chains: the cell of smallest start at or after it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Positions of one block. Cells and positions meet on (chain, block), so a long chain is dealt over many tasks.
BLOCK = 256


def intervals(contour: DataFrame) -> DataFrame:
    """Cells with after: they answer for positions in (after, p_oid]."""
    w = Window.partitionBy("p_cid", "q_cid").orderBy("p_oid")
    return contour.withColumn("after", F.lag("p_oid", 1, 0).over(w))


def blocked(cells: DataFrame, block: int = BLOCK) -> DataFrame:
    """Interval cells once for each block that they touch."""
    return cells.withColumn("block", F.explode(F.expr(f"sequence((after + 1) div {block}, p_oid div {block})")))


def contour_lookup(points: DataFrame, contour: DataFrame, block: int = BLOCK) -> DataFrame:
    """points with cid, oid -> their columns with relay, entry_oid, entry_vid, a row for each other chain that is reached."""
    cells = blocked(intervals(contour), block).select(F.col("p_cid").alias("cid"), "block", F.col("after").alias("_after"), F.col("p_oid").alias("_upto"), F.col("q_cid").alias("relay"), F.col("q_oid").alias("entry_oid"), F.col("q_vid").alias("entry_vid"))
    at = points.withColumn("block", F.expr(f"CAST(oid div {block} AS BIGINT)"))
    return at.join(cells, ["cid", "block"]).where("_after < oid AND oid <= _upto").drop("block", "_after", "_upto")
