"""Index sizes, costs and profiles as rows of (metric, value)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.contour.columns import counted


def _rows(*pairs: tuple[str, DataFrame]) -> DataFrame:
    """One row for each frame: its number of rows. The counts stay in the plan."""
    return reduce(DataFrame.union, [counted(df).select(F.lit(name).alias("metric"), F.col("n").cast("double").alias("value")) for name, df in pairs])


def _total(name: str, parts: list[tuple[DataFrame, float]]) -> DataFrame:
    one = reduce(DataFrame.union, [counted(df).select((F.col("n") * k).cast("double").alias("n")) for df, k in parts])
    return one.agg(F.sum("n").alias("value")).select(F.lit(name).alias("metric"), "value")


def size_scan(index) -> DataFrame:
    """Labels, and two numbers a vertex."""
    return _total("size_scan", [(index.label_out, 1), (index.label_in, 1), (index.chain, 2)])


def size_segment(index) -> DataFrame:
    """Labels, and two numbers a merged segment."""
    return _total("size_segment", [(index.label_out, 1), (index.label_in, 1), (index.seg_out, 2), (index.seg_in, 2)])


def size_pathtree(tree) -> DataFrame:
    """First reaches that the tree doesn't imply, and three numbers a vertex."""
    return _total("size_pathtree", [(tree.rest, 1), (tree.place, 3)])


def size_hub(hubs: tuple[DataFrame, DataFrame]) -> DataFrame:
    return _total("size_hub", [(hubs[0], 1), (hubs[1], 1)])


def size_chaincover(frontier: DataFrame, chain: DataFrame) -> DataFrame:
    return _total("size_chaincover", [(frontier, 1), (chain, 2)])


def build_profile(index, vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Vertices, edges, width, contour cells, candidates, rounds, labels; wide: 1 if chains are over half the vertices, where a closure by joins does as well."""
    counts = _rows(("vertices", vertices.select("vid").distinct()), ("edges", edges), ("width", index.chain.select("cid").distinct()), ("contour", index.contour), ("candidates", index.candidates), ("rounds", index.selection.select("round").distinct()), ("labels", index.label_out.select("vid").union(index.label_in.select("vid"))))
    wide = index.chain.agg((F.countDistinct("cid") * 2 > F.count("*")).cast("double").alias("value")).select(F.lit("wide").alias("metric"), "value")
    return counts.union(wide)


def contour_vs_closure(contour: DataFrame, frontier: DataFrame, closure: DataFrame) -> DataFrame:
    return _rows(("contour", contour), ("frontier", frontier), ("closure", closure))


def cover_bound(contour: DataFrame) -> DataFrame:
    """What greedy covering may lose at most: a factor of ln(contour) + 1."""
    return counted(contour).select(F.round(F.log(F.col("n").cast("double")) + 1, 6).alias("value")).select(F.lit("bound").alias("metric"), "value")
