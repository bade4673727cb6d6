"""What every module needs from the session: tables, and cutting lineage in a folder that all executors share."""

from __future__ import annotations

import re
import tempfile

from pyspark.sql import DataFrame, SparkSession

_kept: dict[tuple, object] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a temporary one of our own only where that is unset and one machine does all."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[[^,]*(, *\d+)?\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='chainrelay-')}"
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(found)
    return found


def cut(df: DataFrame) -> DataFrame:
    """The same rows without their lineage, written once to the shared checkpoint folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def once(spark: SparkSession, key: tuple, build):
    """build()'s value, kept for the query that is under way: an index is built once and read by all its parts."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = build()
    return _kept[key]


def alone(run):
    """A query that takes nothing over from those before it: it reads its tables itself, as they are by then."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        _kept.clear()
        return run(spark, sf_dir)

    return query
