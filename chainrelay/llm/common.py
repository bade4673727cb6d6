"""Helpers that several training-data operators share."""

from __future__ import annotations

import atexit
import contextlib
import gc
import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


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


def checkpointed(df: DataFrame) -> DataFrame:
    """The same rows with their lineage cut; the copy is in the shared checkpoint folder.

    Shuffle files of plans that nothing refers to any more go when the driver's garbage is collected, so that is asked for here: else
    they stay on the executors' disks until its heap happens to fill.
    """
    spark = df.sparkSession
    shared_dir(spark)
    out = df.checkpoint(eager=True)
    del df  # or its plan would still be referred to
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    return out


def store_of(uri: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path, and the path there; a path without a scheme is a local one."""
    return fs.FileSystem.from_uri(uri if "://" in uri else uri.replace("file:", "file://", 1) if uri.startswith("file:/") else f"file://{uri}")


def removed(uri: str) -> None:
    """Removes a folder, if it is there."""
    store, path = store_of(uri)
    with contextlib.suppress(FileNotFoundError):
        store.delete_dir(path)


#: A setting of the running session: the shuffle files of a query go when it ends, so that they needn't wait for the driver's garbage collector.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


class Scratch:
    """Parquet tables below the shared folder: joins with them know their size, and read the columns that they name alone.

    A table is dropped when it isn't needed any more, all that are left go when the application ends.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.root, self.paths = spark, f"{shared_dir(spark).rstrip('/')}/tables-{uuid.uuid4().hex}", {}
        atexit.register(self._close)

    def _close(self) -> None:
        with contextlib.suppress(Exception):
            removed(self.root)

    def kept(self, name: str, df: DataFrame) -> DataFrame:
        path, schema, before = f"{self.root}/{name}-{uuid.uuid4().hex}", df.schema, self.spark.conf.get(CLEAN, "false")
        self.spark.conf.set(CLEAN, "true")
        try:
            df.write.option("parquet.enable.dictionary", "false").parquet(path)  # most columns are hashes: no value comes often
        finally:
            self.spark.conf.set(CLEAN, before)
        self.drop(name)
        self.paths[name] = path
        return self.spark.read.schema(schema).parquet(path)

    def drop(self, name: str) -> None:
        if name in self.paths:
            removed(self.paths.pop(name))


def set_aside(docs: DataFrame, *kept: str) -> tuple[DataFrame, dict[str, str]]:
    """docs with all columns but the kept ones under names that nothing else uses, and these names with the true ones."""
    names = {f"in{i}__": c for i, c in enumerate(docs.columns) if c not in kept}
    return docs.select(*[F.col(f"`{c}`") for c in kept], *[F.col(f"`{c}`").alias(n) for n, c in names.items()]), names


def restored(df: DataFrame, docs: DataFrame, names: dict[str, str], *added: str) -> DataFrame:
    """df with the columns of docs under their own names and order, then the added ones; an added column takes the place of one of its name."""
    back = {c: n for n, c in names.items()}
    return df.select(*[F.col(f"`{back.get(c, c)}`").alias(c) for c in docs.columns if c not in added], *[F.col(a) for a in added])


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser, so that near values give unrelated ones."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


#: Bits of a residue filter: 16 MB whatever the number of values. Where it is full it spares no work, but nothing is lost by it.
FILTER_BITS = 1 << 27


def _filter_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts: dict[int, np.ndarray] = {}
    for batch in batches:
        slot = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        part_of = slot >> np.uint64(16)
        for part in np.unique(part_of).tolist():
            held = parts.setdefault(part, np.zeros(1 << 16, bool))
            held[(slot[part_of == part] & np.uint64(0xFFFF)).astype(np.int64)] = True
    yield pa.RecordBatch.from_arrays([pa.array(list(parts), pa.int32()), pa.array([np.packbits(x).tobytes() for x in parts.values()], pa.binary())], names=["part", "bits"])


def residue_filter(values: DataFrame, bits: int = FILTER_BITS) -> np.ndarray:
    """One bit for each residue modulo `bits` (a power of 2, 2^16 at least) that occurs among the values of a one-column frame of hashes (long)."""
    name = values.columns[0]
    slot = F.col(name).bitwiseAND(F.lit(bits - 1))
    out = np.zeros(bits // 8, np.uint8)
    for i, part in values.select(slot.alias("slot")).repartition(F.shiftrightunsigned("slot", 16)).mapInArrow(_filter_parts, "part int, bits binary").collect():
        out[i << 13 : (i + 1) << 13] |= np.frombuffer(part, np.uint8)
    return out


def may_hold(bits: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Which of the values (any 64-bit integers) have their bit set."""
    slot = values.astype(np.int64) & (8 * len(bits) - 1)
    return (bits[slot >> 3] >> (7 - (slot & 7)).astype(np.uint8)) & 1 > 0


def connected_components(edges: DataFrame) -> DataFrame:
    """(a long, b long) links -> (node, root): root is the smallest node that node reaches.

    Alternates two star contractions until the links are a star for each component; each round is two
    map-combined minimum aggregations and two equi joins, so a node with very many links is split by skew handling.
    Nodes without links don't appear. Links with a null end and self links are ignored.
    """
    e = checkpointed(edges.where("a <> b").selectExpr("greatest(a, b) AS u", "least(a, b) AS v").distinct())
    seen = None
    while True:
        now = e.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if now[0] == 0 or now == seen:
            break
        seen = now
        both = e.union(e.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        wide = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = wide.groupBy("u").agg(F.min("v").alias("m"))
        e = checkpointed(wide.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low).distinct())
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).union(e.select("v", "v").distinct())
