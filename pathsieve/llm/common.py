"""What the training-data operators share: tables, the shared folder, hashing, connected components."""

from __future__ import annotations

import atexit
import ctypes
import gc
import tempfile
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of anything but these ASCII white-space bytes (0x20, 0x09-0x0D); bytes.split() cuts at just these.
WORD = r"[^\x20\x09-\x0D]+"
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_own_dir: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_dir(spark: SparkSession, label: str) -> str:
    """A fresh path in the folder that the driver and all executors share.

    The session names it in spark.checkpoint.dir; where it is unset a temporary one is made in local mode only, as in
    tests, and a cluster gets an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not base:
        if "dir" not in _own_dir:
            keep = tempfile.TemporaryDirectory(prefix="pathsieve-")
            atexit.register(keep.cleanup)
            _own_dir["dir"] = f"file://{keep.name}"
        base = _own_dir["dir"]
    return f"{base.rstrip('/')}/pathsieve-{label}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, label: str, partition_by: str | None = None) -> DataFrame:
    """Write to the shared folder and read again: cuts the lineage and outlives lost executors. With partition_by, a
    folder for each value of that column.

    The shuffle files of the write go when it is done: nothing reads them again.
    """
    spark = df.sparkSession
    path = shared_dir(spark, label)
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        (df.write.partitionBy(partition_by) if partition_by else df.write).parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path).select(df.columns)


def small_batches(spark: SparkSession, size: int = 8 << 20) -> None:
    """Bounds the bytes of an Arrow batch, so that long texts and large binary values come few at a time."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", size)


def give_back() -> None:
    """Hands the memory that this process has freed to the system. Allocators keep it otherwise: a third of a Python
    worker that has remembered a million words."""
    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # of glibc
        trim(0)


def tidy(run):
    """run, for mapInArrow, that gives memory back when its task ends: a worker serves the tasks of all operators in turn,
    and waits while the JVM beside it works."""

    def tidied(batches):
        try:
            yield from run(batches)
        finally:
            give_back()

    return tidied


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df does not have, in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def partitions(spark: SparkSession) -> int:
    """How many parts a shuffle has: the session's setting, which grows with the cluster and the input."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def remainder(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id's decimal text, modulo; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def mix64(x: np.ndarray) -> np.ndarray:
    """A finaliser of 64-bit words with full avalanche (the public SplitMix64 constants)."""
    x = x.astype(np.uint64, copy=True)
    x += np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def unit(x: np.ndarray) -> np.ndarray:
    """Hashes as uniform numbers in (0, 1)."""
    return ((x >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


class Ids:
    """Hashes of words, remembered between documents; forgets all beyond a bound, so memory stays fixed."""

    def __init__(self, most: int = 600_000):
        self.known: dict[bytes, int] = {}
        self.most = most

    def of(self, words: list[bytes]) -> np.ndarray:
        import xxhash

        known = self.known
        try:
            return np.array([known[w] for w in words], dtype=np.uint64)
        except KeyError:
            if len(known) > self.most:
                known.clear()
            h = xxhash.xxh3_64_intdigest
            for w in words:
                if w not in known:
                    known[w] = h(w)
            return np.array([known[w] for w in words], dtype=np.uint64)


def texts(column) -> list[bytes]:
    """UTF-8 of an Arrow string column; null counts as empty."""
    import pyarrow as pa

    return [b"" if x is None else x for x in column.cast(pa.large_binary()).to_pylist()]


def components(edges: DataFrame, label: str = "components", most_rounds: int = 60) -> DataFrame:
    """Connected components of undirected edges (a, b): rows (node, component), component being the smallest node.

    Alternates two star contractions: every node's larger neighbours move to its smallest one, then every node's smaller
    neighbours do. Minima come from partial aggregation and are joined back, so that a hub's edges are never gathered in
    one task (adaptive execution splits the joined hub). Only nodes that have edges are returned. Self-loops and
    repeated edges are ignored.
    """
    def large(e: DataFrame) -> DataFrame:
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        return both.where("b > a").join(least, "a").select(F.greatest("b", "m").alias("a"), F.least("b", "m").alias("b"))

    def small(e: DataFrame) -> DataFrame:
        least = e.groupBy("a").agg(F.min("b").alias("m"))
        moved = e.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        return moved.unionByName(least.select("a", F.col("m").alias("b")))

    # the second step comes first once: a node with many hubs keeps one, and its hubs' links to each other coincide
    drawn = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    now = materialise(small(drawn).where("a <> b").distinct(), label)
    before = None
    for _ in range(most_rounds):
        now = materialise(small(large(now).where("a <> b").distinct()).where("a <> b").distinct(), label)
        # a sum over decimals cannot overflow; equal count and sum mean that nothing moved
        state = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(
        now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    )
