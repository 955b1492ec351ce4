"""Directly addressable codes: token files in which any id is read without decoding a block.

An id is cut into chunks of `width` bits, lowest first. Level l holds the l-th chunk of every id that has one, and a
bitmap tells which of them go on at level l+1; a directory of ranks (set bits before each 512-bit stretch) leads from a
place at one level to its place at the next. A stretch of ids is read level by level by array operations.

A file holds the documents of a range of keys in ascending order: key and first place of each, then the levels.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, partitions, shared_dir, small_batches, texts

MAGIC = b"DAC1"
STRETCH = 512
#: Ids after which a file is closed; a longer document still stays whole.
FILE_IDS = 4_000_000


class Codes:
    """ids as levels of (chunks, continuation bits, rank directory)."""

    def __init__(self, levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]], n: int, width: int):
        self.levels, self.n, self.width = levels, n, width

    @classmethod
    def of(cls, ids: np.ndarray, width: int = 8) -> "Codes":
        if not 1 <= width <= 8:
            raise ValueError("chunks of one to eight bits")
        # ids keep their own width, two bytes for most vocabularies
        rest, levels = (ids if ids.dtype.itemsize > 1 else ids.astype(np.uint16)), []
        kind = rest.dtype.type
        while True:
            chunk = (rest & kind((1 << width) - 1)).astype(np.uint8)
            rest = rest >> kind(width)
            goes_on = rest > 0
            bits = np.packbits(goes_on, bitorder="little")
            per = np.bitwise_count(np.pad(bits, (0, -len(bits) % (STRETCH // 8))).reshape(-1, STRETCH // 8)).sum(axis=1, dtype=np.int64)
            ranks = np.concatenate([[0], np.cumsum(per)]).astype("<u4")
            levels.append((chunk, bits, ranks))
            rest = rest[goes_on]
            if not len(rest):
                return cls(levels, len(ids), width)

    def rank(self, level: int, i: int) -> int:
        """Set continuation bits before place i."""
        _, bits, ranks = self.levels[level]
        s = i // STRETCH
        between = bits[s * STRETCH // 8 : i // 8]
        count = int(ranks[s]) + int(np.bitwise_count(between).sum())
        return count + int(np.bitwise_count(bits[i // 8] & np.uint8((1 << i % 8) - 1))) if i % 8 else count

    def access(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        out, shift = 0, 0
        for level in range(len(self.levels)):
            chunk, bits, _ = self.levels[level]
            out |= int(chunk[i]) << shift
            if not bits[i // 8] >> (i % 8) & 1:
                break
            i, shift = self.rank(level, i), shift + self.width
        return out

    def stretch(self, a: int, b: int, level: int = 0) -> np.ndarray:
        """ids a..b-1."""
        chunk, bits, _ = self.levels[level]
        out = chunk[a:b].astype(np.uint32)
        on = np.unpackbits(bits[a // 8 : -(-b // 8)], bitorder="little")[a % 8 : a % 8 + b - a].astype(bool)
        if on.any():
            at = self.rank(level, a)
            out[on] |= self.stretch(at, at + int(on.sum()), level + 1) << np.uint32(self.width)
        return out

    def to_bytes(self) -> bytes:
        head = np.array([self.n, self.width, len(self.levels), *[len(c) for c, _, _ in self.levels]], "<i8").tobytes()
        return head + b"".join(x.tobytes() for level in self.levels for x in level)

    @classmethod
    def from_bytes(cls, data: memoryview) -> "Codes":
        n, width, many = np.frombuffer(data, "<i8", 3).tolist()
        sizes = np.frombuffer(data, "<i8", many, 24).tolist()
        at, levels = 24 + 8 * many, []
        for size in sizes:
            parts = []
            for kind, count in ((np.uint8, size), (np.uint8, -(-size // 8)), ("<u4", -(-size // STRETCH) + 1)):
                parts.append(np.frombuffer(data, kind, count, at))
                at += parts[-1].nbytes
            levels.append(tuple(parts))
        return cls(levels, n, width)


class TokenFile:
    """Keys (null: none), first places and codes of the documents of one file."""

    def __init__(self, keys: np.ndarray, missing: np.ndarray, starts: np.ndarray, codes: Codes):
        self.keys, self.missing, self.starts, self.codes = keys, missing, starts, codes

    @classmethod
    def of(cls, keys: list, ids: list[np.ndarray], width: int = 8) -> "TokenFile":
        starts = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype("<i8")
        return cls(np.array([k or 0 for k in keys], "<i8"), np.array([k is None for k in keys], np.uint8), starts, Codes.of(np.concatenate(ids) if ids else np.zeros(0, np.uint32), width))

    def to_bytes(self) -> bytes:
        body = np.array([len(self.keys)], "<i8").tobytes() + self.keys.tobytes() + self.starts.tobytes() + self.missing.tobytes() + self.codes.to_bytes()
        return MAGIC + zlib.crc32(body).to_bytes(4, "little") + body

    @classmethod
    def from_bytes(cls, data: bytes) -> "TokenFile":
        if data[:4] != MAGIC or zlib.crc32(data[8:]) != int.from_bytes(data[4:8], "little"):
            raise ValueError("not a whole token file")
        body = memoryview(data)[8:]
        n = int(np.frombuffer(body, "<i8", 1)[0])
        keys, starts = np.frombuffer(body, "<i8", n, 8), np.frombuffer(body, "<i8", n + 1, 8 + 8 * n)
        at = 16 + 16 * n
        return cls(keys, np.frombuffer(body, np.uint8, n, at), starts, Codes.from_bytes(body[at + n :]))

    def document(self, i: int) -> np.ndarray:
        return self.codes.stretch(int(self.starts[i]), int(self.starts[i + 1]))


def put(folder: str, name: str, data: bytes) -> None:
    """Write under a name of its own and move: a task that is run again, or twice, leaves one whole file."""
    import uuid

    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(folder) if ":" in folder.split("/")[0] else (fs.LocalFileSystem(), folder)
    system.create_dir(inner, recursive=True)
    own = f"{inner}/_{name}.{uuid.uuid4().hex}"
    with system.open_output_stream(own) as out:
        out.write(data)
    system.move(own, f"{inner}/{name}")


def write(docs: DataFrame, folder: str, path: str, key: str = "doc_id", text: str = "text", width: int = 8) -> DataFrame:
    """Writes token files in ascending order of key (nulls first, ties by text). Returns (shard, documents, ids), one
    row a file; shards ascend with keys. The action on what is returned does the writing."""
    import pyarrow as pa

    n = partitions(docs.sparkSession)
    small_batches(docs.sparkSession)
    ordered = docs.select(F.col(key).cast("long").alias("k"), F.col(text).alias("t")).repartitionByRange(n, "k").sortWithinPartitions("k", "t")

    def run(batches):
        from pyspark import TaskContext

        from .tokens import Encoder

        encoder, shard = Encoder.shared(path), TaskContext.get().partitionId() << 20
        keys, ids, held = [], [], 0

        def close():
            put(folder, f"{shard:014d}.dac", TokenFile.of(keys, ids, width).to_bytes())
            return pa.RecordBatch.from_arrays([pa.array([shard]), pa.array([len(keys)]), pa.array([held])], ["shard", "documents", "ids"])

        for b in batches:
            for k, one in zip(b.column(0).to_pylist(), encoder.encode_many(texts(b.column(1))), strict=True):
                keys.append(k)
                ids.append(one)
                held += len(one)
                if held >= FILE_IDS:
                    yield close()
                    keys, ids, held, shard = [], [], 0, shard + 1
        if keys:
            yield close()

    return ordered.mapInArrow(run, "shard bigint, documents bigint, ids bigint")


def read(spark, folder: str, sizes: dict[int, int], key: str = "doc_id") -> DataFrame:
    """(key, start, n_tokens, ids_crc32) of every document in the files; start counts the ids of all documents before
    it, in all files. sizes: shard -> ids in it, one number a file."""
    import pyarrow as pa

    before, total = {}, 0
    for s in sorted(sizes):
        before[s], total = total, total + sizes[s]
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.dac").load(folder).select(F.regexp_extract("path", r"(\d+)\.dac$", 1).cast("long").alias("shard"), "content")

    def run(batches):
        for b in batches:
            for shard, content in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                f = TokenFile.from_bytes(content.as_py())
                n = len(f.keys)
                crc = [zlib.crc32(f.document(i).astype("<u4").tobytes()) for i in range(n)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(f.keys, pa.int64(), mask=f.missing.astype(bool)), pa.array(f.starts[:-1] + before[shard]), pa.array(np.diff(f.starts)), pa.array(crc, pa.int64())], [key, "start", "n_tokens", "ids_crc32"]
                )

    # a file or a few lie in each partition of the scan: no shuffle of their bytes
    return files.mapInArrow(run, f"{key} bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def round_trip(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Encodes, writes and reads back. Null and empty texts are the end id alone; repeated and null keys keep a document
    each; an empty table writes no files and gives an empty result."""
    spark = docs.sparkSession
    folder = shared_dir(spark, "tokens")
    sizes = {r["shard"]: r["ids"] for r in materialise(write(docs, folder, path, key, text), "token-files").collect()}  # a row for each file
    if not sizes:
        return spark.createDataFrame([], f"{key} bigint, start bigint, n_tokens bigint, ids_crc32 bigint")
    return read(spark, folder, sizes, key)
