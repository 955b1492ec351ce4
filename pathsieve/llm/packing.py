"""Packing in space-filling-curve order.

A document's token ids are hashed to random signs along a few directions; the sums, scaled by the length of the counts,
are its place, which a Hilbert curve maps to one key. Documents are range-sorted by key, so each task holds a
stretch of the curve, and laid one after another into sequences, cut where a sequence is full: neighbours on the curve
share sequences, and only the last sequence of a stretch stays open. These ends, at most one sequence a task, are laid
one after another in a second pass in the same order, so that all but one sequence are full.

Defined results: null and empty texts are the end id alone, at the curve's start; equal texts are neighbours, in order
of key; repeated rows are packed each; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, mix64, partitions, small_batches, texts, tidy

LENGTH = 2048
DIMENSIONS = 3
BITS = 10


def hilbert_key(cells: np.ndarray, bits: int) -> np.ndarray:
    """Places along the Hilbert curve of integer points (n, dimensions), each coordinate of `bits` bits.

    Coordinates are untangled from the highest bit down: where a bit is set the lower bits of the first coordinate are
    inverted, elsewhere they are exchanged with this coordinate's; a Gray code then orders the bits, interleaved.
    """
    x = cells.astype(np.int64).T.copy()
    d = len(x)
    for b in range(bits - 1, 0, -1):
        low = (1 << b) - 1
        for i in range(d):
            on = (x[i] >> b & 1).astype(bool)
            swap = (x[0] ^ x[i]) & low
            x[0] ^= np.where(on, low, swap)
            x[i] ^= np.where(on, 0, swap)
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    for b in range(bits - 1, 0, -1):
        t ^= np.where(x[d - 1] >> b & 1, (1 << b) - 1, 0)
    x ^= t
    key = np.zeros_like(t)
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            key = key << 1 | (x[i] >> b & 1)
    return key


def places(documents: list[np.ndarray], dimensions: int = DIMENSIONS, bits: int = BITS) -> np.ndarray:
    """Cell of each document: the signs that the low bits of its ids' hashes give are summed and scaled by the length of
    the ids' counts. Documents without ids lie at the origin."""
    out = np.zeros((len(documents), dimensions), np.int64)
    sizes = np.array([len(x) for x in documents], np.int64)
    if not sizes.sum():
        return out
    # (document, id) as one number: one sort counts the ids of all of them
    key = np.sort(np.repeat(np.arange(len(documents), dtype=np.uint64) << np.uint64(32), sizes) | np.concatenate(documents).astype(np.uint64))
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    counts = np.diff(first, append=len(key)).astype(np.float64)
    key = key[first]
    signs = 1.0 - 2.0 * (mix64(key & np.uint64(0xFFFFFFFF))[:, None] >> np.arange(dimensions, dtype=np.uint64) & np.uint64(1)).astype(np.float64)
    some = np.flatnonzero(sizes)
    starts = np.searchsorted(key >> np.uint64(32), some.astype(np.uint64))
    v = np.add.reduceat(counts[:, None] * signs, starts) / np.sqrt(np.add.reduceat(counts * counts, starts))[:, None]
    # a logistic curve spreads what is about normal evenly over the cells
    out[some] = np.clip((1 / (1 + np.exp(-1.702 * v)) * (1 << bits)).astype(np.int64), 0, (1 << bits) - 1)
    return out


def _lay(stream, at: int, length: int):
    """Cuts (key, start, ids, total) pieces into those of sequences: (sequence, offset, key, start, ids, total)."""
    for key, start, ids, total in stream:
        done = 0
        while done < len(ids):
            offset = at % length
            n = min(length - offset, len(ids) - done)
            yield at // length, offset, key, start + done, ids[done : done + n], total
            done, at = done + n, at + n


OUT = "k bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence bigint, offset bigint"


def _crc(ids: np.ndarray) -> int:
    return zlib.crc32(ids.astype("<u4").tobytes())


def pack(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text", length: int = LENGTH) -> DataFrame:
    """(key, start, length, ids_crc32, doc_tokens, sequence_id, offset), one row a piece."""
    import pyarrow as pa

    spark = docs.sparkSession
    n = partitions(spark)
    small_batches(spark)

    def encode(batches):
        from .tokens import Encoder

        encoder = Encoder.shared(path)
        for b in batches:
            found = encoder.encode_many(texts(b.column(1)))
            blobs = [ids.tobytes() for ids in found]
            curve = hilbert_key(np.concatenate([places([ids[:-1] for ids in found[at : at + 512]]) for at in range(0, max(len(found), 1), 512)]), BITS)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(curve, pa.int64()), pa.array([encoder.kind.itemsize] * len(blobs), pa.int32()), pa.array(blobs, pa.binary())], ["k", "curve", "size", "ids"])

    encoded = materialise(docs.select(F.col(key).cast("long"), F.col(text)).mapInArrow(tidy(encode), "k bigint, curve bigint, size int, ids binary"), "packing-ids")
    ordered = encoded.repartitionByRange(n, "curve", "k").sortWithinPartitions("curve", "k", "ids")

    def first(batches):
        from pyspark import TaskContext

        from .tokens import Encoder

        Encoder.forget()
        part = TaskContext.get().partitionId()

        def stream():
            for b in batches:
                for k, size, ids in zip(*[b.column(c).to_pylist() for c in ("k", "size", "ids")], strict=True):
                    ids = np.frombuffer(ids, f"<u{size}")
                    yield k, 0, ids, len(ids)

        def rows(pieces, tail):
            cols = list(zip(*pieces, strict=True))
            m = len(pieces)
            return pa.RecordBatch.from_arrays(
                [
                    pa.array([part] * m, pa.int64()), pa.array([tail] * m), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64()), pa.array([len(x) for x in cols[4]], pa.int64()),
                    pa.array([_crc(x) for x in cols[4]], pa.int64()), pa.array(cols[5], pa.int64()), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()),
                    pa.array([x.astype("<u4").tobytes() if tail else None for x in cols[4]], pa.binary()),
                ],
                ["part", "tail", "k", "start", "length", "ids_crc32", "doc_tokens", "sequence", "offset", "ids"],
            )

        full, open_, held = [], [], 0
        for piece in _lay(stream(), 0, length):
            open_.append(piece)
            held += len(piece[4])
            if held == length:
                full += open_
                open_, held = [], 0
                if len(full) >= 2_000:
                    yield rows(full, False)
                    full = []
        if full:
            yield rows(full, False)
        if open_:
            yield rows(open_, True)

    laid = materialise(ordered.mapInArrow(tidy(first), f"part bigint, tail boolean, {OUT}, ids binary"), "packing-pieces")
    # two numbers for each task
    facts = laid.groupBy("part").agg(F.coalesce(F.max(F.when(~F.col("tail"), F.col("sequence"))) + 1, F.lit(0)).alias("full"), F.coalesce(F.sum(F.when(F.col("tail"), F.col("length"))), F.lit(0)).alias("open")).orderBy("part").collect()
    base, ends, sequences, rest = {}, {}, 0, 0
    for r in facts:
        base[r["part"]], ends[r["part"]] = sequences, rest
        sequences, rest = sequences + r["full"], rest + r["open"]

    def second(batches):
        for b in batches:
            out = []
            for part, k, start, total, offset, ids in zip(*[b.column(c).to_pylist() for c in ("part", "k", "start", "doc_tokens", "offset", "ids")], strict=True):
                for s, o, _, at, cut, _ in _lay([(k, start, np.frombuffer(ids, "<u4"), total)], ends[part] + offset, length):
                    out.append((k, at, len(cut), _crc(cut), total, sequences + s, o))
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in range(7)], ["k", "start", "length", "ids_crc32", "doc_tokens", "sequence", "offset"])

    names = ["k", "start", "length", "ids_crc32", "doc_tokens", "sequence", "offset"]

    def shifted(batches):
        for b in batches:
            p = b.column(0).to_pylist()
            s = b.column(b.schema.get_field_index("sequence")).to_numpy() + np.array([base[x] for x in p], np.int64) if p else []
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)) if c != "sequence" else pa.array(s, pa.int64()) for c in names], names)

    whole = laid.where("not tail").select("part", *names).mapInArrow(shifted, OUT)
    rest_ = laid.where("tail").select("part", "k", "start", "doc_tokens", "offset", "ids").mapInArrow(second, OUT)
    return whole.unionByName(rest_).select(F.col("k").alias(key), "start", "length", "ids_crc32", "doc_tokens", F.col("sequence").alias("sequence_id"), "offset")
