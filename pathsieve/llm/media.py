"""Media columns: binary columns of progressive JPEG, their payloads, tensors and features, by Arrow batches."""

from __future__ import annotations

import hashlib
import zlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import jpeg
from .common import small_batches, texts

BLOCK = 64


def padded(text: bytes) -> bytes:
    """UTF-8 with zero bytes appended up to a positive multiple of 64."""
    return text.ljust(max(BLOCK, -(-len(text) // BLOCK) * BLOCK), b"\0")


def decode_column(df: DataFrame, column: str, tensor: str = "rgb") -> DataFrame:
    """Adds {tensor}_height, {tensor}_width and {tensor} (bytes, row by row, three a pixel) of a JPEG column. Several
    images one after another in a value, as long payloads are stored, are joined along the width; so they must be of one
    height. Null values and those with a malformed image or with images of unequal height give nulls. Columns of these
    names that df already has are replaced."""
    import numpy as np
    import pyarrow as pa

    small_batches(df.sparkSession)
    extra = f"{tensor}_height int, {tensor}_width int, {tensor} binary"
    if column.lower() in (f"{tensor}_height", f"{tensor}_width", tensor):
        raise ValueError("the tensor's columns would replace the media column")
    df = df.drop(f"{tensor}_height", f"{tensor}_width", tensor)
    from pyspark.sql.types import StructType

    schema = StructType([*df.schema.fields, *StructType.fromDDL(extra).fields])
    names = schema.names

    def run(batches):
        for b in batches:
            out = []
            for media in b.column(b.schema.get_field_index(column)).to_pylist():
                try:
                    t = np.concatenate([x.rgb() for x in jpeg.images(media)], axis=1) if media is not None else None
                except (jpeg.JpegError, KeyError, IndexError, ValueError):
                    t = None
                out.append((None, None, None) if t is None else (t.shape[0], t.shape[1], t.tobytes()))
            arrays = [pa.array([x[i] for x in out], kind) for i, kind in enumerate((pa.int32(), pa.int32(), pa.binary()))]
            yield pa.RecordBatch.from_arrays([*b.columns, *arrays], names)

    return df.mapInArrow(run, schema)


def round_trip(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Stores every text as JPEG, reads the stored bytes back and computes features from the tensors.

    One pass, no shuffle. Null texts count as empty; equal texts give equal values; ids may repeat or be null.
    """
    import pyarrow as pa

    small_batches(docs.sparkSession)
    kind = docs.schema[key].dataType.simpleString()

    def one(raw: bytes) -> tuple:
        media = jpeg.store(padded(raw))
        read = jpeg.images(media)
        payload = b"".join(jpeg.payload_of(x) for x in read)
        feature = jpeg.feature([x.rgb() for x in read])
        return len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-BLOCK:]), len(media), hashlib.sha256(media).hexdigest(), feature

    fields = [("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]

    def run(batches):
        for b in batches:
            found = [one(t) for t in texts(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array([x[i] for x in found], t) for i, (_, t) in enumerate(fields)]], ["k", *[n for n, _ in fields]])

    ddl = ", ".join(f"{n} {'bigint' if t == pa.int64() else 'string'}" for n, t in fields)
    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, {ddl}").withColumnRenamed("k", key)
