"""WARC archives: a Python data source that reads them, and a writer made of Spark's own text sink.

Writing. A record ends with two line breaks (CR LF CR LF), which is what the text sink puts after each row, so archives
are written by the JVM with Spark's commit protocol: files of lost or repeated tasks never count, on any store.
Headers and digests are SQL expressions. Of records with equal payloads, one is the response and others revisit it.
A bitmap of bounded size tells which rows may have an equal: only their payloads are ever shuffled.

Reading. `spark.read.format("warc").load(folder)`: one partition a file, or, where write_index has noted where records
begin, one for each of its pieces. Headers are parsed first; a record that the pushed filters reject (equality,
membership, null tests and, on page_id, comparisons) is skipped by its Content-Length, and with the option
payload=false no block is kept or decoded at all.

Defined results: a null payload counts as empty; equal payloads revisit the largest id; rows that repeat that id
with an equal payload are all responses; a null id is never a target unless all ids of its payload are null.
An empty table writes an archive without records, which reads as an empty table. A file that is cut short, or that
holds anything between records, raises an error: nothing is left out silently.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .common import materialise, shared_dir

#: Fixed values of the format: version line, base-32 alphabet, profile of revisits.
VERSION = "WARC/1.1"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"
SCHEMA = "record_type string, record_id string, target_uri string, date string, payload_digest string, refers_to string, content_type string, page_id bigint, payload_bytes bigint, content_length bigint, payload binary"


def base32(hex_digest: Column) -> Column:
    """Base 32 of a digest given in hex (a multiple of five hex digits): twenty bits make four letters."""
    pieces = []
    for i in range(8):
        v = F.conv(F.substring(hex_digest, 5 * i + 1, 5), 16, 10).cast("int")
        pieces += [F.substring(F.lit(BASE32), F.shiftright(v, s).bitwiseAND(31) + F.lit(1), F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*pieces)


#: Bits that tell which digests may occur more than once: 4 MB in 1024 rows, whatever the input.
BITS = 1 << 25


def _may_repeat(rows: DataFrame, groups: DataFrame) -> tuple[DataFrame, DataFrame]:
    """rows with a digest that may be one of the groups', and those whose digest surely is not."""
    place = lambda digest: F.pmod(F.xxhash64(digest), F.lit(BITS)) + F.lit(1)
    bits = groups.select(place(F.col("_d")).alias("_at")).groupBy(F.bitmap_bucket_number("_at").alias("_bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("_at")).alias("_bits"))
    told = rows.withColumn("_at", place(F.col("digest"))).withColumn("_bucket", F.bitmap_bucket_number("_at")).join(F.broadcast(bits), "_bucket", "left")
    position = F.bitmap_bit_position("_at")
    byte = F.conv(F.hex(F.substring(F.col("_bits"), (F.floor(position / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    hit = F.coalesce(F.call_function("shiftright", byte, F.pmod(position, F.lit(8)).cast("int")).bitwiseAND(1) == 1, F.lit(False))
    return told.where(hit).select(rows.columns), told.where(~hit).select(rows.columns)


def write(pages: DataFrame, path: str, key: str = "page_id", url: str = "url", payload: str = "html", least_bytes: int = 0) -> None:
    """One record a row. Payloads of at least least_bytes are deduplicated by digest and length."""
    rows = pages.select(F.col(key).cast("long").alias("id"), F.coalesce(F.col(url), F.lit("")).alias("url"), F.coalesce(F.col(payload), F.lit("")).alias("body"))
    rows = rows.withColumns({"digest": F.sha1(F.col("body").cast("binary")), "size": F.octet_length("body").cast("long")})
    # only groups of two or more need to be known; each has one row, whatever its size. As a written table their size is
    # known when the join is planned: below Spark's limit they are broadcast, else rows that may repeat are merged with them
    groups = materialise(
        rows.where(F.col("size") >= least_bytes).groupBy("digest", "size").agg(F.max("id").alias("first"), F.count("*").alias("n")).where("n > 1")
        .select(F.col("digest").alias("_d"), F.col("size").alias("_s"), "first"), "warc-groups",
    )
    maybe, once = _may_repeat(rows, groups)
    # no window here: a payload that a third of the rows share stays spread over the tasks of the join
    told = maybe.join(groups, (F.col("digest") == F.col("_d")) & (F.col("size") == F.col("_s")), "left")
    told = told.unionByName(once, allowMissingColumns=True)
    told = told.withColumn("lead", F.col("_d").isNull() | F.col("id").eqNullSafe(F.col("first")))
    name = lambda c: F.concat(F.lit("<urn:pathsieve:page:"), F.coalesce(c.cast("string"), F.lit("none")), F.lit(">"))
    line = lambda k, v: F.concat(F.lit(k + ": "), v, F.lit("\r\n"))
    nothing = F.lit("")
    head = F.concat(
        F.lit(VERSION + "\r\n"),
        line("WARC-Type", F.when(F.col("lead"), "response").otherwise("revisit")),
        line("WARC-Record-ID", name(F.col("id"))),
        line("WARC-Date", F.lit(DATE)),
        line("WARC-Target-URI", F.regexp_replace("url", "[\\r\\n]", "")),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), base32(F.col("digest")))),
        line("X-Payload-Length", F.col("size").cast("string")),
        F.when(F.col("lead"), nothing).otherwise(F.concat(line("WARC-Profile", F.lit(PROFILE)), line("WARC-Refers-To", name(F.col("first"))))),
        line("Content-Type", F.lit("text/html; charset=utf-8")),
        line("Content-Length", F.when(F.col("lead"), F.col("size")).otherwise(0).cast("string")),
        F.lit("\r\n"),
    )
    told.select(F.concat(head, F.when(F.col("lead"), F.col("body")).otherwise(nothing)).alias("value")).write.option("lineSep", "\r\n\r\n").text(path)


class Span(InputPartition):
    def __init__(self, path: str, start: int, stop: int):
        super().__init__((path, start, stop))
        self.path, self.start, self.stop = path, start, stop


INDEX = "_index"


def _system(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)[0] if re.match(r"^\w+:", path) else fs.LocalFileSystem()


def _files(path: str):
    """(places noted by an index or None, archive files under path) for any address that Arrow knows (file, hdfs, s3, ..)."""
    from pyarrow import fs, parquet

    system, inner = fs.FileSystem.from_uri(path) if re.match(r"^\w+:", path) else (fs.LocalFileSystem(), path)
    listed = [x for x in system.get_file_info(fs.FileSelector(inner, recursive=True)) if x.is_file]
    marked = f"/{INDEX}/"
    noted = [parquet.read_table(x.path, filesystem=system).to_pylist() for x in listed if marked in x.path and x.base_name.endswith(".parquet")]
    files = sorted((x for x in listed if marked not in x.path and not x.base_name.startswith(("_", "."))), key=lambda x: x.path)
    return [r for one in noted for r in one] if noted else None, files


def header_fields(head: bytes) -> dict[str, str]:
    out = {}
    for one in head.split(b"\r\n")[1:]:
        k, sep, v = one.partition(b":")
        if sep:
            out[k.strip().lower().decode("latin-1")] = v.strip().decode("utf-8", "replace")
    return out


def _number(s: str | None) -> int | None:
    m = re.search(r"(-?\d+)>?$", s or "")
    return int(m[1]) if m else None


class Stream:
    """Buffered reading with skips, over a seekable file."""

    def __init__(self, file, at: int, piece: int = 1 << 20):
        self.file, self.at, self.piece, self.buffer, self.offset = file, at, piece, b"", 0
        file.seek(at)

    def fill(self) -> bool:
        more = self.file.read(self.piece)
        self.buffer = self.buffer[self.offset :] + more
        self.offset = 0
        return bool(more)

    def until(self, mark: bytes) -> bytes | None:
        """The bytes up to and with mark; None at the end."""
        while (i := self.buffer.find(mark, self.offset)) < 0:
            if not self.fill():
                return None
        out = self.buffer[self.offset : i + len(mark)]
        self.offset = i + len(mark)
        self.at += len(out)
        return out

    def take(self, n: int) -> bytes:
        while len(self.buffer) - self.offset < n and self.fill():
            pass
        out = self.buffer[self.offset : self.offset + n]
        self.offset += len(out)
        self.at += len(out)
        return out

    def skip(self, n: int) -> None:
        have = len(self.buffer) - self.offset
        if n <= have:
            self.offset += n
        else:
            self.file.seek(n - have, 1)
            self.buffer, self.offset = b"", 0
        self.at += n


class Damaged(ValueError):
    """An archive that does not hold whole records one after another."""


def records(file, start: int, stop: int, wanted, payload: bool):
    """(place, fields, payload or None) of the records that begin in [start, stop), start being a record's begin, and
    that wanted(fields) accepts."""
    s = Stream(file, start)
    while s.at < stop:
        at = s.at
        head = s.until(b"\r\n\r\n")
        if head is None or not head.startswith(b"WARC/"):
            raise Damaged(f"no record begins at byte {at}")
        fields = header_fields(head[:-4])
        size = int(fields.get("content-length", 0))
        body = None
        if payload and wanted(fields):
            body = s.take(size)
            yield at, fields, body
        else:
            s.skip(size)
            if wanted(fields):
                yield at, fields, None
        if s.take(4) != b"\r\n\r\n":
            raise Damaged(f"the record at byte {at} does not end where its length says")


def write_index(spark: SparkSession, path: str, piece: int = 64 << 20) -> None:
    """Notes beside the archives (folder _index) where records begin, about one place every `piece` bytes of a file, so
    that readers cut files there. Headers are read, blocks are skipped; one task a file."""
    import pyarrow as pa

    files = [f.path for f in _files(path)[1]]
    todo = spark.createDataFrame([(f,) for f in files], "file string").repartition(max(1, len(files))) if files else spark.createDataFrame([], "file string")

    def run(batches):
        for b in batches:
            for name in b.column(0).to_pylist():
                with _system(path).open_input_file(name) as file:
                    size, begins, at = file.size(), [0], 0
                    for at, _, _ in records(file, 0, size, lambda _: True, False):
                        if at - begins[-1] >= piece:
                            begins.append(at)
                n = len(begins)
                yield pa.RecordBatch.from_arrays([pa.array([name] * n), pa.array(begins, pa.int64()), pa.array([*begins[1:], size], pa.int64())], ["file", "start", "stop"])

    todo.mapInArrow(run, "file string, start bigint, stop bigint").write.mode("overwrite").parquet(f"{path.rstrip('/')}/{INDEX}")


#: Columns that come from headers.
HEADER_OF = {
    "record_type": "warc-type", "record_id": "warc-record-id", "target_uri": "warc-target-uri", "date": "warc-date",
    "payload_digest": "warc-payload-digest", "refers_to": "warc-refers-to", "content_type": "content-type",
}


#: Tests that are answered by headers: (value, values of the test) -> bool. A comparison with null is never true.
COMPARED = {
    "EqualTo": lambda v, t: v is not None and v == t[0], "In": lambda v, t: v is not None and v in t, "IsNotNull": lambda v, t: v is not None, "IsNull": lambda v, t: v is None,
    "GreaterThan": lambda v, t: v is not None and v > t[0], "GreaterThanOrEqual": lambda v, t: v is not None and v >= t[0],
    "LessThan": lambda v, t: v is not None and v < t[0], "LessThanOrEqual": lambda v, t: v is not None and v <= t[0],
}


class WarcReader(DataSourceReader):
    def __init__(self, options):
        self.path = options.get("path", "")
        self.payload = options.get("payload", "true").lower() != "false"
        self.filters: list[tuple[str, str, tuple]] = []

    def pushFilters(self, filters):
        """Tests on header columns are answered while headers are parsed."""
        for f in filters:
            kind = type(f).__name__
            name = f.attribute[0] if len(getattr(f, "attribute", ())) == 1 else None
            if name in HEADER_OF and kind in ("EqualTo", "In", "IsNotNull", "IsNull") or name == "page_id" and kind in COMPARED:
                values = tuple(f.value) if kind == "In" else (f.value,) if hasattr(f, "value") else ()
                self.filters.append((name, kind, values))
            else:
                yield f

    def wanted(self, fields: dict) -> bool:
        for name, kind, values in self.filters:
            v = _number(fields.get("warc-record-id")) if name == "page_id" else fields.get(HEADER_OF[name])
            if not COMPARED[kind](v, values):
                return False
        return True

    def partitions(self):
        noted, files = _files(self.path)
        if noted is None:
            return [Span(f.path, 0, f.size) for f in files] or [Span("", 0, 0)]
        if {r["file"] for r in noted} != {f.path for f in files}:
            raise Damaged("the index names other files than the folder holds: write it again")
        return [Span(r["file"], r["start"], r["stop"]) for r in sorted(noted, key=lambda r: (r["file"], r["start"]))] or [Span("", 0, 0)]

    def read(self, partition):
        if not partition.path:
            return
        with _system(self.path).open_input_file(partition.path) as file:
            for _, f, body in records(file, partition.start, partition.stop, self.wanted, self.payload):
                size = f.get("x-payload-length")
                yield (
                    *[f.get(h) for h in HEADER_OF.values()], _number(f.get("warc-record-id")), int(size) if size is not None else None, int(f.get("content-length", 0)), body,
                )


class WarcSource(DataSource):
    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return WarcReader(self.options)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)


def round_trip(pages: DataFrame, key: str = "page_id", url: str = "url", payload: str = "html", least_bytes: int = 0) -> DataFrame:
    """Writes the archives to the shared folder and reads them back: one row a record.

    Responses are read with their blocks, and length and digest are computed from these; of revisits only the headers
    are read.
    """
    spark = pages.sparkSession
    register(spark)
    path = shared_dir(spark, "warc")
    write(pages, path, key, url, payload, least_bytes)
    responses = spark.read.format("warc").load(path).where("record_type = 'response'")
    revisits = spark.read.format("warc").option("payload", "false").load(path).where("record_type = 'revisit'")
    number = lambda c: F.regexp_extract(c, r"(-?\d+)>$", 1).cast("long")
    one = responses.select(F.col("page_id"), F.octet_length("payload").cast("long").alias("payload_bytes"), base32(F.sha1("payload")).alias("payload_digest"), "record_type", F.lit(None).cast("long").alias("refers_to"))
    two = revisits.select("page_id", "payload_bytes", F.regexp_replace("payload_digest", "^sha1:", "").alias("payload_digest"), "record_type", number(F.col("refers_to")).alias("refers_to"))
    return one.unionByName(two)
