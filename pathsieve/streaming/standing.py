"""Structured Streaming over arriving locations: phases, trips, the trajectory store as keyed state, standing queries.

Sources are Parquet folders that grow. State is bounded: windows close by watermark, an object keeps its heading, its
last record and what is still out of order. Standing queries and incremental counts keep a log of samples in files.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.space import SIDE, GridSpec
from ..lineage import shared_path
from ..operators.chain import grams, merge, s
from ..operators.store import check_order
from ..sources.tables import micros

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def slices(events: DataFrame, path: str, n: int = 10, order: list[int] | None = None) -> None:
    """Copies a finished events table into a folder as n files in order of time (or in the given order of slices), as if
    they had arrived one by one."""
    ready = events.withColumn("ts", F.timestamp_micros(micros(F.col("ts"))))
    bounds = ready.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).first()
    a, b = (int(x.timestamp()) for x in bounds)
    part = F.least(F.lit(n - 1), F.floor((F.unix_seconds("ts") - a) * n / max(1, b - a + 1)))
    for i in order or range(n):
        ready.where(part == i).coalesce(1).write.mode("append").parquet(path)


def source(spark: SparkSession, path: str, files_a_batch: int = 1, lateness: str = "12 hours") -> DataFrame:
    """The stream with its watermark."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_batch).parquet(path).withWatermark("ts", lateness)


def deduplicated(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def phase_counts(stream: DataFrame, width: str = "6 hours") -> DataFrame:
    """Events by phase and type; a phase is given out when the watermark passes its end."""
    return stream.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("phase_us"), "event_type", "n")


def arriving(samples: DataFrame, path: str, delta_us: int, n: int = 4) -> DataFrame:
    """Lattice samples as a stream: copied into a folder as n files in order of step, with their time as ts."""
    spark = samples.sparkSession
    ready = samples.withColumn("ts", F.timestamp_micros(F.col("step") * delta_us))
    lo, hi = samples.agg(F.min("step"), F.max("step")).first()
    for i in range(n):
        part = F.least(F.lit(n - 1), F.floor((F.col("step") - (lo or 0)) * n / ((hi or 0) - (lo or 0) + 1)))
        ready.where(part == i).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(ready.schema).option("maxFilesPerTrigger", 1).parquet(path)


def objects_by_cell(stream: DataFrame, width: str = "6 hours", lateness: str = "12 hours") -> DataFrame:
    """(phase_us, cell, n) of a stream of samples: a phase is given out when the watermark passes its end."""
    late = stream.withWatermark("ts", lateness)
    return late.groupBy(F.window("ts", width).alias("w"), "cell").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("phase_us"), "cell", "n")


LEGS = "oid bigint, ts timestamp, x bigint, y bigint, v2 bigint"


def speed_histogram(legs: DataFrame, grid: GridSpec, width: str = "24 hours", slide: str = "6 hours", lateness: str = "30 days") -> DataFrame:
    """(from_us, cell, v2): top squared speed of what leaves each cell within sliding windows, a velocity histogram that
    follows the day. To be run in update mode: a window's top only grows, so the largest update is its last."""
    placed = legs.withWatermark("ts", lateness).select("ts", grid.cell(F.col("x"), F.col("y")).alias("cell"), "v2")
    return placed.groupBy(F.window("ts", width, slide).alias("w"), "cell").agg(F.max("v2").alias("v2")).select(F.unix_micros("w.start").alias("from_us"), "cell", "v2")


def trips(stream: DataFrame, pause: str = "48 hours") -> DataFrame:
    """Sessions of an object between pauses."""
    return stream.groupBy(F.session_window("ts", pause).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("w.start").alias("from_us"), F.unix_micros("w.end").alias("to_us"), "n")


SAMPLES = "oid bigint, step bigint, x bigint, y bigint"


def store(stream: DataFrame, delta_us: int, legs: bool = False) -> DataFrame:
    """Lattice samples (oid, step, x, y) as keyed state: dead reckoning, folding and interpolation of each object when
    its next record arrives. Records that the stream's watermark may still let past wait until they can be put in order.
    With legs, rows (oid, ts, x, y, v2): the squared way from each sample to the next one."""
    import json

    import pandas as pd

    def fold(u: int) -> int:
        p = u % (2 * SIDE)
        return p if p < SIDE else 2 * SIDE - 1 - p

    def advance(key, frames, state):
        oid = int(key[0])
        turn, ux, uy, last, held, before = json.loads(state.get[0]) if state.exists else [0, (oid % 25 % 5) * 10_000 + 5_000, (oid % 25 // 5) * 10_000 + 5_000, None, [], None]
        for f in frames:
            held += [[int(a), int(b), float(c), int(d)] for a, b, c, d in zip(f["us"], f["event_id"], f["value"], f["k"], strict=True)]
        held.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        ready = [r for r in held if r[0] <= mark]
        held = held[len(ready) :]
        out = []
        for us, _, value, k in ready:
            turn += 1 if k < 10 else 3 if k >= 90 else 0
            stride, heading = int(value * 20 + 0.5), (oid + turn) % 4
            ux += (stride, 0, -stride, 0)[heading]
            uy += (0, stride, 0, -stride)[heading]
            x, y = fold(ux), fold(uy)
            if last is not None and us > last[0]:
                t0, x0, y0 = last
                for step in range(-(-t0 // delta_us), -(-us // delta_us)):
                    a, b, w = us - step * delta_us, step * delta_us - t0, us - t0
                    out.append((oid, step, (x0 * a + x * b) // w, (y0 * a + y * b) // w))
            last = [us, x, y]
        samples = out if before is None else [tuple(before), *out]
        state.update((json.dumps([turn, ux, uy, last, held, list(samples[-1]) if samples else None]),))
        if held:
            state.setTimeoutTimestamp(max(held[0][0] // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        if legs:
            moved = [(a[0], pd.Timestamp(a[1] * delta_us, unit="us"), a[2], a[3], (b[2] - a[2]) ** 2 + (b[3] - a[3]) ** 2) for a, b in zip(samples, samples[1:]) if b[1] == a[1] + 1]
            if moved:
                yield pd.DataFrame(moved, columns=["oid", "ts", "x", "y", "v2"]).astype({"ts": "datetime64[us]"})
        elif out:
            yield pd.DataFrame(out, columns=["oid", "step", "x", "y"])

    ready = stream.select("ts", "user_id", "event_id", "value", F.unix_micros("ts").alias("us"), F.get_json_object("props", "$.k").cast("int").alias("k"))
    return ready.groupBy("user_id").applyInPandasWithState(advance, LEGS if legs else SAMPLES, "json string", "append", "EventTimeTimeout")


def paths(stream: DataFrame, k: int, phases: int, delta_us: int, lateness: str = "12 hours") -> DataFrame:
    """(oid, step, s0..s{k-1}): every path of k consecutive samples (oid, step, cell, ts), once, when its last missing one
    has arrived. An object's state is its newest `phases` samples; it goes when the watermark is that many phases past
    the last of them. So samples may come in any order within these phases; older ones complete no path."""
    import pandas as pd

    check_order(phases, k)

    def advance(key, frames, state):
        if state.hasTimedOut:
            state.remove()
            return
        held = {int(t): int(c) for t, c in zip(*state.get, strict=True)} if state.exists else {}
        new = {int(t): int(c) for f in frames for t, c in zip(f["step"], f["cell"], strict=True)}
        new = {t: c for t, c in new.items() if t not in held}
        held |= new
        last = max(held)
        ends = sorted({e for t in new for e in range(t, t + k)})
        out = [(int(key[0]), e, *[held[i] for i in range(e - k + 1, e + 1)]) for e in ends if all(i in held for i in range(e - k + 1, e + 1))]
        held = {t: c for t, c in held.items() if t > last - phases}
        state.update((list(held), list(held.values())))
        state.setTimeoutTimestamp(max((last + phases) * delta_us // 1000, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame(out, columns=["oid", "step", *s(k)])

    ready = stream.withWatermark("ts", lateness).select("oid", "step", "cell", "ts")
    return ready.groupBy("oid").applyInPandasWithState(advance, ", ".join(f"{c} bigint" for c in ("oid", "step", *s(k))), "steps array<bigint>, cells array<bigint>", "append", "EventTimeTimeout")


def run_to_end(df: DataFrame, schema: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that has arrived and returns what it gave out."""
    spark = df.sparkSession
    out = shared_path(spark, "stream")
    df.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{out}/state").option("path", f"{out}/rows").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{out}/rows")


def updates(df: DataFrame, schema: str) -> DataFrame:
    """Runs a stream in update mode over all that has arrived and returns every update, a folder a batch."""
    spark = df.sparkSession
    out = shared_path(spark, "updates")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/rows/batch={number}")

    df.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(f"{schema}, batch bigint").parquet(f"{out}/rows")


def dropped(query) -> int:
    """What the watermark has kept out of a query's state so far: rows after the first, partial aggregation."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


def fresh_grams(batch: DataFrame, number: int, n: int, grid: GridSpec, log: str) -> DataFrame:
    """(oid, step, s0..s{n-1}): the paths of n states that a batch completes, whichever batches their samples came in.

    The batch is added to the log of samples, a folder a batch, so that one that is repeated replaces its own. Of earlier
    batches only objects of this one are taken, and only steps that a path can share with it: samples may come in any
    order. The log is kept whole; its files are skipped by the steps they hold.
    """
    spark = batch.sparkSession
    batch.select("oid", "step", grid.cell(F.col("x"), F.col("y")).alias("cell")).write.mode("overwrite").parquet(f"{log}/batch={number}")
    arrived = spark.read.schema("oid bigint, step bigint, cell bigint, batch bigint").parquet(log).where(F.col("batch") <= number)
    mine = arrived.where(F.col("batch") == number)
    lo, hi = mine.agg(F.min("step"), F.max("step")).first()
    near = arrived.where(F.col("step").between(lo - n + 1, hi + n - 1) if lo is not None else F.lit(False)).join(mine.select("oid").distinct(), "oid", "left_semi")
    paths = grams(near.withColumn("at", F.struct("cell", (F.col("batch") == number).alias("new"))), n, "at")
    return paths.where(" or ".join(f"{c}.new" for c in s(n))).select("oid", "step", *[F.col(f"{c}.cell").alias(c) for c in s(n)])


def standing(stream: DataFrame, queries: DataFrame, paths: DataFrame, grid: GridSpec, k: int, out: str) -> DataFrame:
    """Standing queries: the paths that each batch of lattice samples completes are joined with candidate paths that were
    generated beforehand. Alerts (query_id, oid) of a batch go to a folder named by its number, so a batch that is
    repeated replaces its own. All batches together give the alerts of all samples at once, each a single time."""

    def answer(batch: DataFrame, number: int) -> None:
        now = queries.select("query_id", F.col("step_now").alias("step"))
        present = fresh_grams(batch, number, k, grid, f"{out}-log").join(now, "step")
        present.join(paths, ["query_id", *s(k)], "left_semi").select("query_id", "oid").write.mode("overwrite").parquet(f"{out}/batch={number}")

    return stream.writeStream.foreachBatch(answer).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start()


def learn_incrementally(stream: DataFrame, k: int, grid: GridSpec, out: str):
    """Counts of the grams that each batch completes, those across batches too, a folder a batch; learnt() merges them
    to what all samples at once give."""

    def count(batch: DataFrame, number: int) -> None:
        fresh_grams(batch, number, k + 1, grid, f"{out}-log").groupBy(*s(k + 1)).agg(F.count("*").alias("cnt")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return stream.writeStream.foreachBatch(count).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start()


def learnt(spark: SparkSession, out: str, k: int) -> DataFrame:
    return merge([spark.read.parquet(out).select(*s(k + 1), "cnt")], k)


def hits(predictions: DataFrame, seen: DataFrame, horizon: str) -> DataFrame:
    """Live recall: predictions (pid, oid, at) joined with positions (oid, seen_at, inside) within the horizon; both
    sides are streams with watermarks, so state is bounded by the horizon."""
    p, v = predictions.alias("p"), seen.alias("v")
    return p.join(v, F.expr(f"p.oid = v.oid and v.seen_at >= p.at and v.seen_at <= p.at + interval {horizon}"))
