"""The trajectory store: phases, buckets of cells, pointers to an object's next record."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

CAPACITY = 1000
#: Object ids that are counted together.
RUN = 4096
POINTER = ["next_cell", "next_bucket", "next_slot"]


def build(samples: DataFrame, phases: int | None = None, capacity: int = CAPACITY) -> DataFrame:
    """(phase, cell, bucket, slot, oid, x, y, next_cell, next_bucket, next_slot) of the newest `phases` phases.

    An entry's place in its cell is counted in two levels, inside a run of RUN object ids and over the runs before it,
    so a cell that many objects are in is dealt to many tasks.
    """
    recent = samples
    if phases is not None:
        newest = samples.agg(F.max("step").alias("_last"))
        recent = samples.join(F.broadcast(newest), F.col("step") > F.col("_last") - phases).drop("_last")
    recent = recent.withColumnRenamed("step", "phase").withColumn("_run", F.floor(F.col("oid") / RUN))
    runs = recent.groupBy("phase", "cell", "_run").agg(F.count("*").alias("_n"))
    ahead = F.sum("_n").over(Window.partitionBy("phase", "cell").orderBy("_run").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")
    inside = F.row_number().over(Window.partitionBy("phase", "cell", "_run").orderBy("oid")) - 1
    slots = recent.withColumn("_i", inside).join(runs.select("phase", "cell", "_run", ahead.alias("_a")), ["phase", "cell", "_run"]).withColumn("_r", F.col("_a") + F.col("_i")).select(
        "phase", "cell", F.floor(F.col("_r") / capacity).cast("int").alias("bucket"), F.pmod(F.col("_r"), F.lit(capacity)).cast("int").alias("slot"), "oid", "x", "y"
    )
    w = Window.partitionBy("oid").orderBy("phase")
    follows = F.lead("phase").over(w) == F.col("phase") + 1
    return slots.withColumns({p: F.when(follows, F.lead(p.removeprefix("next_")).over(w)) for p in POINTER})


def check_order(phases: int, k: int) -> None:
    if phases < k:
        raise ValueError(f"a chain of order {k} needs at least {k} phases, the store keeps {phases}")


def expire(store: DataFrame, now: int, phases: int) -> DataFrame:
    return store.where(F.col("phase").between(now - phases + 1, now))


def phase(store: DataFrame, t: int) -> DataFrame:
    return store.where(F.col("phase") == t)


def cells(store: DataFrame, t: int, wanted: DataFrame) -> DataFrame:
    return phase(store, t).join(wanted.select("cell").distinct(), "cell", "left_semi")


def follow(store: DataFrame, entries: DataFrame) -> DataFrame:
    """The next record of each entry, by pointer."""
    to = entries.where("next_cell is not null").select((F.col("phase") + 1).alias("phase"), F.col("next_cell").alias("cell"), F.col("next_bucket").alias("bucket"), F.col("next_slot").alias("slot"))
    return store.join(to, ["phase", "cell", "bucket", "slot"], "left_semi")
