"""Batches of predictive range queries: regions, query vectors, generated workloads, truth."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import curves
from ..functions.space import SIDE, GridSpec


def steps_ahead(now_us: int, target_us: int, delta_us: int, rounding: str | None = None) -> int:
    """Chain steps between now and the prediction time; must be whole unless rounding is up or down."""
    if target_us < now_us:
        raise ValueError("the prediction time lies in the past")
    n, rest = divmod(target_us - now_us, delta_us)
    if rest and rounding not in ("up", "down"):
        raise ValueError("the prediction time is not a whole number of steps ahead")
    return n + (1 if rest and rounding == "up" else 0)


def anywhere(spark: SparkSession, n: int, window_m: int, first_step: int, spread: int, ahead: int) -> DataFrame:
    """n queries with windows and times mixed from their ids: the same on every run."""
    q = spark.range(n).withColumnRenamed("id", "query_id")
    span = SIDE - window_m
    return q.select(
        "query_id", F.pmod(F.col("query_id") * 7919 + 1237, F.lit(span)).alias("x_lo"), F.pmod(F.col("query_id") * 104_729 + 4391, F.lit(span)).alias("y_lo"),
        (F.lit(first_step) + F.pmod(F.col("query_id") * 13, F.lit(spread))).cast("long").alias("step_now"),
    ).select("query_id", "x_lo", "y_lo", (F.col("x_lo") + window_m).alias("x_hi"), (F.col("y_lo") + window_m).alias("y_hi"), "step_now", (F.col("step_now") + ahead).alias("step_target"))


def centred(samples: DataFrame, n: int, window_m: int, first_step: int, spread: int, ahead: int, first_id: int = 0) -> DataFrame:
    """n queries whose windows lie around where some test object really is at the prediction time."""
    target = F.lit(first_step + ahead) + F.pmod(F.col("query_id") * 13, F.lit(spread))
    want = samples.sparkSession.range(first_id, first_id + n).withColumnRenamed("id", "query_id").withColumn("step_target", target.cast("long"))
    place = samples.where(F.pmod("oid", F.lit(5)) == 4).join(want, samples["step"] == want["step_target"])
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.pmod(F.col("oid") * 7919 + F.col("query_id") * 104_729, F.lit(10_007)), "oid"))
    one = place.withColumn("_r", rank).where("_r = 1")
    lo = lambda c: F.greatest(F.lit(0), F.least(F.lit(SIDE - window_m), F.col(c) - window_m // 2)).cast("long")
    return one.select("query_id", lo("x").alias("x_lo"), lo("y").alias("y_lo"), (lo("x") + window_m).alias("x_hi"), (lo("y") + window_m).alias("y_hi"), (F.col("step_target") - ahead).alias("step_now"), "step_target")


def region_cells(queries: DataFrame, grid: GridSpec) -> DataFrame:
    """(query_id, cell, p=1.0): the cells that each half-open region overlaps. Empty or inverted regions give none."""
    clip = lambda c: F.greatest(F.lit(0), F.least(F.lit(SIDE - 1), c)).cast("long")
    real = queries.where("x_lo < x_hi and y_lo < y_hi and x_hi > 0 and y_hi > 0").where((F.col("x_lo") < SIDE) & (F.col("y_lo") < SIDE))
    axis = lambda lo, hi: F.sequence(grid.axis(clip(F.col(lo))), grid.axis(clip(F.col(hi) - 1)))
    cols = real.select("query_id", F.explode(axis("x_lo", "x_hi")).alias("c"), axis("y_lo", "y_hi").alias("rows"))
    cells = cols.select("query_id", "c", F.explode("rows").alias("r"))
    return cells.select("query_id", curves.cell_id(grid.curve, F.col("c"), F.col("r"), grid.g).alias("cell"), F.lit(1.0).alias("p"))


def truth(samples: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, oid): objects whose place at the prediction time lies in the region. The batch of queries is the
    broadcast side only if the planner finds it small; time is the equi-key either way."""
    at = samples.join(queries.select("query_id", "x_lo", "y_lo", "x_hi", "y_hi", F.col("step_target").alias("step")), "step")
    return at.where("x >= x_lo and x < x_hi and y >= y_lo and y < y_hi").select("query_id", "oid")


def range_now(samples: DataFrame, queries: DataFrame) -> DataFrame:
    """Plain range query at step_now, without prediction."""
    return truth(samples, queries.withColumn("step_target", F.col("step_now")))


def population(samples: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, oid): the objects seen at each query's present."""
    return samples.join(queries.select("query_id", F.col("step_now").alias("step")), "step").select("query_id", "oid")
