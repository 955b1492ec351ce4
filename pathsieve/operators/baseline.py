"""The competing pruners: maximum speed, velocity histogram, travel-time grid; and none."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.space import GridSpec, gap
from ..lineage import cut
from ..sources.motion import speeds
from .query import population, region_cells


def _present(samples: DataFrame, queries: DataFrame) -> DataFrame:
    """Objects at each query's present with the query's region and horizon."""
    return samples.join(queries.withColumnRenamed("step_now", "step"), "step").withColumn("n", F.col("step_target") - F.col("step"))


def _reach(x_lo, x_hi, y_lo, y_hi):
    """Squared distance of a rectangle to the query's region."""
    dx, dy = gap(x_lo, x_hi, F.col("x_lo"), F.col("x_hi")), gap(y_lo, y_hi, F.col("y_lo"), F.col("y_hi"))
    return dx * dx + dy * dy


def max_speed(samples: DataFrame, queries: DataFrame, learnt: DataFrame) -> DataFrame:
    """Objects that reach the region at the top speed of all objects. Squares of whole metres: no rounding."""
    top = speeds(learnt).agg(F.coalesce(F.max("v2"), F.lit(0)).alias("top"))  # one row
    far = _reach(F.col("x"), F.col("x") + 1, F.col("y"), F.col("y") + 1)
    return _present(samples, queries).join(F.broadcast(top)).where(far <= F.col("top") * F.col("n") * F.col("n")).select("query_id", "oid")


def histogram(learnt: DataFrame) -> DataFrame:
    """(cell, v2): squared top speed of what leaves each cell."""
    return speeds(learnt).groupBy("cell").agg(F.max("v2").alias("v2"))


def velocity_one_shot(samples: DataFrame, queries: DataFrame, learnt: DataFrame, grid: GridSpec) -> DataFrame:
    """Cells whose own top speed, kept up to the prediction time, bridges their distance to the region."""
    x_lo, y_lo, x_hi, y_hi = grid.bounds(F.col("cell"))
    here = _present(samples, queries).join(histogram(learnt), "cell", "left")
    return here.where(_reach(x_lo, x_hi, y_lo, y_hi) <= F.coalesce("v2", F.lit(0)) * F.col("n") * F.col("n")).select("query_id", "oid")


def velocity_stepwise(samples: DataFrame, queries: DataFrame, learnt: DataFrame, grid: GridSpec, n: int) -> DataFrame:
    """Cells from which the region is reached in n steps, each at the top speed of the cell that is left then. The
    reached set grows step by step over cells; objects take part only in the end.

    A cell meets only what was reached last and lies within the top speed of all cells: both are dealt to square blocks
    of that size, and a reached cell is offered to its block and the eight around it.
    """
    rect = lambda df, p: df.select("*", *[b.alias(f"{p}{i}") for i, b in enumerate(grid.bounds(F.col("cell")))])
    speeds_of = cut(histogram(learnt), "speeds")
    far = math.isqrt(speeds_of.agg(F.coalesce(F.max("v2"), F.lit(0))).first()[0]) + 1
    block = grid.side // grid.g + 1 + far  # no cell bridges more than one block
    place = lambda p: [F.floor(F.col(f"{p}{i}") / block).alias(f"_{i}") for i in (0, 1)]
    source = rect(speeds_of, "a").withColumnRenamed("cell", "from").select("*", *place("a"))
    reached = newest = region_cells(queries, grid).select("query_id", "cell")
    around = F.array(*[F.lit(i) for i in (-1, 0, 1)])
    for i in range(n):
        b = rect(newest, "b").select("*", *place("b")).withColumn("_0", F.explode(F.transform(around, lambda d: F.col("_0") + d))).withColumn("_1", F.explode(F.transform(around, lambda d: F.col("_1") + d)))
        dx, dy = gap(F.col("a0"), F.col("a2"), F.col("b0"), F.col("b2")), gap(F.col("a1"), F.col("a3"), F.col("b1"), F.col("b3"))
        grown = source.join(b, ["_0", "_1"]).where(dx * dx + dy * dy <= F.col("v2")).select("query_id", F.col("from").alias("cell")).distinct()
        newest = cut(grown.join(reached, ["query_id", "cell"], "left_anti"), "newest")
        reached = reached.unionByName(newest)
    return samples.join(queries.select("query_id", F.col("step_now").alias("step")), "step").join(reached, ["query_id", "cell"], "left_semi").select("query_id", "oid")


def travel_times(learnt: DataFrame, max_lag: int) -> DataFrame:
    """(cell_from, cell_to, mean_steps, n): from an object's last moment in a cell to its arrival in another, at most
    max_lag steps later, averaged over all arrivals.

    Arrivals meet departures (the last sample of a stay) of the same object in the same or the preceding stretch of
    max_lag steps: what is shuffled is as large as the samples, whatever the lag. A departure knows the object's next one
    from that cell, so which one is the last before an arrival is told pair by pair, and no table of all pairs is held.
    """
    w = Window.partitionBy("oid").orderBy("step")
    before = F.lag("step").over(w) == F.col("step") - 1
    after = F.lead("step").over(w) == F.col("step") + 1
    ends = learnt.select(
        "oid", "step", "cell", F.coalesce(before & (F.lag("cell").over(w) != F.col("cell")), F.lit(False)).alias("arrives"), (~F.coalesce(after & (F.lead("cell").over(w) == F.col("cell")), F.lit(False))).alias("departs")
    )
    stretch = F.expr(f"step div {max_lag}")
    came = ends.where("arrives").select("oid", F.col("step").alias("j"), F.col("cell").alias("cell_to"), stretch.alias("_b"))
    # a stay that began before the arrival and outlasts the window's begin counts by its last sample
    again = F.lead("step").over(Window.partitionBy("oid", "cell").orderBy("step"))
    gone = ends.where("departs").withColumn("again", again)  # before the explosion, which doubles rows
    left = gone.select("oid", "step", F.col("cell").alias("cell_from"), "again", F.explode(F.array(stretch, stretch + 1)).alias("_b"))
    last = came.join(left, ["oid", "_b"]).where(f"step < j and (again is null or again >= j) and step >= j - {max_lag} and cell_from <> cell_to")
    return last.groupBy("cell_from", "cell_to").agg(F.avg(F.col("j") - F.col("step")).alias("mean_steps"), F.count("*").alias("n"))


def close_over(times: DataFrame, rounds: int) -> DataFrame:
    """Pairs that no object travelled get the shortest sum over travelled pairs, in `rounds` doublings."""
    now = times.select("cell_from", "cell_to", "mean_steps")
    for _ in range(rounds):
        via = now.select(F.col("cell_from"), F.col("cell_to").alias("_v"), F.col("mean_steps").alias("_a")).join(now.select(F.col("cell_from").alias("_v"), "cell_to", F.col("mean_steps").alias("_b")), "_v")
        now = now.unionByName(via.where("cell_from <> cell_to").select("cell_from", "cell_to", (F.col("_a") + F.col("_b")).alias("mean_steps"))).groupBy("cell_from", "cell_to").agg(F.min("mean_steps").alias("mean_steps"))
    return now


def travel_time(samples: DataFrame, queries: DataFrame, times: DataFrame, grid: GridSpec) -> DataFrame:
    """Objects from whose cell some cell of the region is on average reached in time; being there counts as 0."""
    region = region_cells(queries, grid).select("query_id", F.col("cell").alias("cell_to"))
    near = times.join(region, "cell_to").groupBy("query_id", F.col("cell_from").alias("cell")).agg(F.min("mean_steps").alias("t"))
    there = region.select("query_id", F.col("cell_to").alias("cell"), F.lit(0.0).alias("t"))
    best = near.unionByName(there).groupBy("query_id", "cell").agg(F.min("t").alias("t"))
    return _present(samples, queries).join(best, ["query_id", "cell"]).where("t <= n").select("query_id", "oid")


def no_pruning(samples: DataFrame, queries: DataFrame) -> DataFrame:
    return population(samples, queries)
