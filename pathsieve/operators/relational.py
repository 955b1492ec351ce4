"""Relational operators around the methods: filters, joins, rankings, sets; each also reachable as SQL on views."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.space import SIDE, GridSpec


def in_box(x_lo: int, y_lo: int, x_hi: int, y_hi: int) -> Column:
    return (F.col("x") >= x_lo) & (F.col("x") < x_hi) & (F.col("y") >= y_lo) & (F.col("y") < y_hi)


def in_circle(x: int, y: int, radius: int) -> Column:
    return (F.col("x") - x) * (F.col("x") - x) + (F.col("y") - y) * (F.col("y") - y) <= radius * radius


def at_time(first: int, last: int) -> Column:
    return F.col("step").between(first, last)


def points(embeddings: DataFrame) -> DataFrame:
    """Static points: the first two components scaled to the domain."""
    axis = lambda i: F.greatest(F.lit(0), F.least(F.lit(SIDE - 1), F.floor((F.get("embedding", F.lit(i)).cast("double") + 4) * (SIDE / 8)))).cast("long")
    return embeddings.select(F.col("vec_id").alias("oid"), axis(0).alias("x"), axis(1).alias("y"))


def grid_range_join(places: DataFrame, windows: DataFrame, grid: GridSpec) -> DataFrame:
    """(query_id, oid): places in windows, by equal cell and an exact test, so no pair of far ones ever meets."""
    from .query import region_cells

    cells = region_cells(windows, grid).select("query_id", "cell").join(windows.select("query_id", "x_lo", "y_lo", "x_hi", "y_hi"), "query_id")
    return places.withColumn("cell", grid.cell(F.col("x"), F.col("y"))).join(cells, "cell").where("x >= x_lo and x < x_hi and y >= y_lo and y < y_hi").select("query_id", "oid")


#: Rows up to which a side may be crossed with another.
SMALL = 10_000


def cross_small(big: DataFrame, small: DataFrame) -> DataFrame:
    """All pairs with a side of at most SMALL rows, which is broadcast after its size is checked."""
    if len(small.limit(SMALL + 1).take(SMALL + 1)) > SMALL:
        raise ValueError("the small side is not small: use a grid or interval join")
    return big.crossJoin(F.broadcast(small))


def asof(probes: DataFrame, records: DataFrame) -> DataFrame:
    """(oid, us, x, y): each object's last record at or before each probe (oid, us). One union, one window."""
    both = probes.select("oid", "us", F.lit(None).cast("long").alias("x"), F.lit(None).cast("long").alias("y"), F.lit(1).alias("probe")).unionByName(records.select("oid", "us", "x", "y", F.lit(0).alias("probe")))
    w = Window.partitionBy("oid").orderBy("us", "probe").rowsBetween(Window.unboundedPreceding, 0)
    return both.select("oid", "us", F.last("x", True).over(w).alias("x"), F.last("y", True).over(w).alias("y"), "probe").where("probe = 1").drop("probe")


def interval_join(left: DataFrame, right: DataFrame, width_us: int) -> DataFrame:
    """(oid, us, us_r): records of one object within width_us after each other; equal time buckets, then the test."""
    a = left.select("oid", "us", F.explode(F.array(F.expr(f"us div {width_us}"), F.expr(f"us div {width_us} + 1"))).alias("b"))
    b = right.select("oid", F.col("us").alias("us_r"), F.expr(f"us div {width_us}").alias("b"))
    return a.join(b, ["oid", "b"]).where(f"us_r > us and us_r <= us + {width_us}").select("oid", "us", "us_r")


def top_per_query(scored: DataFrame, n: int) -> DataFrame:
    """The n most probable objects of each query, ties by object."""
    w = Window.partitionBy("query_id").orderBy(F.desc("prob"), "oid")
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)


def hottest(samples: DataFrame, n: int) -> DataFrame:
    """The n cells with most samples."""
    return samples.groupBy("cell").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "cell").limit(n)


def sample_objects(samples: DataFrame, share: float) -> DataFrame:
    """All samples of a fixed share of the objects, drawn by md5 of their ids, alike in every engine."""
    drawn = F.conv(F.substring(F.md5(F.col("oid").cast("string")), 1, 8), 16, 10).cast("long")
    return samples.where(drawn < int(share * (1 << 32)))


def with_owner(found: DataFrame, customer: DataFrame) -> DataFrame:
    return found.join(customer.select(F.col("c_custkey").alias("oid"), "c_name", "c_mktsegment"), "oid", "left")


#: Objects at each query's present that are in its region or come back to where it is, east of the mean: EXISTS, IN and a
#: scalar subquery, which the planner turns into joins.
RETURNING = """
SELECT p.query_id, p.oid FROM {present} p
WHERE (EXISTS (SELECT 1 FROM {truth} t WHERE t.query_id = p.query_id AND t.oid = p.oid) OR p.oid IN (SELECT oid FROM {often}))
  AND p.x >= (SELECT avg(x) FROM {present})
"""


def returning(present: DataFrame, truth: DataFrame, often: DataFrame) -> DataFrame:
    """RETURNING over DataFrames, without views."""
    return present.sparkSession.sql(RETURNING, present=present, truth=truth, often=often)
