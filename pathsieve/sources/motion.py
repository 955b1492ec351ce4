"""Motion: carriers of trajectories in the given tables, resampling to synchronised steps, checks.

Carriers are dead reckonings in whole metres: each record turns and moves an object, and the unfolded position is
reflected into the domain. Location records are (oid, us, x, y).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.space import SIDE
from .tables import micros, table

HOUR = 3_600_000_000
DAY = 24 * HOUR


def _fold(u: Column) -> Column:
    p = F.pmod(u, F.lit(2 * SIDE).cast("long"))
    return F.when(p < SIDE, p).otherwise(2 * SIDE - 1 - p)


def reckon(df: DataFrame, order: list[str], keep: list[str] = []) -> DataFrame:
    """(oid, us, turn, stride, order...) -> location records. One window by object: its running sums share the sort."""
    w = Window.partitionBy("oid").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    headed = df.withColumn("heading", F.pmod(F.col("oid") + F.sum("turn").over(w), F.lit(4)))
    dx = F.when(F.col("heading") == 0, F.col("stride")).when(F.col("heading") == 2, -F.col("stride")).otherwise(0)
    dy = F.when(F.col("heading") == 1, F.col("stride")).when(F.col("heading") == 3, -F.col("stride")).otherwise(0)
    h = F.pmod(F.col("oid"), F.lit(25))
    return headed.select(
        "oid", "us",
        _fold(F.pmod(h, F.lit(5)) * 10_000 + 5_000 + F.sum(dx).over(w)).cast("long").alias("x"),
        _fold(F.floor(h / 5) * 10_000 + 5_000 + F.sum(dy).over(w)).cast("long").alias("y"), *keep,
    )


def carrier_events(events: DataFrame) -> DataFrame:
    """First city: objects are users; a tenth of the events turns left, a tenth right."""
    k = F.get_json_object("props", "$.k").cast("int")
    return reckon(
        events.select(F.col("user_id").alias("oid"), micros(F.col("ts")).alias("us"), "event_id", F.when(k < 10, 1).when(k >= 90, 3).otherwise(0).cast("long").alias("turn"), F.round(F.col("value") * 20).cast("long").alias("stride")),
        ["us", "event_id"],
    )


def carrier_orders(orders: DataFrame) -> DataFrame:
    """Second, larger and faster city: objects are customers; of the orders of a day the last one's place counts."""
    first = F.substring("o_orderpriority", 1, 1)
    turn = F.when(first == "1", 1).when(first == "5", 3).otherwise(0).cast("long")
    src = orders.select(F.col("o_custkey").alias("oid"), micros(F.col("o_orderdate")).alias("us"), F.col("o_orderkey").alias("k"), turn.alias("turn"), F.floor(F.col("o_totalprice") / 100).cast("long").alias("stride"))
    w = Window.partitionBy("oid").orderBy("us", "k")
    last = F.coalesce(F.lead("us").over(w) != F.col("us"), F.lit(True))
    return reckon(src.withColumn("last", last), ["us", "k"], ["last"]).where("last").drop("last")


def carrier_lineitem(lineitem: DataFrame) -> DataFrame:
    """Few objects, long dense histories: suppliers, one record a shipping day from the day's sums."""
    day = lineitem.groupBy(F.col("l_suppkey").alias("oid"), F.col("l_shipdate")).agg(
        F.floor(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")) / 10_000).cast("long").alias("stride"), F.pmod(F.sum(F.col("l_quantity").cast("long")), F.lit(10)).alias("q")
    )
    turn = F.when(F.col("q") == 0, 1).when(F.col("q") == 9, 3).otherwise(0).cast("long")
    return reckon(day.select("oid", micros(F.col("l_shipdate")).alias("us"), turn.alias("turn"), "stride"), ["us"])


def carrier(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Location records of carrier A (events), B (orders) or C (lineitem)."""
    if name == "A":
        return carrier_events(table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value", "props"))
    if name == "B":
        return carrier_orders(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice", "o_orderpriority"))
    if name == "C":
        return carrier_lineitem(table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity"))
    raise ValueError(name)


def resample(records: DataFrame, delta_us: int, max_gap_us: int | None = None) -> DataFrame:
    """Places at the multiples of delta_us that fall between an object's records, by linear interpolation in integers;
    the last record gives its own place if it lies on the lattice. With max_gap_us no longer gap is bridged."""
    w = Window.partitionBy("oid").orderBy("us")
    d = F.lit(delta_us).cast("long")
    led = records.withColumns({"us1": F.lead("us").over(w), "x1": F.lead("x").over(w), "y1": F.lead("y").over(w)})
    up = lambda c: F.expr(f"({c} + {delta_us - 1}) div {delta_us}")
    stop = F.when(F.col("us1").isNull(), F.when(F.pmod("us", d) == 0, up("us"))).otherwise(up("us1") - 1)
    if max_gap_us is not None:
        stop = F.when(F.col("us1") - F.col("us") > max_gap_us, F.when(F.pmod("us", d) == 0, up("us"))).otherwise(stop)
    spans = led.withColumns({"a": up("us"), "b": stop}).where("b >= a")
    steps = spans.withColumn("step", F.explode(F.sequence("a", "b")))

    def between(v: str) -> Column:
        weighted = lambda kind: f"cast({v} as {kind}) * cast(us1 - step * {delta_us} as {kind}) + cast({v}1 as {kind}) * cast(step * {delta_us} - us as {kind})"
        # a place times a gap of years leaves 64 bits (50 km: 2,135 days); both weights together are one gap
        fits = f"greatest(abs(cast({v} as double)), abs(cast({v}1 as double))) * cast(us1 - us as double) < 9e18"
        return F.expr(f"coalesce(case when {fits} then ({weighted('bigint')}) div (us1 - us) else ({weighted('decimal(19, 0)')}) div cast(us1 - us as decimal(19, 0)) end, {v})")

    return steps.select("oid", "step", between("x").alias("x"), between("y").alias("y"))


def segments(records: DataFrame, max_gap_us: int) -> DataFrame:
    """Adds the number of the trip: a new one begins after a gap of over max_gap_us."""
    w = Window.partitionBy("oid").orderBy("us")
    new = F.when(F.col("us") - F.lag("us").over(w) > max_gap_us, 1).otherwise(0)
    return records.withColumn("_new", new).withColumn("trip", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")


def validate(records: DataFrame) -> DataFrame:
    """One row of counts: records, nulls, places outside the domain, repeated (oid, us)."""
    inside = F.col("x").between(0, SIDE - 1) & F.col("y").between(0, SIDE - 1)
    each = records.groupBy("oid", "us").agg(
        F.count("*").alias("n"), F.count_if(F.col("x").isNull() | F.col("y").isNull()).alias("nulls"), F.count_if(~inside).alias("outside")
    )
    return each.agg(F.sum("n").alias("records"), F.sum("nulls").alias("nulls"), F.sum("outside").alias("outside"), F.sum(F.col("n") - 1).alias("repeated"))


def speeds(samples: DataFrame) -> DataFrame:
    """(oid, step, cell, v2): squared metres that each object moves in the step that begins there."""
    w = Window.partitionBy("oid").orderBy("step")
    nxt = lambda c: F.lead(c).over(w)
    v2 = (nxt("x") - F.col("x")) * (nxt("x") - F.col("x")) + (nxt("y") - F.col("y")) * (nxt("y") - F.col("y"))
    return samples.withColumns({"v2": v2, "_s": nxt("step")}).where("_s = step + 1").drop("_s", "x", "y")


def recent_top_speed(samples: DataFrame, steps: int) -> DataFrame:
    """Adds the fastest squared step among the last `steps` steps of each object (a range frame on step)."""
    w = Window.partitionBy("oid").orderBy("step").rangeBetween(-steps, 0)
    return speeds(samples).withColumn("top_v2", F.max("v2").over(w))
