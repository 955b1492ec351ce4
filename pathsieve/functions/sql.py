"""The library's expressions for SQL users: temporary SQL functions, which Catalyst inlines, and one table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .space import SIDE

FUNCTIONS = {
    "ps_axis(v BIGINT, g INT) RETURNS BIGINT": f"least(g - 1, v * g div {SIDE})",
    "ps_raster(x BIGINT, y BIGINT, g INT) RETURNS BIGINT": f"least(g - 1, y * g div {SIDE}) * g + least(g - 1, x * g div {SIDE})",
    "ps_fold(u BIGINT) RETURNS BIGINT": f"CASE WHEN pmod(u, {2 * SIDE}) < {SIDE} THEN pmod(u, {2 * SIDE}) ELSE {2 * SIDE - 1} - pmod(u, {2 * SIDE}) END",
    "ps_in_box(x BIGINT, y BIGINT, x_lo BIGINT, y_lo BIGINT, x_hi BIGINT, y_hi BIGINT) RETURNS BOOLEAN": "x >= x_lo AND x < x_hi AND y >= y_lo AND y < y_hi",
    "ps_morton(c BIGINT, r BIGINT) RETURNS BIGINT": " + ".join(f"((c >> {i}) & 1L) * {1 << 2 * i}L + ((r >> {i}) & 1L) * {2 << 2 * i}L" for i in range(16)),
    "ps_offset(state BIGINT, last BIGINT) RETURNS BIGINT": "state - last",
    "ps_valid(offset BIGINT, position BIGINT, states BIGINT) RETURNS BOOLEAN": "position >= greatest(0, -offset) AND position < least(states, states - offset)",
    "ps_step(us BIGINT, delta_us BIGINT) RETURNS BIGINT": "us div delta_us",
}


@udtf(returnType="cell bigint")
class RegionCells:
    """ps_region_cells(x_lo, y_lo, x_hi, y_hi, g): raster cells that a half-open region overlaps."""

    def eval(self, x_lo: int, y_lo: int, x_hi: int, y_hi: int, g: int):
        if x_lo < x_hi and y_lo < y_hi and x_hi > 0 and y_hi > 0 and x_lo < SIDE and y_lo < SIDE:
            axis = lambda v: min(g - 1, max(0, min(SIDE - 1, v)) * g // SIDE)
            for r in range(axis(y_lo), axis(y_hi - 1) + 1):
                for c in range(axis(x_lo), axis(x_hi - 1) + 1):
                    yield (r * g + c,)


def register(spark: SparkSession) -> None:
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("ps_region_cells", RegionCells)
