"""The square space domain, its uniform grid, and cells."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import curves

#: Metres along a side of the space domain.
SIDE = 50_000


@dataclass(frozen=True)
class GridSpec:
    """Cells a side, curve that numbers them. Cells are half-open; the far border belongs to the last cell."""

    g: int = 32
    curve: str = "raster"
    side: int = SIDE

    @property
    def states(self) -> int:
        return self.g * self.g

    def axis(self, v: Column) -> Column:
        return F.least(F.lit(self.g - 1).cast("long"), F.floor(v * F.lit(self.g) / F.lit(self.side)).cast("long"))

    def cell(self, x: Column, y: Column) -> Column:
        return curves.cell_id(self.curve, self.axis(x), self.axis(y), self.g)

    def low(self, i: Column) -> Column:
        """First whole metre of the i-th column or row of cells."""
        return F.ceil(i * F.lit(self.side) / F.lit(self.g)).cast("long")

    def bounds(self, cell: Column) -> tuple[Column, Column, Column, Column]:
        """x_lo, y_lo, x_hi, y_hi of a cell, half-open, in whole metres."""
        c, r = curves.col_row(self.curve, cell, self.g)
        return self.low(c), self.low(r), self.low(c + 1), self.low(r + 1)


def assign_cell(df: DataFrame, grid: GridSpec) -> DataFrame:
    return df.withColumn("cell", grid.cell(F.col("x"), F.col("y")))


def gap(a_lo: Column, a_hi: Column, b_lo: Column, b_hi: Column) -> Column:
    """Whole metres between two half-open stretches; 0 where they touch or overlap."""
    return F.greatest(F.lit(0).cast("long"), b_lo - a_hi + 1, a_lo - b_hi + 1)
