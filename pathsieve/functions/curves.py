"""Cell numbers along raster, Morton and Hilbert curves, and back, as column expressions (no UDF).

The grid has g cells a side, g a power of two for Morton and Hilbert; the bits are unrolled when the plan is made.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

CURVES = ("raster", "morton", "hilbert")


def _bits(g: int) -> int:
    if g < 1 or g & (g - 1):
        raise ValueError("the grid side must be a power of two on this curve")
    return g.bit_length() - 1


def _bit(c: Column, i: int) -> Column:
    return F.shiftright(c, i).bitwiseAND(F.lit(1).cast("long"))


def raster(col: Column, row: Column, g: int) -> Column:
    return row * g + col


def unraster(cell: Column, g: int) -> tuple[Column, Column]:
    return F.pmod(cell, F.lit(g)).cast("long"), F.floor(cell / F.lit(g)).cast("long")


def morton(col: Column, row: Column, g: int) -> Column:
    out = F.lit(0).cast("long")
    for i in range(_bits(g)):
        out = out + _bit(col, i) * (1 << 2 * i) + _bit(row, i) * (2 << 2 * i)
    return out


def unmorton(cell: Column, g: int) -> tuple[Column, Column]:
    col = row = F.lit(0).cast("long")
    for i in range(_bits(g)):
        col, row = col + _bit(cell, 2 * i) * (1 << i), row + _bit(cell, 2 * i + 1) * (1 << i)
    return col, row


# Hilbert. Four ways in which a quadrant is entered; for each the order in which its quarters (column bit, row bit) are
# met and the way in which each is entered. State 0 runs (0,0) (0,1) (1,1) (1,0); the others follow by reflection.
_ORDER = {0: ((0, 0), (0, 1), (1, 1), (1, 0)), 1: ((0, 0), (1, 0), (1, 1), (0, 1)), 2: ((1, 1), (1, 0), (0, 0), (0, 1)), 3: ((1, 1), (0, 1), (0, 0), (1, 0))}
_ENTER = {0: (1, 0, 0, 3), 1: (0, 1, 1, 2), 2: (3, 2, 2, 1), 3: (2, 3, 3, 0)}
#: The same two rules packed as one number: four bits for a state and a quarter.
HILBERT_DIGIT = {(s, c, r): _ORDER[s].index((c, r)) for s in range(4) for c in (0, 1) for r in (0, 1)}
HILBERT_NEXT = {(s, c, r): _ENTER[s][_ORDER[s].index((c, r))] for s in range(4) for c in (0, 1) for r in (0, 1)}


def _lookup(index: Column, values: list[int]) -> Column:
    """values[index] for sixteen values of two bits, out of one constant: stays a small arithmetic expression."""
    packed = sum(v << 2 * i for i, v in enumerate(values))
    if packed >= 1 << 31:
        packed -= 1 << 32
    return F.call_function("shiftrightunsigned", F.lit(packed).cast("int"), (index * 2).cast("int")).bitwiseAND(3).cast("long")


def hilbert(col: Column, row: Column, g: int) -> Column:
    digit = [HILBERT_DIGIT[s, c, r] for s in range(4) for c in (0, 1) for r in (0, 1)]
    after = [HILBERT_NEXT[s, c, r] for s in range(4) for c in (0, 1) for r in (0, 1)]
    # one fold over the bits, highest first: (state, key) packed as key * 4 + state
    n = _bits(g)
    if n == 0:
        return F.lit(0).cast("long")
    each = F.array(*[F.struct(_bit(col, i).alias("c"), _bit(row, i).alias("r")) for i in range(n - 1, -1, -1)])
    folded = F.aggregate(each, F.lit(0).cast("long"), lambda acc, b: _fold(acc, b["c"], b["r"], digit, after))
    return F.shiftright(folded, 2)


def _fold(acc: Column, c: Column, r: Column, digit: list[int], after: list[int]) -> Column:
    at = acc.bitwiseAND(F.lit(3).cast("long")) * 4 + c * 2 + r
    return (F.shiftright(acc, 2) * 4 + _lookup(at, digit)) * 4 + _lookup(at, after)


def unhilbert(cell: Column, g: int) -> tuple[Column, Column]:
    col_of = [_ORDER[s][d][0] for s in range(4) for d in range(4)]
    row_of = [_ORDER[s][d][1] for s in range(4) for d in range(4)]
    after = [_ENTER[s][d] for s in range(4) for d in range(4)]
    n = _bits(g)
    each = F.array(*[F.shiftright(cell, 2 * i).bitwiseAND(F.lit(3).cast("long")) for i in range(n - 1, -1, -1)]) if n else F.array(F.lit(0).cast("long"))
    start = F.struct(F.lit(0).cast("long").alias("s"), F.lit(0).cast("long").alias("c"), F.lit(0).cast("long").alias("r"))

    def fold(acc, d):
        at = acc["s"] * 4 + d
        return F.struct(_lookup(at, after).alias("s"), (acc["c"] * 2 + _lookup(at, col_of)).alias("c"), (acc["r"] * 2 + _lookup(at, row_of)).alias("r"))

    done = F.aggregate(each, start, fold)
    return done["c"], done["r"]


def cell_id(curve: str, col: Column, row: Column, g: int) -> Column:
    return {"raster": raster, "morton": morton, "hilbert": hilbert}[curve](col, row, g)


def col_row(curve: str, cell: Column, g: int) -> tuple[Column, Column]:
    return {"raster": unraster, "morton": unmorton, "hilbert": unhilbert}[curve](cell, g)
