"""Multi-dimensional diagonals: codec, packed storage (dense and compressed), projections, products, cost.

A tensor of m dimensions is a relation (s0..s{m-1}, p). Element (i0..i{m-1}) lies on the diagonal with offset
(i0 - i{m-1}, .., i{m-2} - i{m-1}) at position i{m-1}; one dimension is a single diagonal of empty offset. Exploded rows
are (d0..d{m-2}, kappa, p); packed rows hold one tile of a diagonal, so no array outgrows TILE.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

TILE = 4096
#: Tiles up to which packed arrays are brought together for display.
SHOWN = 10_000


def offsets(m: int) -> list[str]:
    return [f"d{i}" for i in range(m - 1)]


def encode(df: DataFrame, m: int, keep: list[str] = ["p"]) -> DataFrame:
    last = F.col(f"s{m - 1}")
    return df.select(*[(F.col(f"s{i}") - last).alias(f"d{i}") for i in range(m - 1)], last.alias("kappa"), *keep)


def decode(df: DataFrame, m: int, keep: list[str] = ["p"]) -> DataFrame:
    return df.select(*[(F.col(f"d{i}") + F.col("kappa")).alias(f"s{i}") for i in range(m - 1)], F.col("kappa").alias(f"s{m - 1}"), *keep)


def valid_range(offs: DataFrame, m: int, n: int) -> DataFrame:
    """Adds lo and hi: the positions of a diagonal that lie inside a tensor of n states a side."""
    zero = F.lit(0).cast("long")
    d = [F.col(c) for c in offsets(m)]
    return offs.withColumns({"lo": F.greatest(zero, -F.least(zero, zero, *d)), "hi": F.least(F.lit(n).cast("long"), n - F.greatest(zero, zero, *d))})


def _off(m: int) -> Column:
    return F.array(*[F.col(c) for c in offsets(m)]) if m > 1 else F.array().cast("array<bigint>")


def pack_sparse(df: DataFrame, m: int, by: list[str] = []) -> DataFrame:
    """(by.., off, tile, pos, val): the occupied positions of each tile of a diagonal, ascending, and their values."""
    e = encode(df, m, ["p", *by])
    packed = e.groupBy(*by, _off(m).alias("off"), F.floor(F.col("kappa") / TILE).cast("int").alias("tile")).agg(F.array_sort(F.collect_list(F.struct("kappa", "p"))).alias("e"))
    return packed.select(*by, "off", "tile", F.col("e.kappa").alias("pos"), F.col("e.p").alias("val"))


def pack_dense(df: DataFrame, m: int, n: int, by: list[str] = []) -> DataFrame:
    """(by.., off, tile, val): all positions of each tile, zeros included; pos is implied."""
    sparse = pack_sparse(df, m, by)
    places = F.sequence(F.col("tile").cast("long") * TILE, F.least(F.lit(n).cast("long"), (F.col("tile").cast("long") + 1) * TILE) - 1)
    known = F.map_from_arrays("pos", "val")
    return sparse.select(*by, "off", "tile", F.transform(places, lambda i: F.coalesce(F.try_element_at(known, i), F.lit(0.0))).alias("val"))


def unpack(packed: DataFrame, m: int, by: list[str] = []) -> DataFrame:
    """Packed rows (of either kind) back to coordinates."""
    first = F.col("tile").cast("long") * TILE
    pos = F.col("pos") if "pos" in packed.columns else F.transform("val", lambda _, i: first + i)
    rows = packed.select(*by, "off", F.explode(F.arrays_zip(pos.alias("pos"), F.col("val").alias("val"))).alias("e"))
    kappa, value = F.col("e.pos"), F.col("e.val")
    return rows.where(value != 0).select(*by, *[(F.get("off", F.lit(i)) + kappa).alias(f"s{i}") for i in range(m - 1)], kappa.alias(f"s{m - 1}"), value.alias("p"))


def csr_arrays(packed: DataFrame) -> tuple[list[float], list[int], list[int]]:
    """(A, IA, JA) of a small compressed diagonal matrix, for display; diagonals in order of offset. Refused above
    SHOWN tiles."""
    rows = packed.orderBy("off", "tile").limit(SHOWN + 1).collect()
    if len(rows) > SHOWN:
        raise ValueError("too many diagonals to show")
    a, ia, ja = [], [0], []
    for r in rows:
        a += r["val"]
        ja += r["pos"]
        ia.append(len(ja))
    return a, ia, ja


def drop_last(offs: DataFrame, m: int) -> DataFrame:
    """H-projection of offsets (d..) -> h0..h{m-3} and the shift of positions, which is the last offset."""
    last = F.col(f"d{m - 2}")
    return offs.select("*", *[(F.col(f"d{i}") - last).alias(f"h{i}") for i in range(m - 2)], last.alias("shift"))


def drop_first(offs: DataFrame, m: int) -> DataFrame:
    """T-projection of offsets (d..) -> t0..t{m-3}; positions stay."""
    return offs.select("*", *[F.col(f"d{i + 1}").alias(f"t{i}") for i in range(m - 2)])


def numbered(rows: DataFrame, cols: list[str], name: str) -> DataFrame:
    """The distinct values of cols with their number in order, counted in two levels: inside each value of the first
    column, and by a running sum over those values (at most twice the states), so no task holds all rows."""
    if not cols:
        return rows.select(F.lit(0).cast("long").alias(name)).distinct()
    each = rows.select(*cols).distinct()
    inside = F.row_number().over(Window.partitionBy(cols[0]).orderBy(*cols)) - 1
    ahead = each.groupBy(cols[0]).agg(F.count("*").alias("_n"))
    ahead = ahead.select(cols[0], (F.sum("_n").over(Window.orderBy(cols[0]).rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")).alias("_a"))
    return each.withColumn("_i", inside).join(ahead, cols[0]).select(*cols, (F.col("_a") + F.col("_i")).cast("long").alias(name))


def projection_table(tensor: DataFrame, m: int) -> DataFrame:
    """(d.., alpha, beta, gamma, shift): numbers of each diagonal, of its H- and of its T-projection, in order of offset.
    Distinct offsets (diagonals) are numbered, never elements."""
    h, t = [f"h{i}" for i in range(m - 2)], [f"t{i}" for i in range(m - 2)]
    offs = numbered(encode(tensor, m, []), offsets(m), "alpha")
    both = drop_first(drop_last(offs, m), m)
    out = both
    for cols, name in ((h, "beta"), (t, "gamma")):
        out = out.join(numbered(both, cols, name), cols) if cols else out.withColumn(name, F.lit(0).cast("long"))
    return out.select(*offsets(m), "alpha", "beta", "gamma", "shift")


def csr_rows(matrix: DataFrame, block: int = 1024) -> DataFrame:
    """(s0, n, row_end, ja, a) of an order-1 chain: the compressed rows of a matrix, columns and values in order, and
    where each row ends in the whole. Row ends are summed in two levels, by blocks of rows."""
    rows = matrix.groupBy("s0").agg(F.array_sort(F.collect_list(F.struct("s1", "p"))).alias("_e")).withColumns({"n": F.size("_e").cast("long"), "_b": F.expr(f"s0 div {block}")})
    blocks = rows.groupBy("_b").agg(F.sum("n").alias("_n"))
    ahead = blocks.select("_b", (F.sum("_n").over(Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")).alias("_a"))
    inside = F.sum("n").over(Window.partitionBy("_b").orderBy("s0").rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("_i", inside).join(ahead, "_b").select("s0", "n", (F.col("_a") + F.col("_i")).alias("row_end"), F.col("_e.s1").alias("ja"), F.col("_e.p").alias("a"))


# ---- products


def multiply_rows(M: DataFrame, L: DataFrame, m: int, l: int, by: list[str] = ["query_id"]) -> DataFrame:
    """K = M (.) L by coordinates: K[i0..i{m-2}] sums M[i0..i{m-2}, j] L[i{m-l}..i{m-2}, j] over j. One join, one sum."""
    if not 1 <= l <= m - 1:
        raise ValueError("the right operand must have between 1 and m-1 dimensions")
    right = L.select(*by, *[F.col(f"s{i}").alias(f"_r{i}") for i in range(l)], F.col("p").alias("_q"))
    on = [F.col(f"s{m - l + i}") == F.col(f"_r{i}") for i in range(l)]
    keep = [f"s{i}" for i in range(m - 1)]
    return M.join(right, on).groupBy(*by, *keep).agg(F.sum(F.col("p") * F.col("_q")).alias("p"))


def _pair(Mp: DataFrame, Lp: DataFrame, m: int, l: int, by: list[str]) -> DataFrame:
    """Each tile of a diagonal of M with the tile of L that it meets: equal offsets of the last l dimensions."""
    tail = F.slice("off", m - l + 1, l - 1) if l > 1 else F.array().cast("array<bigint>")
    right = Lp.select(*by, F.col("off").alias("_t"), F.col("tile"), *([F.col("pos").alias("lpos")] if "pos" in Lp.columns else []), F.col("val").alias("lval"))
    return Mp.withColumn("_t", tail).join(right, ["_t", "tile"])


def _project(m: int) -> tuple[Column, Column]:
    last = F.element_at("off", -1)
    return F.transform(F.slice("off", 1, max(m - 2, 0)), lambda d: d - last) if m > 2 else F.array().cast("array<bigint>"), last


def multiply_sparse_diagonals(M: DataFrame, L: DataFrame, m: int, l: int, by: list[str] = ["query_id"]) -> DataFrame:
    """The same product diagonal by diagonal on compressed tiles: each pair of tiles is one array operation in Arrow
    batches (common positions, products, shifted), and a hash sum adds up what falls on one place."""
    return _kernel(_pair(pack_sparse(M, m), pack_sparse(L, l, by), m, l, by), m, by, _sparse_tiles)


def multiply_dense_diagonals(M: DataFrame, L: DataFrame, m: int, l: int, n: int, by: list[str] = ["query_id"]) -> DataFrame:
    """The same on uncompressed tiles: whole arrays are multiplied."""
    return _kernel(_pair(pack_dense(M, m, n), pack_dense(L, l, n, by), m, l, by), m, by, _dense_tiles)


def _sparse_tiles(pair, pos, val, lpair, lpos, lval, first):
    """Common positions of each pair: both lists are in order of (pair, position)."""
    mine, other = pair << 44 | pos, lpair << 44 | lpos
    at = np.minimum(np.searchsorted(other, mine), max(len(other) - 1, 0))
    hit = np.nonzero(other[at] == mine)[0] if len(other) else np.zeros(0, np.int64)
    return pair[hit], pos[hit], val[hit] * lval[at[hit]]


def _dense_tiles(pair, pos, val, lpair, lpos, lval, first):
    """Tiles of a pair are equally long: whole arrays are multiplied."""
    k = val * lval
    at = np.nonzero(k)[0]
    begin = np.searchsorted(pair, pair[at])
    return pair[at], at - begin + first[pair[at]], k[at]


def _kernel(pairs: DataFrame, m: int, by: list[str], product) -> DataFrame:
    import pyarrow as pa
    import pyarrow.compute as pc

    off, shift = _project(m)
    sparse = "pos" in pairs.columns
    cols = [*by, "off", "shift", "tile", *(["pos", "lpos"] if sparse else []), "val", "lval"]
    ready = pairs.withColumns({"shift": shift}).withColumn("off", off).select(*cols)
    kinds = {f.name: f.dataType.simpleString() for f in ready.schema.fields}

    def run(batches):
        for b in batches:
            col = {c: b.column(i) for i, c in enumerate(cols)}
            flat = {c: pc.list_flatten(col[c]).to_numpy() for c in ("pos", "lpos", "val", "lval") if c in col}
            pair, lpair = (pc.list_parent_indices(col[c]).to_numpy().astype(np.int64) for c in ("val", "lval"))
            first = col["tile"].to_numpy().astype(np.int64) * TILE
            picked, at, value = product(pair, flat.get("pos"), flat["val"], lpair, flat.get("lpos"), flat["lval"], first)
            take = pa.array(picked, pa.int64())
            where = at + col["shift"].to_numpy()[picked]
            yield pa.RecordBatch.from_arrays([*[col[c].take(take) for c in (*by, "off")], pa.array(where, pa.int64()), pa.array(value, pa.float64())], [*by, "off", "kappa", "p"])

    ddl = ", ".join([*[f"{c} {kinds[c]}" for c in by], "off array<bigint>", "kappa bigint", "p double"])
    rows = ready.mapInArrow(run, ddl)
    coords = rows.select(*by, *[(F.get("off", F.lit(i)) + F.col("kappa")).alias(f"s{i}") for i in range(m - 2)], F.col("kappa").alias(f"s{m - 2}"), "p")
    return coords.groupBy(*by, *[f"s{i}" for i in range(m - 1)]).agg(F.sum("p").alias("p"))


ORDINARY_BYTES = 256 << 20


def multiply_ordinary(M: DataFrame, L: DataFrame, m: int, l: int, n: int) -> DataFrame:
    """The ordinary dense product, on the driver; refused above ORDINARY_BYTES. A baseline, not a way to scale."""
    if n**m * 8 > ORDINARY_BYTES:
        raise MemoryError(f"an ordinary tensor of {n}^{m} elements takes {n**m * 8:.3g} bytes")
    def dense(df, d):
        out = np.zeros((n,) * d)
        for r in df.select(*[f"s{i}" for i in range(d)], "p").collect():
            out[tuple(r[i] for i in range(d))] = r[d]
        return out
    a, b = dense(M, m), dense(L, l)
    k = (a * b.reshape((1,) * (m - l) + b.shape)).sum(axis=-1)
    at = np.argwhere(k)
    rows = [(*map(int, i), float(k[tuple(i)])) for i in at]
    return M.sparkSession.createDataFrame(rows, ", ".join([*[f"s{i} bigint" for i in range(m - 1)], "p double"]))


# ---- measures


@dataclass(frozen=True)
class Cost:
    """Elements and bytes of a tensor of m dimensions, n states, nnz elements on `diagonals` diagonals."""

    n: int
    m: int
    nnz: int
    diagonals: int

    @property
    def element_occupancy(self) -> float:
        return self.nnz / float(self.n) ** self.m

    @property
    def diagonal_occupancy(self) -> float:
        return self.diagonals / (float(self.n) ** self.m - float(self.n - 1) ** self.m)

    def bytes(self, layout: str) -> float:
        return {"ordinary": 8.0 * float(self.n) ** self.m, "dense_diagonals": 8.0 * self.diagonals * (self.n + self.m - 1), "sparse_diagonals": 16.0 * self.nnz + 8.0 * self.diagonals * self.m}[layout]

    def operations(self, layout: str) -> float:
        return {"ordinary": float(self.n) ** self.m, "dense_diagonals": float(self.diagonals) * self.n, "sparse_diagonals": float(self.nnz + self.diagonals)}[layout]


def space(counted: DataFrame, m: int, n: int) -> DataFrame:
    """Rows with nnz and diagonals, once for each layout, with the bytes and operations of Cost."""
    nnz, d = F.col("nnz").cast("double"), F.col("diagonals").cast("double")
    full = F.lit(float(n) ** m)
    kinds = {"ordinary": (8 * full, full), "dense_diagonals": (8 * d * (n + m - 1), d * n), "sparse_diagonals": (16 * nnz + 8 * d * m, nnz + d)}
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("layout"), b.alias("bytes"), ops.alias("operations")) for k, (b, ops) in kinds.items()]))
    return counted.withColumn("_e", each).select(*counted.columns, "_e.layout", "_e.bytes", "_e.operations")


def choose_layout(nnz: int, diagonals: int, n: int) -> str:
    """rows where diagonals hold about one element each, compressed where they are mostly empty, else dense."""
    if nnz < 2 * diagonals:
        return "rows"
    return "sparse_diagonals" if nnz * 4 < diagonals * n else "dense_diagonals"


def occupancy(tensor: DataFrame, m: int, n: int, exact: bool = True) -> DataFrame:
    """(nnz, diagonals, element_occupancy, diagonal_occupancy) of a tensor with distinct coordinates."""
    if exact:
        e = encode(tensor, m, []).groupBy(*offsets(m)).agg(F.count("*").alias("c")).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("nnz"), F.count("*").alias("diagonals"))
    else:
        e = encode(tensor, m, []).agg(F.count("*").alias("nnz"), F.approx_count_distinct(F.struct(*offsets(m)), 0.02).alias("diagonals"))
    return e.select("nnz", "diagonals", (F.col("nnz") / F.lit(float(n) ** m)).alias("element_occupancy"), (F.col("diagonals") / F.lit(float(n) ** m - float(n - 1) ** m)).alias("diagonal_occupancy"))
