"""The core's queries, each with its SQL where SQL can express it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as o
from .functions import curves
from .functions.space import GridSpec
from .lineage import cut
from .operators import baseline, chain, diagonals, metrics, prune, relational, store, verify
from .operators import query as q
from .operators.chain import s
from .plans import workloads
from .plans.engine import Engine
from .sources import motion, tables

A6, B60, C2 = 6 * motion.HOUR, 60 * motion.DAY, 2 * motion.DAY
GRID = GridSpec(32)
AHEAD = 4
FIRST = workloads.first_step("A", A6)
SPREAD = 15 * motion.DAY // A6


class Setting:
    """The default experiment on a carrier: samples, split, queries, truth. Samples, queries and chains are written once
    and read from there by whatever asks for them."""

    def __init__(self, spark, sf_dir, g: int = 32, ahead: int = AHEAD, delta: int = A6, carrier: str = "A"):
        self.grid = GridSpec(g)
        self.samples = cut(workloads.samples(spark, sf_dir, carrier, delta, self.grid), "samples")
        self.train, self.test = workloads.split(self.samples)
        self.queries = cut(workloads.batch(self.test, carrier, delta, ahead), "queries")
        self.ahead = ahead
        self.models: dict[int, DataFrame] = {}

    def model(self, k: int) -> DataFrame:
        if k not in self.models:
            self.models[k] = cut(chain.learn(self.train, k), "model")
        return self.models[k]

    def rho(self, k: int, n: int | None = None, layout: str = "rows") -> DataFrame:
        return prune.backward(self.model(k), k, q.region_cells(self.queries, self.grid), self.ahead if n is None else n, layout, self.grid.states)

    def candidates(self, k: int, eps: float = 0.01) -> DataFrame:
        return prune.candidates(self.test, self.queries, prune.candidate_paths(self.rho(k), eps), k)

    def score(self, found: DataFrame) -> DataFrame:
        return metrics.score(found, q.truth(self.test, self.queries), q.population(self.test, self.queries), self.queries)


def _span(carrier: str, delta: int) -> int:
    return max(1, (15 * motion.DAY if carrier == "A" else 600 * motion.DAY) // delta)


def setting_sql(k: int | None = None, n: int = AHEAD, g: int = 32, ahead: int = AHEAD, delta: int = A6, carrier: str = "A", queries: int = 8) -> o.Sql:
    first, spread = workloads.first_step(carrier, delta), _span(carrier, delta)
    sql = o.sampled(carrier, delta, g).add(*o.queries(first, spread, ahead, queries), o.region(g), o.TRUTH, o.PRESENT)
    return sql.add(*o.model(k), *o.rho(k, n), o.base(k)) if k else sql


def rounded(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) for c in names})


def scores_rounded(df: DataFrame) -> DataFrame:
    return rounded(df, "selectivity", "precision", "recall")


def score_sql(sql: o.Sql, cand: str, tags: str = "") -> str:
    return f"SELECT {tags}query_id, objects, candidates, truth, hits, round(selectivity, 9) AS selectivity, round(precision, 9) AS precision, round(recall, 9) AS recall FROM ({o.score(cand)})"


_q: dict = {}
_o: dict[str, str] = {}


def entry(name: str, sql: str | None = None):
    def put(f):
        _q[name] = f
        if sql is not None:
            _o[name] = sql
        return f

    return put


# ---- motion and space

for _n, _key, _d in (("A", "events", A6), ("B", "orders", B60), ("C", "lineitem", C2)):
    entry(f"carrier_{_key}", o.records(_n).select("SELECT oid, us, x, y FROM rec"))(lambda spark, d, n=_n: motion.carrier(spark, d, n))
    _name = {"A": "resample_events_6h", "B": "resample_orders_60d", "C": "resample_lineitem_2d"}[_n]
    entry(_name, o.resampled(_n, _d).select("SELECT oid, step, x, y FROM places"))(lambda spark, d, n=_n, dd=_d: motion.resample(motion.carrier(spark, d, n), dd))

for _c in ("raster", "morton", "hilbert"):
    entry(f"cells_{_c}", o.sampled("A", A6, 32, _c).select("SELECT oid, step, cell FROM sm"))(lambda spark, d, c=_c: workloads.samples(spark, d, "A", A6, GridSpec(32, c)).select("oid", "step", "cell"))

    _uncell = "least(31, x * 32 // 50000) AS c, least(31, y * 32 // 50000) AS r"
    entry(f"cells_back_{_c}", o.sampled("A", A6, 32, _c).select(f"SELECT DISTINCT cell, {_uncell} FROM sm"))(
        lambda spark, d, c=_c: workloads.samples(spark, d, "A", A6, GridSpec(32, c)).select("cell").distinct().select("cell", *[v.alias(n) for v, n in zip(curves.col_row(c, F.col("cell"), 32), "cr", strict=True)])
    )


def _logs(spark, d):
    """Carrier A written as JSON lines, a broken line among them, and read back."""
    from .lineage import shared_path

    path = shared_path(spark, "logs")
    motion.carrier(spark, d, "A").select("oid", F.timestamp_micros("us").alias("ts"), "x", "y").write.option("timestampFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSSXXX").json(path)
    spark.range(1).select(F.lit('{"oid": 1, "ts": broken').alias("value")).write.mode("append").text(path)
    read = tables.read_logs(spark, path, "json").cache()
    return read.where("_bad is null").select("oid", F.unix_micros("ts").alias("us"), "x", "y")


entry("logs_events", o.records("A").select("SELECT oid, us, x, y FROM rec"))(_logs)
entry("segments_events", o.records("A").select(f"SELECT oid, us, x, y, CAST(sum(new) OVER (PARTITION BY oid ORDER BY us ROWS UNBOUNDED PRECEDING) AS BIGINT) AS trip FROM (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY oid ORDER BY us) > {24 * o.HOUR} THEN 1 ELSE 0 END AS new FROM rec)"))(
    lambda spark, d: motion.segments(motion.carrier(spark, d, "A"), 24 * motion.HOUR)
)
entry("validate_orders", o.records("B").select("SELECT count(*) AS records, CAST(0 AS BIGINT) AS nulls, count(*) FILTER (x < 0 OR x >= 50000 OR y < 0 OR y >= 50000) AS outside, CAST(0 AS BIGINT) AS repeated FROM rec"))(
    lambda spark, d: motion.validate(motion.carrier(spark, d, "B"))
)
entry("recent_speed", o.sampled().select("SELECT oid, step, cell, v2, CAST(max(v2) OVER (PARTITION BY oid ORDER BY step RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS top_v2 FROM (SELECT oid, step, cell, CAST((lead(x) OVER w - x) ** 2 + (lead(y) OVER w - y) ** 2 AS BIGINT) AS v2, lead(step) OVER w AS nx FROM sm WINDOW w AS (PARTITION BY oid ORDER BY step)) WHERE nx = step + 1"))(
    lambda spark, d: motion.recent_top_speed(workloads.samples(spark, d), 3)
)

# ---- paths, store, chains

entry("backward_paths_k2", o.sampled().select(o.grams(2)))(lambda spark, d: chain.grams(workloads.samples(spark, d), 2))
_now = FIRST + 20
entry("base_paths_k3", o.sampled().add(("g", o.grams(3))).select(f"SELECT oid, s0, s1, s2 FROM g WHERE step = {_now}"))(lambda spark, d: chain.base_paths(workloads.samples(spark, d), 3, _now))

STORE = ("store", "SELECT step AS phase, cell, CAST(rn // 1000 AS INT) AS bucket, CAST(rn % 1000 AS INT) AS slot, oid, x, y FROM (SELECT *, row_number() OVER (PARTITION BY step, cell ORDER BY oid) - 1 AS rn FROM sm)")
entry("store_buckets", o.sampled().add(STORE).select("SELECT phase, cell, bucket, slot, oid, x, y FROM store"))(lambda spark, d: store.build(workloads.samples(spark, d)).drop(*store.POINTER))
entry("store_pointers", o.sampled().add(STORE).select("SELECT a.phase, a.cell, a.oid, b.cell AS next_cell, b.bucket AS next_bucket, b.slot AS next_slot FROM store a LEFT JOIN store b ON a.oid = b.oid AND b.phase = a.phase + 1"))(
    lambda spark, d: store.build(workloads.samples(spark, d)).select("phase", "cell", "oid", *store.POINTER)
)

entry("store_expired", o.sampled().add(STORE).select(f"SELECT phase, cell, bucket, slot, oid FROM store WHERE phase BETWEEN {_now - 7} AND {_now}"))(
    lambda spark, d: store.expire(store.build(workloads.samples(spark, d)), _now, 8).select("phase", "cell", "bucket", "slot", "oid")
)


def _stored(spark, d):
    """The store on disk: a folder a phase, one of them read."""
    from .lineage import shared_path

    path = shared_path(spark, "store")
    tables.write_store(store.build(workloads.samples(spark, d)), path)
    return store.phase(spark.read.parquet(path), _now).select(F.col("phase").cast("long").alias("phase"), "cell", "bucket", "slot", "oid")


entry("store_phase_on_disk", o.sampled().add(STORE).select(f"SELECT phase, cell, bucket, slot, oid FROM store WHERE phase = {_now}"))(_stored)
for _k in (1, 2, 3, 4):
    entry(f"grams_k{_k}", o.sampled().add(*o.model(_k, "sm")).select(f"SELECT {o.cols(o.st(_k + 1))}, cnt FROM c{_k}"))(lambda spark, d, k=_k: chain.count_grams(workloads.samples(spark, d), k))
    entry(f"transition_k{_k}", o.sampled().add(*o.model(_k)).select(f"SELECT {o.cols(o.st(_k + 1))}, cnt, round(p, 9) AS p FROM m{_k}"))(
        lambda spark, d, k=_k: rounded(chain.learn(workloads.split(workloads.samples(spark, d))[0], k), "p")
    )


def _merged(spark, d):
    train = workloads.split(workloads.samples(spark, d))[0]
    return rounded(chain.merge([chain.learn(train.where(F.pmod("oid", F.lit(2)) == i), 2) for i in (0, 1)], 2), "p")


def _saved(spark, d):
    from .lineage import shared_path

    path = shared_path(spark, "saved")
    chain.save(_M(spark, d, 2), 2, path)
    return rounded(chain.load(spark, path), "p")


entry("saved_model_k2", o.sampled().add(*o.model(2)).select("SELECT s0, s1, s2, cnt, round(p, 9) AS p FROM m2"))(_saved)
entry("merged_model_k2", o.sampled().add(*o.model(2)).select("SELECT s0, s1, s2, cnt, round(p, 9) AS p FROM m2"))(_merged)

# ---- diagonals and products

_M = lambda spark, d, k: chain.learn(workloads.split(workloads.samples(spark, d))[0], k)
_M1, _M2 = (lambda spark, d, k=k: cut(_M(spark, d, k), "model") for k in (1, 2))
entry("diagonal_encode_k2", o.sampled().add(*o.model(2)).select("SELECT s0 - s2 AS d0, s1 - s2 AS d1, s2 AS kappa, cnt FROM m2"))(lambda spark, d: diagonals.encode(_M2(spark, d), 3, ["cnt"]))
entry("diagonal_decode_k2", o.sampled().add(*o.model(2)).select("SELECT s0, s1, s2, cnt FROM m2"))(lambda spark, d: diagonals.decode(diagonals.encode(_M2(spark, d), 3, ["cnt"]), 3, ["cnt"]))
entry("diagonal_valid_range", o.sampled().add(*o.model(2)).select("SELECT d0, d1, greatest(0, -least(d0, d1, 0)) AS lo, least(1024, 1024 - greatest(d0, d1, 0)) AS hi FROM (SELECT DISTINCT s0 - s2 AS d0, s1 - s2 AS d1 FROM m2)"))(
    lambda spark, d: diagonals.valid_range(diagonals.encode(_M2(spark, d), 3, []).select("d0", "d1").distinct(), 3, 1024)
)
_packed = "SELECT s0, s1, s2, round(p, 9) AS p FROM m2"
entry("pack_sparse_k2", o.sampled().add(*o.model(2)).select(_packed))(lambda spark, d: rounded(diagonals.unpack(diagonals.pack_sparse(_M2(spark, d), 3), 3), "p"))
entry("pack_dense_k2", o.sampled().add(*o.model(2)).select(_packed))(lambda spark, d: rounded(diagonals.unpack(diagonals.pack_dense(_M2(spark, d), 3, 1024), 3), "p"))
_CSR = "string_agg(CAST(s1 AS VARCHAR), ' ' ORDER BY s1) AS ja, string_agg(CAST(CAST(round(p * 1000000) AS BIGINT) AS VARCHAR), ' ' ORDER BY s1) AS a_ppm"
entry("csr_rows_k1", o.sampled().add(*o.model(1)).select(f"SELECT s0, n, CAST(sum(n) OVER (ORDER BY s0 ROWS UNBOUNDED PRECEDING) AS BIGINT) AS row_end, ja, a_ppm FROM (SELECT s0, count(*) AS n, {_CSR} FROM m1 GROUP BY s0)"))(
    lambda spark, d: diagonals.csr_rows(_M1(spark, d)).select("s0", "n", "row_end", F.array_join(F.col("ja").cast("array<string>"), " ").alias("ja"), F.array_join(F.transform("a", lambda p: F.round(p * 1_000_000).cast("long").cast("string")), " ").alias("a_ppm"))
)
# the layout itself: which positions each tile of a diagonal holds, in order; and where its elements end among all
_TILES = f"SELECT s0 - s2 AS d0, s1 - s2 AS d1, CAST(s2 // {diagonals.TILE} AS INT) AS tile, count(*) AS n, string_agg(CAST(s2 AS VARCHAR), ' ' ORDER BY s2) AS pos, round(sum(p), 9) AS mass FROM m2 GROUP BY ALL"


def _tiles(packed: DataFrame) -> DataFrame:
    held = packed.select(F.get("off", F.lit(0)).alias("d0"), F.get("off", F.lit(1)).alias("d1"), "tile", "pos", "val")
    return held.select("d0", "d1", "tile", F.size("pos").cast("long").alias("n"), F.array_join(F.col("pos").cast("array<string>"), " ").alias("pos"), F.round(F.aggregate("val", F.lit(0.0), lambda a, x: a + x), 9).alias("mass"))


entry("tiles_sparse_k2", o.sampled().add(*o.model(2)).select(_TILES))(lambda spark, d: _tiles(diagonals.pack_sparse(_M2(spark, d), 3)))
entry("tiles_dense_k2", o.sampled().add(*o.model(2)).select("SELECT s0 - s2 AS d0, s1 - s2 AS d1, CAST(1024 AS BIGINT) AS width, round(sum(p), 9) AS mass, CAST(1024 - count(*) AS BIGINT) AS zeros FROM m2 GROUP BY ALL"))(
    lambda spark, d: diagonals.pack_dense(_M2(spark, d), 3, 1024).select(F.get("off", F.lit(0)).alias("d0"), F.get("off", F.lit(1)).alias("d1"), F.size("val").cast("long").alias("width"), F.round(F.aggregate("val", F.lit(0.0), lambda a, x: a + x), 9).alias("mass"), F.size(F.filter("val", lambda x: x == 0)).cast("long").alias("zeros"))
)
entry("dok_k1", o.sampled().add(*o.model(1)).select("SELECT s0, s1, round(p, 9) AS p FROM m1"))(lambda spark, d: rounded(_M1(spark, d), "p").select("s0", "s1", "p"))
entry("dia_k1", o.sampled().add(*o.model(1)).select("SELECT s0 - s1 AS d0, count(*) AS n, min(s1) AS first, max(s1) AS last FROM m1 GROUP BY ALL"))(
    lambda spark, d: diagonals.pack_sparse(_M1(spark, d), 2).select(F.get("off", F.lit(0)).alias("d0"), F.size("pos").cast("long").alias("n"), F.array_min("pos").alias("first"), F.array_max("pos").alias("last"))
)
_offs = ("offs", "SELECT DISTINCT s0 - s2 AS d0, s1 - s2 AS d1 FROM m2")
entry("projection_table_k2", o.sampled().add(*o.model(2), _offs).select("SELECT d0, d1, dense_rank() OVER (ORDER BY d0, d1) - 1 AS alpha, dense_rank() OVER (ORDER BY d0 - d1) - 1 AS beta, dense_rank() OVER (ORDER BY d1) - 1 AS gamma, d1 AS shift FROM offs"))(
    lambda spark, d: diagonals.projection_table(_M2(spark, d), 3)
)
_offsets = lambda spark, d: diagonals.encode(_M2(spark, d), 3, []).select("d0", "d1").distinct()
entry("h_projection_k2", o.sampled().add(*o.model(2), _offs).select("SELECT d0, d1, d0 - d1 AS h0, d1 AS shift FROM offs"))(lambda spark, d: diagonals.drop_last(_offsets(spark, d), 3))
entry("t_projection_k2", o.sampled().add(*o.model(2), _offs).select("SELECT d0, d1, d1 AS t0 FROM offs"))(lambda spark, d: diagonals.drop_first(_offsets(spark, d), 3))



def _occupancy_sql(carrier: str, delta: int, grids: tuple, orders=(1, 2, 3)) -> str:
    out = []
    for g in grids:
        for c in ("raster", "morton", "hilbert"):
            sql = reduce(lambda a, k: a.add(*o.model(k, "sm")[:2]), orders, o.sampled(carrier, delta, g, c))
            for k in orders:
                n, n1 = f"{float(g * g) ** (k + 1)!r}::DOUBLE", f"{float(g * g) ** (k + 1) - float(g * g - 1) ** (k + 1)!r}::DOUBLE"
                each = sql.select(f"SELECT count(*) AS nnz, count(DISTINCT ({o.cols([f's{i} - s{k}' for i in range(k)])})) AS diagonals FROM c{k}")
                out.append(f"SELECT {g} AS grid, {k} AS k, '{c}' AS curve, nnz, diagonals, round(nnz / {n} * 1e6, 9) AS element_ppm, round(diagonals / {n1} * 1e6, 9) AS diagonal_ppm FROM ({each})")
    return " UNION ALL ".join(out)


def _occupancy(spark, d, carrier, grids):
    ppm = lambda c: F.round(F.col(f"{c}_occupancy") * 1e6, 9).alias(f"{c}_ppm")
    return workloads.occupancy(spark, d, carrier, grids).select("grid", "k", "curve", "nnz", "diagonals", ppm("element"), ppm("diagonal"))


for _n, _key, _d, _grids in (("A", "first_city", A6, (16, 32, 64, 128)), ("B", "second_city", B60, (32, 64)), ("C", "long_histories", C2, (32,))):
    entry(f"occupancy_{_key}", _occupancy_sql(_n, _d, _grids))(lambda spark, d, n=_n, gs=_grids: _occupancy(spark, d, n, gs))
entry("occupancy_approximate")(lambda spark, d: diagonals.occupancy(_M2(spark, d), 3, 1024, exact=False))

entry("queries_batch", setting_sql().select("SELECT query_id, x_lo, y_lo, x_hi, y_hi, step_now, step_target FROM q"))(lambda spark, d: Setting(spark, d).queries)
entry("region_cells", setting_sql().select("SELECT query_id, cell FROM qv"))(lambda spark, d: q.region_cells(Setting(spark, d).queries, GRID).select("query_id", "cell"))

_prod = setting_sql(2, 2).select("SELECT query_id, s0, s1, round(p, 9) AS p FROM rho2_2")
for _l in prune.LAYOUTS:
    entry(f"multiply_{_l}", _prod)(lambda spark, d, l=_l: rounded(Setting(spark, d).rho(2, 2, l), "p"))


def _ordinary_all(spark, d):
    e = Setting(spark, d)
    model = e.model(1)
    vectors = cut(q.region_cells(e.queries, e.grid), "vectors")
    # the ordinary product takes one vector at a time; the batch has a few
    ids = sorted(r[0] for r in vectors.select("query_id").distinct().collect())
    each = [diagonals.multiply_ordinary(model, vectors.where(F.col("query_id") == i).select(F.col("cell").alias("s0"), "p"), 2, 1, e.grid.states).select(F.lit(i).cast("long").alias("query_id"), "s0", "p") for i in ids]
    return rounded(reduce(DataFrame.unionByName, each), "p")


entry("multiply_ordinary_k1", setting_sql(1, 1).select("SELECT query_id, s0, round(p, 9) AS p FROM rho1_1"))(_ordinary_all)

# ---- pruning

for _k in (1, 2):
    entry(f"state_tensor_k{_k}_n4", setting_sql(_k).select(f"SELECT query_id, {o.cols(o.st(_k))}, round(p, 9) AS p FROM rho{_k}_4"))(lambda spark, d, k=_k: rounded(Setting(spark, d).rho(k), "p"))
for _k in (1, 2, 3, 4):
    entry(f"mask_k{_k}", setting_sql(_k).select(f"SELECT query_id, s{_k - 1} AS cell, round(max(p), 9) AS p_max, round(avg(p), 9) AS p_mean FROM rho{_k}_4 GROUP BY query_id, s{_k - 1}"))(
        lambda spark, d, k=_k: rounded(prune.mask(Setting(spark, d).rho(k, layout="sparse_diagonals"), k), "p_max", "p_mean")
    )


def _mixed(spark, d):
    e = Setting(spark, d)
    ahead = e.queries.select("query_id", F.pmod("query_id", F.lit(4)).alias("n"))
    return rounded(prune.backward(e.model(2), 2, q.region_cells(e.queries, e.grid), ahead), "p")


# present, one, two and three steps ahead in one batch
entry("state_tensor_mixed_k2", setting_sql(2).select("SELECT query_id, s0, s1, p FROM (SELECT DISTINCT s0, s1 FROM m2) JOIN qv ON s1 = cell WHERE query_id % 4 = 0 UNION ALL " + " UNION ALL ".join(f"SELECT query_id, s0, s1, round(p, 9) AS p FROM rho2_{i} WHERE query_id % 4 = {i}" for i in (1, 2, 3))))(_mixed)
entry("state_sizes_k2", setting_sql(2).select(" UNION ALL ".join(f"SELECT {i} AS step, count(*) AS contexts, round(sum(p), 6) AS mass FROM rho2_{i}" for i in (1, 2, 3, 4))))(
    lambda spark, d: workloads.state_sizes((lambda e: (e.model(2), q.region_cells(e.queries, e.grid)))(Setting(spark, d)), 2, 4)
)
_bk = reduce(lambda a, k: a.add(*o.model(k), *o.rho(k, 4), o.base(k)), (1, 2), setting_sql())
entry("candidates_backoff_k2", _bk.add(("own2", "SELECT query_id, oid, s0, s1 FROM b2 SEMI JOIN m2 USING (s0, s1)"), ("own1", "SELECT query_id, oid, s0 FROM b1 ANTI JOIN own2 USING (query_id, oid)")).select(
    "SELECT query_id, oid, 2 AS k FROM own2 SEMI JOIN (SELECT * FROM rho2_4 WHERE p > 0.01) USING (query_id, s0, s1) UNION ALL SELECT query_id, oid, 1 FROM own1 SEMI JOIN (SELECT * FROM rho1_4 WHERE p > 0.01) USING (query_id, s0)"
))(lambda spark, d: (lambda e: prune.backoff_candidates(e.test, e.queries, {k: e.model(k) for k in (1, 2)}, {k: e.rho(k) for k in (1, 2)}, 0.01))(Setting(spark, d)))
entry("with_stays_k2", o.sampled().add(*o.model(2), ("dead", "SELECT DISTINCT s1 AS s0, s2 AS s1 FROM m2 ANTI JOIN (SELECT DISTINCT s0 AS a, s1 AS b FROM m2) ON s1 = a AND s2 = b")).select(
    "SELECT s0, s1, s2, cnt, round(p, 9) AS p FROM m2 UNION ALL SELECT s0, s1, s1, 0, 1.0 FROM dead"
))(lambda spark, d: rounded(chain.with_stays(_M2(spark, d), 2), "p"))
entry("candidate_paths_eps", setting_sql(2).select("SELECT query_id, s0, s1, round(p, 9) AS p FROM rho2_4 WHERE p > 0.01"))(
    lambda spark, d: rounded((lambda e: prune.generate(e.model(2), 2, e.queries, GRID, 0.01))(Setting(spark, d)), "p")
)
entry("trie_levels", setting_sql(2).add(("paths", "SELECT * FROM rho2_4 WHERE p > 0.01")).select(
    "SELECT DISTINCT query_id, 1 AS level, CAST(s0 AS VARCHAR) AS node, '' AS parent, s0 AS cell FROM paths UNION ALL SELECT query_id, 2, s0 || '/' || s1, CAST(s0 AS VARCHAR), s1 FROM paths"
))(lambda spark, d: prune.trie_levels(prune.candidate_paths(Setting(spark, d).rho(2), 0.01), 2))

_cand2 = setting_sql(2).add(o.candidates(2, 4, 0.01)).select("SELECT query_id, oid FROM cand")
entry("candidates_join", _cand2)(lambda spark, d: Setting(spark, d).candidates(2))


def _descent(spark, d):
    e = Setting(spark, d)
    return prune.candidates_descent(store.build(e.test), e.queries, prune.trie_levels(prune.candidate_paths(e.rho(2), 0.01), 2), 2)


entry("candidates_descent", _cand2)(_descent)


def _by_map(spark, d):
    e = Setting(spark, d)
    return prune.contains(prune.trie_map(prune.candidate_paths(e.rho(2), 0.01), 2), prune.at_present(e.test, e.queries, 2), 2)


entry("candidates_map", _cand2)(_by_map)
entry("truth", setting_sql().select("SELECT query_id, oid FROM truth"))(lambda spark, d: (lambda e: q.truth(e.test, e.queries))(Setting(spark, d)))

_mm = setting_sql(2).add(o.candidates(2, 4, 0.01))
entry("metrics_markov", _mm.select(score_sql(_mm, "cand")))(lambda spark, d: scores_rounded((lambda e: e.score(e.candidates(2)))(Setting(spark, d))))

# by sensitivity, order, grid and interval, on both cities
CITIES = (("", "A", A6, AHEAD, (8, 16, 64, 128), [h * motion.HOUR for h in (3, 9, 12)], 36 * motion.HOUR), ("_second_city", "B", B60, 2, (16, 64), [t * motion.DAY for t in (30, 90, 120)], 360 * motion.DAY))
for _tag, _n, _d, _a, _grids, _deltas, _far in CITIES:
    _be = setting_sql(2, _a, 32, _a, _d, _n).add(*[o.candidates(2, _a, e, f"cand{i}") for i, e in enumerate(workloads.EPS)])
    entry(f"metrics_by_eps{_tag}", _be.select(" UNION ALL ".join(score_sql(_be, f"cand{i}", f"{e!r}::DOUBLE AS eps, ") for i, e in enumerate(workloads.EPS))))(
        lambda spark, d, n=_n, a=_a: scores_rounded(workloads.pruning(spark, d, n, epss=workloads.EPS, ahead=a)).drop("k", "grid", "delta_us")
    )
    _bo = reduce(lambda a, k: a.add(*o.model(k), *o.rho(k, _a), o.base(k), o.candidates(k, _a, 0.01, f"cand{k}")), (1, 2, 3, 4), setting_sql(None, _a, 32, _a, _d, _n))  # noqa: B023
    entry(f"metrics_by_order{_tag}", _bo.select(" UNION ALL ".join(score_sql(_bo, f"cand{k}", f"{k} AS k, ") for k in (1, 2, 3, 4))))(
        lambda spark, d, n=_n, a=_a: scores_rounded(workloads.pruning(spark, d, n, ks=(1, 2, 3, 4), ahead=a)).drop("grid", "delta_us", "eps")
    )
    for _g in _grids:
        _bg = setting_sql(2, _a, _g, _a, _d, _n).add(o.candidates(2, _a, 0.01))
        entry(f"metrics_by_grid_{_g}{_tag}", _bg.select(score_sql(_bg, "cand")))(lambda spark, d, g=_g, n=_n, a=_a: scores_rounded(workloads.pruning(spark, d, n, grids=(g,), ahead=a)).drop("k", "grid", "delta_us", "eps"))
    for _dd in _deltas:
        _steps = _far // _dd  # as far ahead, whatever the interval
        _bi = setting_sql(2, _steps, 32, _steps, _dd, _n, 40).add(o.candidates(2, _steps, 0.01))
        _name = f"{_dd // motion.HOUR}h" if _n == "A" else f"{_dd // motion.DAY}d"
        entry(f"metrics_by_interval_{_name}", _bi.select(score_sql(_bi, "cand")))(
            lambda spark, d, dd=_dd, n=_n, far=_far: scores_rounded(workloads.pruning(spark, d, n, deltas=[dd], horizon_us=far, n_queries=40)).drop("k", "grid", "delta_us", "eps")
        )

_space = reduce(lambda a, k: a.add(*o.model(k)), (1, 2, 3, 4), o.sampled())
_kinds = lambda m: {"ordinary": (f"{8 * 1024.0 ** m!r}::DOUBLE", f"{1024.0 ** m!r}::DOUBLE"), "dense_diagonals": (f"8.0::DOUBLE * d * {1024 + m - 1}", "d * 1024.0::DOUBLE"), "sparse_diagonals": (f"16.0::DOUBLE * nnz + 8 * d * {m}", "nnz + d * 1.0::DOUBLE")}
entry("generation_space", _space.select(" UNION ALL ".join(
    f"SELECT {k} AS k, '{layout}' AS layout, nnz, d AS diagonals, {b} AS bytes, {ops} AS operations FROM (SELECT count(*) AS nnz, count(DISTINCT ({o.cols([f's{i} - s{k}' for i in range(k)])})) AS d FROM m{k})"
    for k in (1, 2, 3, 4) for layout, (b, ops) in _kinds(k + 1).items()
)))(lambda spark, d: workloads.generation_space(spark, d).drop("grid", "delta_us"))

# ---- baselines and comparisons

LAG = 12
_ms = setting_sql().add(*o.max_speed())
entry("baseline_max_speed", _ms.select("SELECT query_id, oid FROM cand_max_speed"))(lambda spark, d: (lambda e: baseline.max_speed(e.test, e.queries, e.train))(Setting(spark, d)))
_vh = setting_sql().add(*o.velocity())
entry("baseline_velocity_one_shot", _vh.select("SELECT query_id, oid FROM cand_velocity"))(lambda spark, d: (lambda e: baseline.velocity_one_shot(e.test, e.queries, e.train, e.grid))(Setting(spark, d)))


def _stepwise_sql(g: int = 32, n: int = AHEAD) -> str:
    sql = setting_sql(None, n, g, n).add(o.SPEEDS, ("hist", "SELECT cell, max(v2) AS v2 FROM speeds GROUP BY ALL"), ("r0", "SELECT query_id, cell FROM qv"))
    b = lambda t: [o.bound(f"{t}.cell % {g}", g), o.bound(f"{t}.cell % {g} + 1", g), o.bound(f"{t}.cell // {g}", g), o.bound(f"{t}.cell // {g} + 1", g)]
    h, r = b("h"), b("r")
    for i in range(n):
        sql = sql.add((f"r{i + 1}", f"SELECT query_id, cell FROM r{i} UNION SELECT r.query_id, h.cell FROM r{i} r JOIN hist h ON {o.gap(h[0], h[1], r[0], r[1])} ** 2 + {o.gap(h[2], h[3], r[2], r[3])} ** 2 <= h.v2"))
    return sql.select(f"SELECT query_id, oid FROM present SEMI JOIN r{n} USING (query_id, cell)")


entry("baseline_velocity_stepwise", _stepwise_sql())(lambda spark, d: (lambda e: baseline.velocity_stepwise(e.test, e.queries, e.train, e.grid, AHEAD))(Setting(spark, d)))
entry("travel_time_grid", o.sampled().add(*o.travel_times(LAG)).select("SELECT cell_from, cell_to, round(mean_steps, 9) AS mean_steps, n FROM times"))(
    lambda spark, d: rounded(baseline.travel_times(workloads.split(workloads.samples(spark, d))[0], LAG), "mean_steps")
)
_tg = setting_sql().add(*o.travel_time(LAG))
entry("baseline_travel_time", _tg.select("SELECT query_id, oid FROM cand_travel_time"))(lambda spark, d: (lambda e: baseline.travel_time(e.test, e.queries, baseline.travel_times(e.train, LAG), e.grid))(Setting(spark, d)))
entry("baseline_none", setting_sql().select("SELECT query_id, oid FROM present"))(lambda spark, d: (lambda e: baseline.no_pruning(e.test, e.queries))(Setting(spark, d)))


def _compare_sql(n: int, window: int) -> str:
    sql = o.sampled().add(*o.queries(FIRST, SPREAD, n, 8, window), o.region(), o.TRUTH, o.PRESENT, *o.model(1), *o.rho(1, n), o.base(1), o.candidates(1, n, 0.01, "cand_markov"), *o.max_speed(), *o.velocity(), *o.travel_time(max(12, n)))
    return sql.select(" UNION ALL ".join(score_sql(sql, f"cand_{p}", f"'{p}' AS pruner, ") for p in ("max_speed", "velocity", "travel_time", "markov")))


for _n in (2, 4, 10):
    entry(f"compare_horizon_{_n}", _compare_sql(_n, 6250))(lambda spark, d, n=_n: scores_rounded(workloads.compare(spark, d, horizons=(n,))).drop("n", "window_m"))
for _w in (1000, 10000):
    entry(f"compare_window_{_w // 1000}km", _compare_sql(4, _w))(lambda spark, d, w=_w: scores_rounded(workloads.compare(spark, d, horizons=(4,), windows=(w,))).drop("n", "window_m"))

# whole sweeps of horizon and window, on both cities: 10..60 and 2..12 steps, 1..10 km


def _sweep_sql(carrier: str, settings: list[tuple[int, int]], spread: int, lag: int, queries: int) -> str:
    delta = workloads.DELTA[carrier]
    sql = o.sampled(carrier, delta).add(*o.sweep(workloads.first_step(carrier, delta), spread, settings, queries), o.region(), o.TRUTH, o.PRESENT, *o.model(1), o.base(1), *o.rho_each(), *o.max_speed(), *o.velocity(), *o.travel_time(lag))
    each = [f"SELECT pruner, n, window_m, s.* EXCLUDE (pruner) FROM ({score_sql(sql, f'cand_{p}', chr(39) + p + chr(39) + ' AS pruner, ')}) s JOIN q USING (query_id)" for p in ("max_speed", "velocity", "travel_time", "markov")]
    return sql.select(" UNION ALL ".join(each))


SWEEPS = {
    "horizons_first_city": ("A", (10, 20, 30, 40, 50, 60), (6_250,), 16), "horizons_second_city": ("B", (2, 4, 6, 8, 10, 12), (6_250,), 10),
    "windows_first_city": ("A", (4,), tuple(range(1_000, 10_001, 1_000)), 60), "windows_second_city": ("B", (2,), tuple(range(1_000, 10_001, 1_000)), 10),
}
for _key, (_n, _hs, _ws, _sp) in SWEEPS.items():
    entry(_key, _sweep_sql(_n, [(h, w) for h in _hs for w in _ws], _sp, max(12, *_hs), 20))(
        lambda spark, d, n=_n, hs=_hs, ws=_ws, sp=_sp: scores_rounded(workloads.compare(spark, d, n, hs, ws, n_queries=20, spread=sp))
    )
_bq = o.sampled("B", B60).add(*o.queries(workloads.first_step("B", B60), 600 * motion.DAY // B60, 2), o.region(), o.TRUTH, o.PRESENT, *o.model(1), *o.rho(1, 2), o.base(1), o.candidates(1, 2, 0.01, "cand_markov"), *o.max_speed(), *o.velocity(), *o.travel_time(12))
entry("compare_second_city", _bq.select(" UNION ALL ".join(score_sql(_bq, f"cand_{p}", f"'{p}' AS pruner, ") for p in ("max_speed", "velocity", "travel_time", "markov"))))(
    lambda spark, d: scores_rounded(workloads.compare(spark, d, "B", horizons=(2,))).drop("n", "window_m")
)

# ---- verifiers

_hist = lambda h: o.PRESENT and [(f"p{i}", f"SELECT query_id, oid, x AS x{i}, y AS y{i} FROM test JOIN q ON step = step_now - {i}") for i in range(h)]
_inside = "CAST(CASE WHEN px >= x_lo AND px < x_hi AND py >= y_lo AND py < y_hi THEN 1 ELSE 0 END AS DOUBLE) AS prob"


def _verify(spark, d, make):
    e = Setting(spark, d)
    found = e.candidates(1)
    return make(e).apply(e.test, found, e.queries)


_vs = setting_sql(1).add(o.candidates(1, 4, 0.01), *_hist(3))
entry("verify_linear", _vs.select(f"SELECT query_id, oid, {_inside} FROM (SELECT query_id, oid, x0 + n * (x0 - x1) AS px, y0 + n * (y0 - y1) AS py, x_lo, x_hi, y_lo, y_hi FROM cand JOIN q USING (query_id) JOIN p0 USING (query_id, oid) JOIN p1 USING (query_id, oid))"))(
    lambda spark, d: _verify(spark, d, lambda e: verify.LinearMotion())
)
_quad = lambda c: f"{c}0 + n * (3 * {c}0 - 4 * {c}1 + {c}2) / 2.0 + n * n * ({c}0 - 2 * {c}1 + {c}2) / 2.0"
entry("verify_quadratic", _vs.select(f"SELECT query_id, oid, {_inside} FROM (SELECT query_id, oid, {_quad('x')} AS px, {_quad('y')} AS py, x_lo, x_hi, y_lo, y_hi FROM cand JOIN q USING (query_id) JOIN p0 USING (query_id, oid) JOIN p1 USING (query_id, oid) JOIN p2 USING (query_id, oid))"))(
    lambda spark, d: _verify(spark, d, lambda e: verify.QuadraticMotion())
)


def _pattern_sql() -> str:
    sql = setting_sql(1).add(o.candidates(1, 4, 0.01))
    for k in (3, 2, 1):
        c = o.cols(o.st(k))
        sql = sql.add(
            (f"tg{k}", o.grams(k, "train")), (f"eg{k}", o.grams(k, "test")),
            (f"succ{k}", f"SELECT {c}, l.cell AS e, count(*) AS c FROM tg{k} g JOIN train l ON l.oid = g.oid AND l.step = g.step + 4 GROUP BY ALL"),
            (f"tot{k}", f"SELECT {c}, sum(c) AS total FROM succ{k} GROUP BY ALL HAVING sum(c) >= 2"),
            (f"hit{k}", f"SELECT query_id, {c}, sum(c) AS hit FROM succ{k} JOIN qv ON e = cell GROUP BY ALL"),
            (f"f{k}", f"SELECT query_id, oid, coalesce(hit, 0) / total AS prob FROM cand JOIN q USING (query_id) JOIN eg{k} USING (oid) JOIN tot{k} USING ({c}) LEFT JOIN hit{k} USING (query_id, {c}) WHERE step = step_now"),
        )
    return sql.select("SELECT query_id, oid, round(prob, 9) AS prob FROM (SELECT * FROM f3 UNION ALL SELECT * FROM f2 ANTI JOIN f3 USING (query_id, oid) UNION ALL (SELECT * FROM f1 ANTI JOIN (SELECT query_id, oid FROM f3 UNION SELECT query_id, oid FROM f2) USING (query_id, oid)))")


entry("verify_pattern", _pattern_sql())(lambda spark, d: rounded(_verify(spark, d, lambda e: verify.PatternMatch(e.train, e.grid)), "prob"))


def _forward(spark, d):
    e = Setting(spark, d)
    return rounded(verify.ForwardChain(e.model(2), 2, GRID).apply(e.test, prune.at_present(e.test, e.queries, 2).select("query_id", "oid"), e.queries), "prob")


# the dual: what is pushed forward along a path is what the backward recurrence says of it
entry("forward_chain", setting_sql(2).select("SELECT query_id, oid, round(coalesce(p, 0.0), 9) AS prob FROM b2 LEFT JOIN rho2_4 USING (query_id, s0, s1)"))(_forward)
entry("verify_truth", setting_sql(1).add(o.candidates(1, 4, 0.01)).select("SELECT query_id, oid, 1.0::DOUBLE AS prob FROM cand JOIN truth USING (query_id, oid)"))(lambda spark, d: _verify(spark, d, lambda e: verify.Truth()))


def _hidden_sql(n: int = 4, h: int = 4, g: int = 32) -> str:
    """The forward filter by stages, one a sample, and the chain run backwards from the region."""
    near = ", ".join(f"({i}, {j}, {(1.0, 0.5, 0.25)[abs(i) + abs(j)]}::DOUBLE)" for i in (-1, 0, 1) for j in (-1, 0, 1))
    sql = setting_sql(1, n, ahead=n).add(o.candidates(1, n, 0.01), ("near", f"SELECT * FROM (VALUES {near}) t(i, j, w)"))
    for back in range(h - 1, -1, -1):
        sql = sql.add((f"w{back}", f"SELECT query_id, oid, CAST((cell // {g} + j) * {g} + cell % {g} + i AS BIGINT) AS cell, w FROM (SELECT query_id, oid, t.cell FROM cand JOIN q USING (query_id) JOIN test t USING (oid) WHERE t.step = step_now - {back}), near WHERE cell % {g} + i BETWEEN 0 AND {g - 1} AND cell // {g} + j BETWEEN 0 AND {g - 1}"))
        led = "" if back == h - 1 else f"SELECT query_id, oid, s1 AS cell, f.p * m1.p AS p, NULL::DOUBLE AS w FROM f{back + 1} f JOIN m1 ON cell = s0 UNION ALL "
        sql = sql.add(
            (f"e{back}", f"SELECT query_id, oid, cell, sum(p) AS p, max(w) AS w FROM ({led}SELECT query_id, oid, cell, 0.0::DOUBLE AS p, w FROM w{back}) GROUP BY ALL"),
            (f"f{back}", f"SELECT * FROM (SELECT query_id, oid, cell, CASE WHEN sum(w) OVER o IS NULL THEN p WHEN sum(p * coalesce(w, 0)) OVER o > 0 THEN p * w / sum(p * coalesce(w, 0)) OVER o ELSE w / sum(w) OVER o END AS p FROM e{back} WINDOW o AS (PARTITION BY query_id, oid)) WHERE p > 0"),
        )
    return sql.select(f"SELECT query_id, oid, round(coalesce(prob, 0.0), 9) AS prob FROM cand LEFT JOIN (SELECT query_id, oid, sum(f0.p * r.p) AS prob FROM f0 JOIN rho1_{n} r USING (query_id) WHERE f0.cell = r.s0 GROUP BY ALL) USING (query_id, oid)")


entry("verify_hidden_markov", _hidden_sql())(lambda spark, d: rounded(_verify(spark, d, lambda e: verify.HiddenMarkov(e.model(1), e.grid)), "prob"))


def _knn(spark, d):
    e = Setting(spark, d)
    return rounded(Engine(e.test, e.train, GRID, 1, _model=e.model(1)).predictive_knn(25_000, 25_000, FIRST + 20, 2, 5).select("oid", "distance_m"), "distance_m")


_centre = lambda v: f"({o.bound(v, 32)} + {o.bound(v + ' + 1', 32)}) / 2.0"
entry("predictive_knn", o.sampled().add(
    *o.model(1), ("stay", "SELECT s0, s1, p FROM m1 UNION ALL SELECT DISTINCT s1, s1, 1.0 FROM m1 WHERE s1 NOT IN (SELECT s0 FROM m1)"),
    ("far0", f"SELECT DISTINCT s0, sqrt(({_centre('s0 % 32')} - 25000) ** 2 + ({_centre('s0 // 32')} - 25000) ** 2) AS d FROM stay"),
    *[(f"far{i}", f"SELECT stay.s0, sum(p * d) AS d FROM stay JOIN far{i - 1} f ON s1 = f.s0 GROUP BY ALL") for i in (1, 2)],
).select(f"SELECT oid, round(d, 9) AS distance_m FROM test JOIN far2 ON cell = s0 WHERE step = {FIRST + 20} ORDER BY d, oid LIMIT 5"))(_knn)
entry("n_step_k1", o.sampled().add(*o.model(1), ("two", "SELECT a.s0, b.s1, sum(a.p * b.p) AS p FROM m1 a JOIN m1 b ON a.s1 = b.s0 GROUP BY ALL"), ("three", "SELECT a.s0, b.s1, sum(a.p * b.p) AS p FROM two a JOIN m1 b ON a.s1 = b.s0 GROUP BY ALL")).select("SELECT s0, s1 AS e, round(p, 9) AS p FROM three"))(
    lambda spark, d: rounded(chain.n_step(_M1(spark, d), 1, 3), "p")
)


def _convergence_sql(k: int, n_most: int) -> str:
    c, t = o.st(k), o.st(k, prefix="t")
    sql = o.sampled().add(*o.model(k), ("n1", f"SELECT {o.cols(c)}, {', '.join(f's{i + 1} AS t{i}' for i in range(k))}, p FROM m{k}"))
    for n in range(2, n_most + 2):
        on = " AND ".join(f"a.t{i} = m.s{i}" for i in range(k))
        to = ", ".join([*[f"a.t{i + 1} AS t{i}" for i in range(k - 1)], f"m.s{k} AS t{k - 1}"])
        sql = sql.add((f"n{n}", f"SELECT {o.cols(c, 'a.')}, {to}, sum(a.p * m.p) AS p FROM n{n - 1} a JOIN m{k} m ON {on} GROUP BY ALL"))
    for n in range(1, n_most + 2):
        sql = sql.add((f"e{n}", f"SELECT {o.cols(c)}, t{k - 1} AS e, sum(p) AS p FROM n{n} GROUP BY ALL"))
    one = lambda n: f"SELECT {n} AS n, round(avg(tv), 9) AS mean_tv, round(max(tv), 9) AS max_tv FROM (SELECT {o.cols(c)}, sum(abs(coalesce(a.p, 0) - coalesce(b.p, 0))) / 2 AS tv FROM e{n} a FULL JOIN e{n + 1} b USING ({o.cols(c)}, e) GROUP BY ALL)"
    return sql.select(" UNION ALL ".join(one(n) for n in range(1, n_most + 1)))


for _k in (1, 2):
    entry(f"convergence_k{_k}", _convergence_sql(_k, 3))(lambda spark, d, k=_k: rounded(chain.convergence((_M1, _M2)[k - 1](spark, d), 3, k), "mean_tv", "max_tv"))

# ---- symbol chains, reports, relational operators

_LETTERS = ("sm", r"SELECT doc_id AS oid, i - 1 AS step, CAST(CASE WHEN ch BETWEEN 'a' AND 'z' THEN ascii(ch) - 97 WHEN ch = ' ' THEN 27 WHEN unicode(ch) > 191 THEN 26 ELSE 28 END AS BIGINT) AS cell FROM (SELECT doc_id, unnest(string_split(lower(text), '')) AS ch, generate_subscripts(string_split(lower(text), ''), 1) AS i FROM documents)")
for _k in (2, 3, 4):
    entry(f"letters_chain_k{_k}", o.Sql(_LETTERS).add(*o.model(_k, "sm")).select(f"SELECT {o.cols(o.st(_k + 1))}, cnt, round(p, 9) AS p FROM m{_k}"))(lambda spark, d, k=_k: rounded(chain.learn(chain.letters(tables.table(spark, d, "documents")), k), "p"))
entry("letters_chain", o.Sql(_LETTERS).add(*o.model(1, "sm")).select("SELECT s0, s1, cnt, round(p, 9) AS p FROM m1"))(lambda spark, d: rounded(chain.learn(chain.letters(tables.table(spark, d, "documents")), 1), "p"))
_ROLES = ("sm", "SELECT conv_id AS oid, turn AS step, CAST(CASE role WHEN 'user' THEN 0 WHEN 'assistant' THEN 1 ELSE 2 END AS BIGINT) AS cell FROM conversations")
entry("roles_chain", o.Sql(_ROLES).add(*o.model(2, "sm")).select("SELECT s0, s1, s2, cnt, round(p, 9) AS p FROM m2"))(lambda spark, d: rounded(chain.learn(chain.roles(tables.table(spark, d, "conversations")), 2), "p"))


def _owners(spark, d):
    t = lambda n: tables.table(spark, d, n)
    return metrics.rollup_by_place(Setting(spark, d).candidates(1), t("customer"), t("nation"), t("region"))


entry("owners_rollup", setting_sql(1).add(o.candidates(1, 4, 0.01)).select("SELECT r_name, n_name, count(*) AS candidates FROM cand JOIN customer ON oid = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)"))(_owners)


def _by_owner(spark, d, how):
    t = lambda n: tables.table(spark, d, n)
    return how(Setting(spark, d).candidates(1), t("customer"), t("nation"), t("region"))


_OWNED = "FROM cand JOIN customer ON oid = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_ow = setting_sql(1).add(o.candidates(1, 4, 0.01))
entry("owners_cube", _ow.select(f"SELECT r_name, c_mktsegment, CAST(grouping(r_name, c_mktsegment) AS BIGINT) AS level, count(*) AS candidates {_OWNED} GROUP BY CUBE (r_name, c_mktsegment)"))(lambda spark, d: _by_owner(spark, d, metrics.cube_by_owner))
entry("owners_sets", _ow.select(f"SELECT query_id, r_name, count(*) AS candidates {_OWNED} GROUP BY GROUPING SETS ((query_id), (r_name), ())"))(lambda spark, d: _by_owner(spark, d, metrics.sets_by_owner))
entry("owners_named", _ow.select("SELECT query_id, oid, c_name, c_mktsegment FROM cand LEFT JOIN customer ON oid = c_custkey"))(lambda spark, d: relational.with_owner(Setting(spark, d).candidates(1), tables.table(spark, d, "customer")).select("query_id", "oid", "c_name", "c_mktsegment"))


def _returning(spark, d):
    e = Setting(spark, d)
    present = e.test.join(e.queries.select("query_id", F.col("step_now").alias("step")), "step").select("query_id", "oid", "x")
    often = e.test.groupBy("oid", "cell").agg(F.count("*").alias("n")).where("n >= 20").select("oid").distinct()
    return relational.returning(present, q.truth(e.test, e.queries), often)


entry("subqueries_returning", setting_sql().select("SELECT p.query_id, p.oid FROM present p WHERE (EXISTS (SELECT 1 FROM truth t WHERE t.query_id = p.query_id AND t.oid = p.oid) OR p.oid IN (SELECT oid FROM test GROUP BY oid, cell HAVING count(*) >= 20)) AND p.x >= (SELECT avg(x) FROM present)"))(_returning)


def _popular(spark, d):
    """The candidate paths of one query from the cache of popular queries."""
    from .lineage import shared_path

    e = Setting(spark, d)
    r = e.queries.where("query_id = 4").first()
    region, cache = (r.x_lo, r.y_lo, r.x_hi, r.y_hi), prune.PopularCache(shared_path(spark, "popular"))
    cache.put(prune.candidate_paths(e.rho(2), 0.01).where("query_id = 4"), region, AHEAD, 2, 0.01, "v1")
    if cache.get(spark, region, AHEAD + 1, 2, 0.01, "v1") is not None:
        raise AssertionError("another horizon has another key")
    return rounded(cache.get(spark, region, AHEAD, 2, 0.01, "v1").select("s0", "s1", "p"), "p")


entry("popular_paths", setting_sql(2).select("SELECT s0, s1, round(p, 9) AS p FROM rho2_4 WHERE query_id = 4 AND p > 0.01"))(_popular)
entry("objects_in_circle", o.sampled().select(f"SELECT oid, step FROM sm WHERE step BETWEEN {FIRST} AND {FIRST + 9} AND (x - 25000) ** 2 + (y - 25000) ** 2 <= 81000000 AND x >= 20000 AND x < 30000 AND y >= 20000 AND y < 30000"))(
    lambda spark, d: workloads.samples(spark, d).where(relational.at_time(FIRST, FIRST + 9) & relational.in_circle(25_000, 25_000, 9_000) & relational.in_box(20_000, 20_000, 30_000, 30_000)).select("oid", "step")
)
entry("sampled_objects", o.sampled().select("SELECT oid, step, cell FROM sm WHERE ('0x' || substr(md5(CAST(oid AS VARCHAR)), 1, 8))::BIGINT < 429496729"))(lambda spark, d: relational.sample_objects(workloads.samples(spark, d), 0.1).select("oid", "step", "cell"))


def _overlap(spark, d):
    e = Setting(spark, d)
    return metrics.overlap(e.candidates(1), baseline.travel_time(e.test, e.queries, baseline.travel_times(e.train, LAG), e.grid))


_ov = setting_sql(1).add(o.candidates(1, 4, 0.01), *o.travel_time(LAG))
entry("pruner_overlap", _ov.select("SELECT (SELECT count(*) FROM (SELECT * FROM cand INTERSECT SELECT * FROM cand_travel_time)) AS both, (SELECT count(*) FROM (SELECT * FROM cand EXCEPT ALL SELECT * FROM cand_travel_time)) AS only_a, (SELECT count(*) FROM (SELECT * FROM cand_travel_time EXCEPT ALL SELECT * FROM cand)) AS only_b"))(_overlap)
entry("missed_objects", setting_sql(2).add(o.candidates(2, 4, 0.01)).select("SELECT query_id, oid FROM truth ANTI JOIN cand USING (query_id, oid)"))(lambda spark, d: (lambda e: metrics.missed(q.truth(e.test, e.queries), e.candidates(2)))(Setting(spark, d)))


def _asof(spark, d):
    rec = motion.carrier(spark, d, "A")
    probes = rec.select("oid").distinct().withColumn("us", F.lit((FIRST + 20) * A6).cast("long"))
    return relational.asof(probes, rec)


entry("asof_position", o.records("A").select(f"SELECT oid, {(FIRST + 20) * A6} AS us, arg_max(x, us) FILTER (us <= {(FIRST + 20) * A6}) AS x, arg_max(y, us) FILTER (us <= {(FIRST + 20) * A6}) AS y FROM rec GROUP BY oid"))(_asof)
entry("interval_pairs", o.records("A").select(f"SELECT a.oid, a.us, b.us AS us_r FROM rec a JOIN rec b ON a.oid = b.oid AND b.us > a.us AND b.us <= a.us + {6 * o.HOUR}"))(lambda spark, d: (lambda r: relational.interval_join(r, r, 6 * motion.HOUR))(motion.carrier(spark, d, "A")))
entry("range_now", setting_sql().select("SELECT query_id, oid FROM present WHERE x >= x_lo AND x < x_hi AND y >= y_lo AND y < y_hi"))(lambda spark, d: (lambda e: q.range_now(e.test, e.queries))(Setting(spark, d)))


def _points(spark, d):
    windows = q.anywhere(spark, 200, 10_000, FIRST, SPREAD, AHEAD)
    return relational.grid_range_join(relational.points(tables.table(spark, d, "embeddings")), windows, GRID)


_axis = lambda i: f"greatest(0, least(49999, CAST(floor((embedding[{i}]::DOUBLE + 4) * 6250.0) AS BIGINT)))"
entry("points_in_windows", f"SELECT query_id, oid FROM (SELECT vec_id AS oid, {_axis(1)} AS x, {_axis(2)} AS y FROM embeddings) JOIN (SELECT i AS query_id, (i * 7919 + 1237) % 40000 AS x_lo, (i * 104729 + 4391) % 40000 AS y_lo FROM range(200) t(i)) ON x >= x_lo AND x < x_lo + 10000 AND y >= y_lo AND y < y_lo + 10000")(_points)
entry("hottest_cells", o.sampled().select("SELECT cell, count(*) AS n FROM sm GROUP BY cell ORDER BY n DESC, cell LIMIT 10"))(lambda spark, d: relational.hottest(workloads.samples(spark, d), 10))


def _top(spark, d):
    e = Setting(spark, d)
    scored = prune.at_present(e.test, e.queries, 1).join(e.rho(1), ["query_id", "s0"]).select("query_id", "oid", F.round("p", 9).alias("prob"))
    return relational.top_per_query(scored, 3)


entry("top_objects", setting_sql(1).select("SELECT query_id, oid, prob, rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY prob DESC, oid) AS rank FROM (SELECT query_id, oid, round(p, 9) AS prob FROM b1 JOIN rho1_4 USING (query_id, s0))) WHERE rank <= 3"))(_top)


def _wide(spark, d):
    e = Setting(spark, d)
    a = e.score(e.candidates(1)).withColumn("pruner", F.lit("markov"))
    b = e.score(baseline.max_speed(e.test, e.queries, e.train)).withColumn("pruner", F.lit("max_speed"))
    return rounded(metrics.wide(a.unionByName(b), "query_id"), "markov", "max_speed")


_wd = setting_sql(1).add(o.candidates(1, 4, 0.01), *o.max_speed())
entry("pruners_wide", _wd.select(f"SELECT query_id, round(a.selectivity, 9) AS markov, round(b.selectivity, 9) AS max_speed FROM ({o.score('cand')}) a JOIN ({o.score('cand_max_speed')}) b USING (query_id)"))(_wide)


def _long(spark, d):
    w = _wide(spark, d)
    return metrics.narrow(w, "query_id", ["markov", "max_speed"])


entry("pruners_long", _wd.select(f"SELECT query_id, 'markov' AS pruner, round(selectivity, 9) AS selectivity FROM ({o.score('cand')}) UNION ALL SELECT query_id, 'max_speed', round(selectivity, 9) FROM ({o.score('cand_max_speed')})"))(_long)


def _summary(spark, d):
    e = Setting(spark, d)
    return rounded(metrics.summary(e.score(e.candidates(2))), "selectivity", "precision", "recall", "micro_precision", "micro_recall")


entry("metrics_summary", _mm.select(f"SELECT round(avg(selectivity), 9) AS selectivity, round(avg(precision), 9) AS precision, round(avg(recall), 9) AS recall, round(sum(hits) / nullif(sum(candidates), 0), 9) AS micro_precision, round(sum(hits) / nullif(sum(truth), 0), 9) AS micro_recall, count(*) FILTER (recall IS NULL) AS without_truth FROM ({o.score('cand')})"))(_summary)


def _answers(spark, d):
    e = Setting(spark, d)
    return Engine(e.test, e.train, GRID, 1).predictive_range(e.queries, verify.LinearMotion()).select("query_id", "oid")


entry("predictive_range", _vs.select(f"SELECT query_id, oid FROM (SELECT query_id, oid, {_inside} FROM (SELECT query_id, oid, x0 + n * (x0 - x1) AS px, y0 + n * (y0 - y1) AS py, x_lo, x_hi, y_lo, y_hi FROM cand JOIN q USING (query_id) JOIN p0 USING (query_id, oid) JOIN p1 USING (query_id, oid))) WHERE prob >= 0.5"))(_answers)


# ---- streams over the events table, run to the end of what has arrived


def _arrived(spark, d):
    from .lineage import shared_path
    from .streaming import standing

    path = shared_path(spark, "arrivals")
    standing.slices(tables.table(spark, d, "events"), path, 4)
    return standing.source(spark, path)


_CLOSED = "epoch_us((SELECT max(ts) FROM events)) - 43200000000"


@entry("stream_phase_counts", f"SELECT phase_us, event_type, n FROM (SELECT epoch_us(ts) // {A6} * {A6} AS phase_us, event_type, count(*) AS n FROM events GROUP BY ALL) WHERE phase_us + {A6} <= {_CLOSED}")
def _stream_phases(spark, d):
    from .streaming import standing

    return standing.run_to_end(standing.phase_counts(standing.deduplicated(_arrived(spark, d))), "phase_us bigint, event_type string, n bigint")


@entry("stream_store", o.resampled("A", A6).select(f"SELECT oid, step, x, y FROM places WHERE step * {A6} < (SELECT max(us) FROM rec r WHERE r.oid = places.oid AND us <= {_CLOSED} // 1000 * 1000)"))
def _stream_store(spark, d):
    from .streaming import standing

    return standing.run_to_end(standing.store(_arrived(spark, d), A6), standing.SAMPLES)


def _samples_arrive(spark, samples):
    from .lineage import shared_path
    from .streaming import standing

    return standing.arriving(samples, shared_path(spark, "arrivals"), A6)


@entry("stream_cell_counts", o.sampled().select(f"SELECT step * {A6} AS phase_us, cell, count(*) AS n FROM sm WHERE (step + 1) * {A6} <= (SELECT max(step) FROM sm) * {A6} - 43200000000 GROUP BY ALL"))
def _stream_cells(spark, d):
    from .streaming import standing

    return standing.run_to_end(standing.objects_by_cell(_samples_arrive(spark, workloads.samples(spark, d).drop("x", "y"))), "phase_us bigint, cell bigint, n bigint")


# a week's events come after those of the following weeks: too late for the phases, which stay as they were given out
_PART = "least(3, (epoch_us(ts) // 1000000 - a) * 4 // greatest(1, b - a + 1))"


@entry("stream_late_slice", f"SELECT phase_us, event_type, n FROM (SELECT epoch_us(ts) // {A6} * {A6} AS phase_us, event_type, count(*) AS n FROM events, (SELECT min(epoch_us(ts)) // 1000000 AS a, max(epoch_us(ts)) // 1000000 AS b FROM events) WHERE {_PART} <> 1 GROUP BY ALL) WHERE phase_us + {A6} <= {_CLOSED}")
def _stream_late(spark, d):
    from .lineage import shared_path
    from .streaming import standing

    path = shared_path(spark, "arrivals")
    standing.slices(tables.table(spark, d, "events"), path, 4, [0, 2, 3, 1])
    return standing.run_to_end(standing.phase_counts(standing.source(spark, path)), "phase_us bigint, event_type string, n bigint")


@entry("stream_trips", f"SELECT user_id, min(us) AS from_us, max(us) + {48 * o.HOUR} AS to_us, count(*) AS n FROM (SELECT user_id, us, sum(new) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS trip FROM (SELECT user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) >= {48 * o.HOUR} THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, trip HAVING max(us) + {48 * o.HOUR} <= {_CLOSED}")
def _stream_trips(spark, d):
    from .streaming import standing

    return standing.run_to_end(standing.trips(_arrived(spark, d)), "user_id bigint, from_us bigint, to_us bigint, n bigint")


_STORED = f"SELECT oid, step, x, y FROM places WHERE step * {A6} < (SELECT max(us) FROM rec r WHERE r.oid = places.oid AND us <= {_CLOSED} // 1000 * 1000)"


@entry("stream_speeds", o.resampled("A", A6).add(
    ("stored", _STORED), ("legs", "SELECT step, x, y, CAST((lead(x) OVER w - x) ** 2 + (lead(y) OVER w - y) ** 2 AS BIGINT) AS v2, lead(step) OVER w AS nx FROM stored WINDOW w AS (PARTITION BY oid ORDER BY step)")
).select(f"SELECT (step - i) * {A6} AS from_us, CAST(least(31, y * 32 // 50000) * 32 + least(31, x * 32 // 50000) AS BIGINT) AS cell, max(v2) AS v2 FROM legs, range(4) t(i) WHERE nx = step + 1 GROUP BY ALL"))
def _stream_speeds(spark, d):
    from .lineage import shared_path
    from .streaming import standing

    out = shared_path(spark, "legs")
    standing.store(_arrived(spark, d), A6, legs=True).writeStream.format("parquet").option("checkpointLocation", f"{out}/state").option("path", f"{out}/rows").trigger(availableNow=True).start().awaitTermination()
    legs = spark.readStream.schema(standing.LEGS).parquet(f"{out}/rows")
    return standing.updates(standing.speed_histogram(legs, GRID), "from_us bigint, cell bigint, v2 bigint").groupBy("from_us", "cell").agg(F.max("v2").alias("v2"))


@entry("stream_paths_k3", o.sampled().select(o.grams(3)))
def _stream_paths(spark, d):
    from .streaming import standing

    return standing.run_to_end(standing.paths(_samples_arrive(spark, workloads.samples(spark, d)), 3, 8, A6), "oid bigint, step bigint, s0 bigint, s1 bigint, s2 bigint")


@entry("stream_learn", o.sampled().add(*o.model(2, "sm")).select("SELECT s0, s1, s2, cnt, round(p, 9) AS p FROM m2"))
def _stream_learn(spark, d):
    from .lineage import shared_path
    from .streaming import standing

    out = shared_path(spark, "counts")
    standing.learn_incrementally(_samples_arrive(spark, workloads.samples(spark, d)), 2, GRID, out).awaitTermination()
    return rounded(standing.learnt(spark, out, 2), "p")


@entry("stream_standing", _cand2)
def _stream_standing(spark, d):
    from .lineage import shared_path
    from .streaming import standing

    e, out = Setting(spark, d), shared_path(spark, "alerts")
    standing.standing(_samples_arrive(spark, e.test), e.queries, cut(prune.candidate_paths(e.rho(2), 0.01), "paths"), GRID, 2, out).awaitTermination()
    return spark.read.schema("query_id bigint, oid bigint, batch bigint").parquet(out).select("query_id", "oid")


@entry("stream_hits", setting_sql(2).add(o.candidates(2, 4, 0.01)).select("SELECT query_id, oid FROM cand JOIN truth USING (query_id, oid)"))
def _stream_hits(spark, d):
    from .lineage import shared_path
    from .streaming import standing

    e, path = Setting(spark, d), shared_path(spark, "predictions")
    at = lambda c: F.timestamp_micros(F.col(c) * A6)
    told = e.candidates(2).join(e.queries, "query_id").select("query_id", "oid", at("step_now").alias("at"), at("step_target").alias("due"), "x_lo", "y_lo", "x_hi", "y_hi")
    told.write.parquet(path)
    predictions = spark.readStream.schema(told.schema).parquet(path).withWatermark("at", "1 hour")
    seen = _samples_arrive(spark, e.test).select("oid", F.col("ts").alias("seen_at"), "x", "y").withWatermark("seen_at", "1 hour")
    met = standing.hits(predictions, seen, f"{AHEAD * 6} hours").where("due = seen_at and x >= x_lo and x < x_hi and y >= y_lo and y < y_hi")
    return standing.run_to_end(met.select("query_id", F.col("p.oid").alias("oid")), "query_id bigint, oid bigint")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = Setting(spark, sf_dir)
    return scores_rounded(e.score(e.candidates(1)))


def queries() -> dict:
    return dict(_q)


def oracle_sql() -> dict[str, str]:
    return dict(_o)
