"""The experiment workloads over the given tables. Each returns one row a setting (or a setting and query)."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import curves
from ..functions.space import GridSpec, assign_cell
from ..lineage import cut
from ..operators import baseline, diagonals, metrics, prune
from ..operators import query as q
from ..operators.chain import count_grams, learn, s
from ..sources import motion
from .engine import Engine

#: Step length, first usable step, how far presents are spread, by carrier. Steps count from 1970 in units of delta.
DELTA = {"A": 6 * motion.HOUR, "B": 60 * motion.DAY, "C": 2 * motion.DAY}
EPS = [1e-6, 1e-5, 1e-4, 1e-3, 1e-2, 0.1, 0.2, 0.3, 0.4, 0.5]


def samples(spark: SparkSession, sf_dir: str, carrier: str = "A", delta_us: int | None = None, grid: GridSpec = GridSpec()) -> DataFrame:
    return assign_cell(motion.resample(motion.carrier(spark, sf_dir, carrier), delta_us or DELTA[carrier]), grid)


def split(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Training objects (four fifths) and test objects."""
    return df.where(F.pmod("oid", F.lit(5)) < 4), df.where(F.pmod("oid", F.lit(5)) == 4)


def first_step(carrier: str, delta_us: int) -> int:
    """A step by which objects of the carrier are under way."""
    start = {"A": 1_704_067_200, "B": 788_918_400, "C": 788_918_400}[carrier] * 1_000_000
    return start // delta_us + (10 * motion.DAY // delta_us if carrier == "A" else 600 * motion.DAY // delta_us)


def batch(test: DataFrame, carrier: str, delta_us: int, ahead: int, n: int = 8, window_m: int = 6_250, spread: int | None = None) -> DataFrame:
    """Half of the queries anywhere, half around places that will be visited."""
    first = first_step(carrier, delta_us)
    spread = spread or max(1, (15 * motion.DAY if carrier == "A" else 600 * motion.DAY) // delta_us)
    return q.anywhere(test.sparkSession, n // 2, window_m, first, spread, ahead).unionByName(q.centred(test, n - n // 2, window_m, first, spread, ahead, n // 2))


def _report(scores: DataFrame, **tags) -> DataFrame:
    return scores.select(*[F.lit(v).alias(k) for k, v in tags.items()], "*")


def occupancy(spark, sf_dir, carrier="A", grids=(16, 32, 64), orders=(1, 2, 3), curves_=("raster", "morton", "hilbert")) -> DataFrame:
    """(grid, k, curve, nnz, diagonals, element_occupancy, diagonal_occupancy): occupied elements and diagonals by grid,
    order and curve. Curves renumber cells, so distinct paths are counted once a grid and order, for all curves."""
    places = cut(motion.resample(motion.carrier(spark, sf_dir, carrier), DELTA[carrier]), "samples")
    out = []
    for g in grids:
        placed = assign_cell(places, GridSpec(g))
        for k in orders:
            paths = cut(count_grams(placed, k), "paths")
            for curve in curves_:
                number = lambda c: curves.cell_id(curve, *curves.col_row("raster", F.col(c), g), g)  # noqa: B023, E731
                renamed = paths.select(*[number(c).alias(c) for c in s(k + 1)])
                out.append(_report(diagonals.occupancy(renamed, k + 1, g * g), grid=g, k=k, curve=curve))
    return reduce(DataFrame.unionByName, out)


def state_sizes(given: tuple[DataFrame, DataFrame], k: int, n: int) -> DataFrame:
    """(step, contexts, mass) of the backward recurrence of (model, vectors): how many contexts hold how much after each
    product."""
    model, vectors = given
    out = []
    for i in range(1, n + 1):
        rho = prune.backward(model, k, vectors, i)
        out.append(rho.agg(F.lit(i).alias("step"), F.count("*").alias("contexts"), F.round(F.coalesce(F.sum("p"), F.lit(0.0)), 6).alias("mass")))
    return reduce(DataFrame.unionByName, out)


def pruning(spark, sf_dir, carrier="A", ks=(2,), grids=(32,), deltas=None, epss=(0.01,), ahead=4, horizon_us=None, n_queries=8, window_m=6_250) -> DataFrame:
    """Scores of the Markov pruner by order, grid, interval and sensitivity; the recurrence runs once for all
    sensitivities. With horizon_us the number of steps follows the interval."""
    out = []
    for delta in deltas or [DELTA[carrier]]:
        steps = ahead if horizon_us is None else horizon_us // delta
        for g in grids:
            grid = GridSpec(g)
            sm = cut(samples(spark, sf_dir, carrier, delta, grid), "samples")
            train, test = split(sm)
            queries = cut(batch(test, carrier, delta, steps, n_queries, window_m), "queries")
            truth = cut(q.truth(test, queries), "truth")
            counts = cut(metrics.totals(truth, q.population(test, queries), queries), "totals")
            for k in ks:
                model = cut(learn(train, k), "model")  # each product reads it
                rho = cut(prune.backward(model, k, q.region_cells(queries, grid), steps), "state")
                base = prune.at_present(test, queries, k).join(rho, ["query_id", *[f"s{i}" for i in range(k)]])
                for eps in epss:
                    found = base.where(F.col("p") > eps).select("query_id", "oid")
                    out.append(_report(metrics.score_distinct(found, truth, counts), k=k, grid=g, delta_us=delta, eps=float(eps)))
    return reduce(DataFrame.unionByName, out)


def sweep(test: DataFrame, carrier: str, settings: list[tuple[int, int]], n_queries: int, spread: int | None = None) -> DataFrame:
    """One batch of the queries of many settings (steps ahead, window length), numbered by setting."""
    each = [batch(test, carrier, DELTA[carrier], n, n_queries, w, spread).withColumns({"query_id": F.col("query_id") + 1000 * i, "window_m": F.lit(w)}) for i, (n, w) in enumerate(settings)]
    return reduce(DataFrame.unionByName, each)


def compare(spark, sf_dir, carrier="A", horizons=(2, 4, 10), windows=(6_250,), k=1, g=32, eps=0.01, n_queries=8, pruners=("max_speed", "velocity", "travel_time", "markov"), spread=None) -> DataFrame:
    """Scores of the pruners by horizon and window length. The queries of all settings are one batch: the chain, the
    travel times and each product are shared by all of them."""
    grid, delta = GridSpec(g), DELTA[carrier]
    sm = cut(samples(spark, sf_dir, carrier, delta, grid), "samples")
    train, test = split(sm)
    settings = [(n, w) for n in horizons for w in windows]
    if n_queries > 1000:
        raise ValueError("at most 1000 queries a setting")
    told = cut(sweep(test, carrier, settings, n_queries, spread), "queries")
    queries = told.drop("window_m")
    engine = Engine(test, train, grid, k, eps, max_lag=max(12, *horizons))
    truth = cut(q.truth(test, queries), "truth")
    counts = cut(metrics.totals(truth, q.population(test, queries), queries), "totals")
    out = [_report(metrics.score_distinct(engine.candidates(queries, p), truth, counts), pruner=p) for p in pruners]
    of = told.select("query_id", (F.col("step_target") - F.col("step_now")).cast("int").alias("n"), "window_m")
    return reduce(DataFrame.unionByName, out).join(of, "query_id").select("pruner", "n", "window_m", *[c for c in out[0].columns if c != "pruner"])


def timed(df: DataFrame) -> float:
    """Seconds to compute all rows of df and write them nowhere."""
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def generation_space(spark, sf_dir, carrier="A", ks=(1, 2, 3, 4), grids=(32,), deltas=None) -> DataFrame:
    """(grid, k, delta_us, layout, nnz, diagonals, bytes, operations): what each layout of the chain takes."""
    out = []
    for delta in deltas or [DELTA[carrier]]:
        for g in grids:
            train, _ = split(cut(samples(spark, sf_dir, carrier, delta, GridSpec(g)), "samples"))
            for k in ks:
                counted = _report(diagonals.occupancy(learn(train, k), k + 1, g * g).select("nnz", "diagonals"), grid=g, k=k, delta_us=delta)
                out.append(diagonals.space(counted, k + 1, g * g))
    return reduce(DataFrame.unionByName, out)


def generation_cost(spark, sf_dir, carrier="A", ks=(1, 2, 3), grids=(32,), deltas=None, layouts=("rows", "sparse_diagonals", "sparse_tiles", "dense_diagonals", "ordinary"), ahead=4) -> DataFrame:
    """(grid, k, delta_us, layout, seconds, bytes, nnz, diagonals): time of generating candidate paths and space of the
    tensor by layout. Layouts that cannot hold the tensor have null seconds and the bytes they would take."""
    rows = []
    for delta in deltas or [DELTA[carrier]]:
        for g in grids:
            grid = GridSpec(g)
            train, test = split(cut(samples(spark, sf_dir, carrier, delta, grid), "samples"))
            queries = cut(batch(test, carrier, delta, ahead), "queries")
            vector = cut(q.region_cells(queries, grid), "vector")
            for k in ks:
                model = cut(learn(train, k), "model")
                nnz, diags = diagonals.occupancy(model, k + 1, grid.states).select("nnz", "diagonals").first()
                cost = diagonals.Cost(grid.states, k + 1, nnz, diags)
                for layout in layouts:
                    seconds = None
                    if layout in ("rows", "sparse_diagonals", "sparse_tiles"):
                        seconds = timed(prune.candidate_paths(prune.backward(model, k, vector, ahead, layout, grid.states), 0.01))
                    elif layout == "dense_diagonals" and cost.bytes(layout) <= diagonals.ORDINARY_BYTES:
                        seconds = timed(prune.candidate_paths(prune.backward(model, k, vector, ahead, layout, grid.states), 0.01))
                    elif layout == "ordinary" and cost.bytes(layout) <= diagonals.ORDINARY_BYTES:
                        t = time.perf_counter()
                        one = vector.where("query_id = 0").select(F.col("cell").alias("s0"), "p")
                        for i in range(ahead):
                            one = diagonals.multiply_ordinary(model, one, k + 1, 1 if i == 0 else k, grid.states)
                        seconds = time.perf_counter() - t
                    rows.append((g, k, delta, layout, seconds, cost.bytes("sparse_diagonals" if layout in ("rows", "sparse_tiles") else layout), nnz, diags))
    return spark.createDataFrame(rows, "grid int, k int, delta_us bigint, layout string, seconds double, bytes double, nnz bigint, diagonals bigint")


def response(spark, sf_dir, carrier="A", horizons=(2, 4, 6), k=1, g=32, eps=0.01, pruners=("max_speed", "velocity", "travel_time", "markov", "none"), spread=None) -> DataFrame:
    """(pruner, n, selectivity, candidates, prune_s, verify_s): response times with the hidden Markov verifier. What is
    learnt (the chain, the travel times) is learnt beforehand."""
    from ..operators.verify import HiddenMarkov

    grid, delta = GridSpec(g), DELTA[carrier]
    train, test = split(cut(samples(spark, sf_dir, carrier, delta, grid), "samples"))
    model = cut(learn(train, k), "model")
    first = model if k == 1 else cut(learn(train, 1), "model")
    engine = Engine(test, train, grid, k, eps, max_lag=max(12, *horizons), layout="sparse_diagonals", _model=model)
    engine.times  # noqa: B018  learnt here, not in the first answer
    rows = []
    for n in horizons:
        queries = cut(batch(test, carrier, delta, n, spread=spread), "queries")
        objects = q.population(test, queries).count()
        for p in pruners:
            t = time.perf_counter()
            found = cut(engine.candidates(queries, p), "candidates")
            prune_s = time.perf_counter() - t
            verify_s = timed(HiddenMarkov(first, grid, layout="sparse_diagonals").apply(test, found, queries))
            many = found.count()
            rows.append((p, n, many / max(objects, 1), many, prune_s, verify_s))
    return spark.createDataFrame(rows, "pruner string, n int, selectivity double, candidates bigint, prune_s double, verify_s double")


def batching(spark, sf_dir, sizes=(1, 10, 50), carrier="A", k=1, g=32, ahead=4) -> DataFrame:
    """(queries, together_s, each_s): one recurrence for a batch against the mean of single queries times their number."""
    grid = GridSpec(g)
    train, test = split(cut(samples(spark, sf_dir, carrier, None, grid), "samples"))
    model = cut(learn(train, k), "model")
    rows = []
    single = None
    for n in sizes:
        vector = cut(q.region_cells(q.anywhere(spark, n, 6_250, first_step(carrier, DELTA[carrier]), 40, ahead), grid), "vector")
        t = timed(prune.backward(model, k, vector, ahead))
        single = t if single is None else single
        rows.append((n, t, single * n))
    return spark.createDataFrame(rows, "queries int, together_s double, each_s double")
