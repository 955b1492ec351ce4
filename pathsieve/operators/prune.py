"""Pruning: the backward recurrence, candidate paths, the path trie, candidates, masks, cached popular queries."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import GridSpec
from ..lineage import cut
from . import query as q
from .chain import s
from .diagonals import choose_layout, multiply_dense_diagonals, multiply_rows, multiply_sparse_diagonals, occupancy

#: Products after which a long recurrence is written out.
EVERY = 8
#: Elements up to which a chain is brought to the tasks whole, as compressed diagonals (40 bytes each at order 3).
IN_MEMORY = 2_000_000
#: Queries whose states a task holds at a time.
TOGETHER = 16

LAYOUTS = ("rows", "sparse_diagonals", "sparse_tiles", "dense_diagonals", "auto")


def backward(model: DataFrame, k: int, vectors: DataFrame, ahead: DataFrame | int, layout: str = "rows", states: int | None = None, floor: float = 0.0) -> DataFrame:
    """(query_id, s0..s{k-1}, p): the probability that each context ends in the query's cells after its steps.

    vectors: (query_id, cell, p). ahead: steps for all queries, or (query_id, n). All queries share each product; one
    that is done leaves. With n = 0 the context's last state is looked up in the vector itself (contexts of the model).
    floor > 0 drops smaller probabilities after each product: approximate, off by at most floor a step.

    layout: rows joins and sums coordinates. sparse_diagonals brings a chain of at most IN_MEMORY elements to the tasks
    as compressed diagonals, each task then runs the whole recurrence for some queries; a larger chain takes
    sparse_tiles, whose packed diagonals are joined and shuffled like rows. dense_diagonals multiplies whole diagonals.
    auto chooses by the chain's occupancy.
    """
    m = k + 1
    model = model.select(*s(m), "p")
    if layout not in LAYOUTS:
        raise ValueError(layout)
    if layout == "auto":
        nnz, diagonals = occupancy(model, m, max(states or 2, 2)).select("nnz", "diagonals").first()
        layout = choose_layout(nnz, diagonals, states or nnz)
    if layout == "sparse_diagonals":
        found = _in_memory(model, k, vectors, ahead, floor)
        if found is not None:
            return found
        layout = "sparse_tiles"
    first = vectors.select("query_id", F.col("cell").alias("s0"), "p")

    def times(left: DataFrame, l: int) -> DataFrame:
        if layout == "rows":
            return multiply_rows(model, left, m, l)
        if layout == "sparse_tiles":
            return multiply_sparse_diagonals(model, left, m, l)
        return multiply_dense_diagonals(model, left, m, l, states)

    per = None if isinstance(ahead, int) else ahead
    # a list of distinct step numbers, not of queries
    steps = [ahead] if per is None else sorted(r[0] for r in per.select("n").distinct().collect())
    if steps and steps[0] < 0:
        raise ValueError("a prediction time lies in the past")
    done = []
    if steps and steps[0] == 0:
        ends = model.select(*s(k)).distinct()
        zero = first if per is None else first.join(per.where("n = 0"), "query_id", "left_semi")
        done.append(ends.join(zero.select("query_id", F.col("s0").alias("_c"), "p"), F.col(f"s{k - 1}") == F.col("_c")).select("query_id", *s(k), "p"))
    now, l = first if per is None else first.join(per.where("n > 0"), "query_id", "left_semi"), 1
    for i in range(1, (steps[-1] if steps else 0) + 1):
        now, l = times(now, l), k
        if floor > 0:
            now = now.where(F.col("p") > floor)
        if i % EVERY == 0 and i < steps[-1]:
            now = cut(now, "state")
        if i in steps:
            if per is None:
                done.append(now)
            else:
                done.append(now.join(per.where(F.col("n") == i), "query_id", "left_semi"))
                now = now.join(per.where(F.col("n") > i), "query_id", "left_semi")
    if not done:
        return first.limit(0).select("query_id", *[F.lit(0).cast("long").alias(c) for c in s(k)], "p")
    return reduce(DataFrame.unionByName, done)


def _in_memory(model: DataFrame, k: int, vectors: DataFrame, ahead: DataFrame | int, floor: float) -> DataFrame | None:
    """The recurrence on compressed diagonals, whole in each task; None where the chain has over IN_MEMORY elements."""
    import pyarrow as pa

    from .compressed import Chain

    held = model.limit(IN_MEMORY + 1).toArrow()
    if held.num_rows > IN_MEMORY:
        return None
    sent = model.sparkSession.sparkContext.broadcast((np.stack([held.column(c).to_numpy() for c in s(k + 1)], axis=1), held.column("p").to_numpy()))
    # a vector has at most the grid's cells
    wanted = vectors.groupBy("query_id").agg(F.collect_list("cell").alias("cells"), F.collect_list("p").alias("ps"))
    wanted = wanted.withColumn("n", F.lit(ahead)) if isinstance(ahead, int) else wanted.join(ahead.select("query_id", "n"), "query_id")
    wanted = wanted.select("query_id", F.when(F.col("n") < 0, F.raise_error(F.lit("a prediction time lies in the past"))).otherwise(F.col("n")).cast("int").alias("n"), "cells", "ps")

    def settle(chain, ids, ns, cells, ps):
        which = np.repeat(np.arange(len(ids)), [len(x) for x in cells])
        state, p = (np.concatenate([np.asarray(y, t) for y in x]) for x, t in ((cells, np.int64), (ps, np.float64)))
        for i in np.nonzero(ns == 0)[0]:
            # contexts that now are in the region; a vector names a cell once
            mine = which == i
            at, value = chain.contexts[:, -1], dict(zip(state[mine].tolist(), p[mine].tolist(), strict=True))
            hit = np.nonzero(np.isin(at, state[mine]))[0]
            yield np.full(len(hit), ids[i]), chain.contexts[hit], np.array([value[x] for x in at[hit].tolist()])
        go = ns[which] > 0
        now = None
        for step in range(1, int(ns.max()) + 1):
            now = chain.from_vector(which[go], state[go], p[go]) if now is None else chain.step(now)
            if floor > 0:
                now = now.above(floor)
            done = ns[now.query] == step
            out = now.only(done)
            yield ids[out.query], out.coords(), out.val
            now = now.only(~done)

    def run(batches):
        chain = None
        for b in batches:
            chain = chain or Chain(*sent.value)
            for a in range(0, b.num_rows, TOGETHER):
                ids, ns, cells, ps = (c.to_pylist() for c in b.slice(a, TOGETHER).columns)
                for who, coords, p in settle(chain, np.array(ids, np.int64), np.array(ns), cells, ps):
                    yield pa.RecordBatch.from_arrays([pa.array(who), *[pa.array(np.ascontiguousarray(coords[:, i])) for i in range(k)], pa.array(p)], ["query_id", *s(k), "p"])

    return wanted.mapInArrow(run, ", ".join(["query_id bigint", *[f"{c} bigint" for c in s(k)], "p double"]))


def shared_regions(queries: DataFrame) -> DataFrame:
    """(query_id, region_id, n): queries with equal region and horizon get one number, so they are computed once."""
    n = (F.col("step_target") - F.col("step_now")).alias("n")
    key = ["x_lo", "y_lo", "x_hi", "y_hi"]
    with_n = queries.select("query_id", *key, n)
    first = with_n.groupBy(*key, "n").agg(F.min("query_id").alias("region_id"))
    return with_n.join(first, [*key, "n"]).select("query_id", "region_id", "n")


def candidate_paths(rho: DataFrame, eps: float) -> DataFrame:
    """Contexts above the sensitivity, strictly; 0 keeps all non-zero ones."""
    if not 0 <= eps < 1:
        raise ValueError("the sensitivity must lie in [0, 1)")
    return rho.where(F.col("p") > eps)


def generate(model: DataFrame, k: int, queries: DataFrame, grid: GridSpec, eps: float, layout: str = "rows") -> DataFrame:
    """Candidate paths of a batch of queries: vectors, backward products, threshold."""
    same = shared_regions(queries)
    one = queries.join(same.where("query_id = region_id").select("query_id"), "query_id", "left_semi")
    ahead = one.select("query_id", (F.col("step_target") - F.col("step_now")).alias("n"))
    found = candidate_paths(backward(model, k, q.region_cells(one, grid), ahead, layout, grid.states), eps)
    return found.withColumnRenamed("query_id", "region_id").join(same.select("query_id", "region_id"), "region_id").select("query_id", *s(k), "p")


def trie_levels(paths: DataFrame, k: int) -> DataFrame:
    """(query_id, level, node, parent, cell): every distinct beginning of a candidate path, oldest state first. A node
    is named by its states, so inserting is a union and membership a join."""
    each = []
    for level in range(k):
        name = F.concat_ws("/", *[F.col(c) for c in s(level + 1)])
        parent = F.concat_ws("/", *[F.col(c) for c in s(level)]) if level else F.lit("")
        each.append(paths.select("query_id", F.lit(level + 1).alias("level"), name.alias("node"), parent.alias("parent"), F.col(f"s{level}").alias("cell")).distinct())
    return reduce(DataFrame.unionByName, each)


#: Most paths of a query that are gathered into one map value.
MAP_LIMIT = 1_000_000


def trie_map(paths: DataFrame, k: int) -> DataFrame:
    """(query_id, trie): a map from whole paths to probabilities, for small sets. Paths are counted before any are
    gathered; a query with more than MAP_LIMIT raises an error."""
    sizes = paths.groupBy("query_id").agg(F.count("*").alias("n"))
    name = F.when(F.col("n") > MAP_LIMIT, F.raise_error(F.lit("too many paths for a map"))).otherwise(F.concat_ws("/", *s(k)))
    return paths.join(sizes, "query_id").groupBy("query_id").agg(F.map_from_entries(F.collect_list(F.struct(name.alias("path"), "p"))).alias("trie"))


def contains(trie: DataFrame, base: DataFrame, k: int) -> DataFrame:
    """(query_id, oid) of the base paths that are keys of the query's map."""
    return base.join(trie, "query_id").where(F.expr(f"map_contains_key(trie, concat_ws('/', {', '.join(s(k))}))")).select("query_id", "oid")


def at_present(samples: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, oid, s0..s{k-1}): base paths at each query's present. Only the k steps before each distinct present
    are read and shuffled, and presents that queries share are looked at once."""
    steps = queries.select(F.col("step_now").alias("_now")).distinct().select("_now", F.posexplode(F.sequence(F.col("_now") - (k - 1), F.col("_now"))).alias("_i", "step"))
    seen = samples.select("oid", "step", "cell").join(steps, "step")
    cols = [F.max(F.when(F.col("_i") == i, F.col("cell"))).alias(f"s{i}") for i in range(k)]
    paths = seen.groupBy("_now", "oid").agg(*cols).where(" and ".join(f"{c} is not null" for c in s(k)))
    return queries.select("query_id", F.col("step_now").alias("_now")).join(paths, "_now").select("query_id", "oid", *s(k))


def backoff_candidates(samples: DataFrame, queries: DataFrame, models: dict[int, DataFrame], rho: dict[int, DataFrame], eps: float) -> DataFrame:
    """(query_id, oid, k): candidates where an object whose order-k path was never seen in training is judged by the
    longest shorter one that was, k being the order that decided. models and rho by order. An option: by default an
    unseen path is no candidate."""
    left, out = q.population(samples, queries), []
    for k in sorted(models, reverse=True):
        own = at_present(samples, queries, k).join(left, ["query_id", "oid"], "left_semi").join(models[k].select(*s(k)).distinct(), s(k), "left_semi")
        out.append(own.join(candidate_paths(rho[k], eps), ["query_id", *s(k)], "left_semi").select("query_id", "oid", F.lit(k).alias("k")))
        left = left.join(own.select("query_id", "oid"), ["query_id", "oid"], "left_anti")
    return reduce(DataFrame.unionByName, out)


def candidates(samples: DataFrame, queries: DataFrame, paths: DataFrame, k: int, short: str = "drop") -> DataFrame:
    """(query_id, oid): objects whose base path is a candidate path. Objects with too short a past are dropped, or with
    short="keep" admitted."""
    out = at_present(samples, queries, k).join(paths, ["query_id", *s(k)], "left_semi").select("query_id", "oid")
    if short == "keep":
        out = out.unionByName(q.population(samples, queries).join(at_present(samples, queries, k).select("query_id", "oid"), ["query_id", "oid"], "left_anti"))
    return out


def candidates_descent(store: DataFrame, queries: DataFrame, trie: DataFrame, k: int) -> DataFrame:
    """The same from the trajectory store, level by level: entries of the oldest phase in the trie's first cells, then
    along each entry's pointer to the next phase, so objects drop out as soon as their path leaves the trie."""
    now = None
    for level in range(1, k + 1):
        nodes = trie.where(F.col("level") == level).select("query_id", F.col("node").alias("_n"), F.col("parent").alias("_p"), F.col("cell").alias("_c"))
        if now is None:
            starts = queries.select("query_id", (F.col("step_now") - (k - 1)).alias("phase"))
            now = store.join(starts, "phase").join(nodes, "query_id").where("cell = _c")
        else:
            led = now.select("query_id", "_n", (F.col("phase") + 1).alias("phase"), F.col("next_cell").alias("cell"), F.col("next_bucket").alias("bucket"), F.col("next_slot").alias("slot"))
            here = led.withColumnRenamed("_n", "_before").join(store, ["phase", "cell", "bucket", "slot"])
            now = here.join(nodes, "query_id").where("_before = _p and cell = _c")
        now = now.select("query_id", "_n", "phase", "oid", "next_cell", "next_bucket", "next_slot")
    return now.select("query_id", "oid")


def mask(rho: DataFrame, k: int) -> DataFrame:
    """(query_id, cell, p_max, p_mean): what the contexts that now are in a cell give."""
    return rho.groupBy("query_id", F.col(f"s{k - 1}").alias("cell")).agg(F.max("p").alias("p_max"), F.avg("p").alias("p_mean"))


class PopularCache:
    """Candidate paths of popular queries as a table, a folder for each (region, horizon, order, sensitivity, model)."""

    def __init__(self, path: str):
        self.path = path

    def _key(self, region: tuple, n: int, k: int, eps: float, version: str) -> str:
        return f"{self.path.rstrip('/')}/version={version}/k={k}/eps={eps}/n={n}/region={'_'.join(map(str, region))}"

    def put(self, paths: DataFrame, region: tuple, n: int, k: int, eps: float, version: str) -> None:
        paths.write.mode("overwrite").parquet(self._key(region, n, k, eps, version))

    def get(self, spark, region: tuple, n: int, k: int, eps: float, version: str) -> DataFrame | None:
        from pyspark.errors import AnalysisException

        try:
            return spark.read.parquet(self._key(region, n, k, eps, version))
        except AnalysisException:
            return None
