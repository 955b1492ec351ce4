"""Regions, stores, pruners and verifiers on small made-up trajectories; edges of the semantics."""

import collections
import math

import pytest
from pyspark.sql import functions as F

from pathsieve.functions import curves
from pathsieve.functions.space import GridSpec, assign_cell
from pathsieve.operators import baseline, chain, metrics, prune, relational, store, verify
from pathsieve.operators import query as q
from pathsieve.plans.engine import Engine
from pathsieve.sources import motion

GRID = GridSpec(8)
Q = "query_id bigint, x_lo bigint, y_lo bigint, x_hi bigint, y_hi bigint, step_now bigint, step_target bigint"


@pytest.fixture(scope="module")
def samples(spark):
    rows = []
    for o in range(40):
        for t in range(12):
            rows.append((o, t, (o * 997 + t * 1500 * (1 + o % 3)) % 50_000, (o * 4_001 + t * 900 * (o % 4)) % 50_000))
    return assign_cell(spark.createDataFrame(rows, "oid bigint, step bigint, x bigint, y bigint"), GRID).cache()


@pytest.fixture(scope="module")
def queries(spark):
    return spark.createDataFrame([(0, 0, 0, 20_000, 20_000, 6, 8), (1, 20_000, 10_000, 50_000, 50_000, 6, 8), (2, 30_000, 0, 30_000, 10, 6, 8), (3, 0, 0, 50_000, 50_000, 6, 8)], Q)


def pairs(df):
    return {(r.query_id, r.oid) for r in df.collect()}


def test_region_cells(spark):
    whole = q.region_cells(spark.createDataFrame([(0, 0, 0, 50_000, 50_000, 0, 1)], Q), GRID)
    assert whole.count() == 64
    none = spark.createDataFrame([(0, 10, 10, 10, 20, 0, 1), (1, 30, 30, 20, 40, 0, 1), (2, 50_000, 0, 60_000, 5, 0, 1)], Q)
    assert q.region_cells(none, GRID).count() == 0
    one = q.region_cells(spark.createDataFrame([(0, 6_250, 0, 12_500, 6_250, 0, 1)], Q), GRID)
    assert [r.cell for r in one.collect()] == [1]
    assert assign_cell(spark.createDataFrame([(49_999, 49_999)], "x bigint, y bigint"), GRID).first().cell == 63


def test_pruners_and_their_order(spark, samples, queries):
    model = chain.learn(samples, 2).cache()
    found = {e: pairs(prune.candidates(samples, queries, prune.generate(model, 2, queries, GRID, e), 2)) for e in (0.0, 0.1, 0.5)}
    assert found[0.5] <= found[0.1] <= found[0.0]  # nested in the sensitivity
    paths = prune.generate(model, 2, queries, GRID, 0.1).cache()
    descent = prune.candidates_descent(store.build(samples), queries, prune.trie_levels(paths, 2), 2)
    by_map = prune.contains(prune.trie_map(paths, 2), prune.at_present(samples, queries, 2), 2)
    assert found[0.1] == pairs(descent) == pairs(by_map)
    truth = pairs(q.truth(samples, queries))
    assert not {p for p in found[0.0] if p[0] == 2}  # an empty region has no candidates
    ms = pairs(baseline.max_speed(samples, queries, samples))
    assert truth <= ms  # speeds of all objects: nothing true is lost
    stepwise = pairs(baseline.velocity_stepwise(samples, queries, samples, GRID, 2))
    assert {p for p in truth} <= stepwise
    times = baseline.travel_times(samples, 5)
    tg = pairs(baseline.travel_time(samples, queries, times, GRID))
    assert all((3, o) in tg for o in range(40))  # being in the region counts as no time
    closed = baseline.close_over(times, 1)
    assert closed.count() >= times.count()
    assert pairs(baseline.no_pruning(samples, queries)) == {(i, o) for i in range(4) for o in range(40)}


def test_layouts_agree(spark, samples, queries):
    model = chain.learn(samples, 2).cache()
    vec = q.region_cells(queries, GRID)
    each = [{(r.query_id, r.s0, r.s1): round(r.p, 9) for r in prune.backward(model, 2, vec, 2, layout, 64).collect()} for layout in prune.LAYOUTS]
    assert all(e == each[0] for e in each)
    ahead = spark.createDataFrame([(0, 0), (1, 3), (2, 1), (3, 2)], "query_id bigint, n bigint")
    by = [{(r.query_id, r.s0, r.s1): round(r.p, 9) for r in prune.backward(model, 2, vec, ahead, layout, 64).collect()} for layout in ("rows", "sparse_diagonals")]
    assert by[0] == by[1] and {k[0] for k in by[0]} == {0, 1, 3}
    with pytest.raises(ValueError):
        prune.backward(model, 2, vec, 2, "other")


def test_a_chain_above_the_limit_is_not_brought_to_the_tasks(spark, samples, queries, monkeypatch):
    monkeypatch.setattr(prune, "IN_MEMORY", 5)
    model = chain.learn(samples, 2).cache()
    vec = q.region_cells(queries, GRID)
    found = prune.backward(model, 2, vec, 2, "sparse_diagonals", 64)
    assert {(r.query_id, r.s0, r.s1): round(r.p, 9) for r in found.collect()} == {(r.query_id, r.s0, r.s1): round(r.p, 9) for r in prune.backward(model, 2, vec, 2).collect()}


def test_backoff_judges_unseen_paths_by_shorter_ones(spark, samples, queries):
    train = samples.where("oid < 12")
    models = {k: chain.learn(train, k).cache() for k in (1, 2)}
    rho = {k: prune.backward(models[k], k, q.region_cells(queries, GRID), 2).cache() for k in (1, 2)}
    got = {(r.query_id, r.oid): r.k for r in prune.backoff_candidates(samples, queries, models, rho, 0.0).collect()}
    plain = pairs(prune.candidates(samples, queries, rho[2], 2))
    assert {x for x, k in got.items() if k == 2} == plain
    seen = {(r.s0, r.s1) for r in models[2].collect()}
    low = {(r.query_id, r.s0) for r in rho[1].collect()}
    want = {(r.query_id, r.oid) for r in prune.at_present(samples, queries, 2).collect() if (r.s0, r.s1) not in seen and (r.query_id, r.s1) in low}
    assert want and {x for x, k in got.items() if k == 1} == want


def test_short_paths_and_scores(spark, samples, queries):
    extra = samples.unionByName(assign_cell(spark.createDataFrame([(99, 6, 100, 100)], "oid bigint, step bigint, x bigint, y bigint"), GRID))
    model = chain.learn(samples, 2)
    paths = prune.generate(model, 2, queries, GRID, 0.0)
    assert (0, 99) not in pairs(prune.candidates(extra, queries, paths, 2))
    kept = prune.candidates(extra, queries, paths, 2, short="keep")
    assert (0, 99) in pairs(kept)
    s = {r.query_id: r for r in metrics.score(kept, q.truth(extra, queries), q.population(extra, queries), queries).collect()}
    assert s[2].precision is not None or s[2].candidates == 0
    assert s[2].recall is None and s[3].objects == 41
    assert metrics.summary(spark.createDataFrame(list(s.values()))).first().without_truth == 1


def test_store(spark, samples):
    st = store.build(samples, capacity=2).cache()
    assert st.count() == samples.count() and st.agg(F.max("slot")).first()[0] <= 1
    nxt = store.follow(st, store.phase(st, 3))
    assert {r.oid for r in nxt.collect()} == set(range(40)) and {r.phase for r in nxt.collect()} == {4}
    assert store.build(samples, phases=3).select("phase").distinct().count() == 3
    with pytest.raises(ValueError):
        store.check_order(1, 2)


def test_forward_equals_backward(spark, samples, queries):
    model = chain.learn(samples, 2).cache()
    rho = {(r.query_id, r.s0, r.s1): r.p for r in prune.backward(model, 2, q.region_cells(queries, GRID), 2).collect()}
    base = prune.at_present(samples, queries, 2)
    got = verify.ForwardChain(model, 2, GRID).apply(samples, base.select("query_id", "oid"), queries)
    for r in got.join(base, ["query_id", "oid"]).collect():
        assert abs(r.prob - rho.get((r.query_id, r.s0, r.s1), 0.0)) < 1e-9


def test_verifiers(spark, queries):
    straight = assign_cell(spark.createDataFrame([(1, t, 1_000 * t, 2_000 * t) for t in range(9)], "oid bigint, step bigint, x bigint, y bigint"), GRID)
    c = spark.createDataFrame([(0, 1), (1, 1)], "query_id bigint, oid bigint")
    for v in (verify.LinearMotion(), verify.QuadraticMotion()):
        assert {(r.query_id, r.prob) for r in v.apply(straight, c, queries).collect()} == {(0, 1.0), (1, 0.0)}
    assert pairs(verify.Truth().apply(straight, c, queries)) == {(0, 1)}


@pytest.mark.parametrize("g", [GRID, GridSpec(8, "hilbert")])
def test_hidden_markov_against_a_filter_by_hand(spark, samples, queries, g):
    placed = assign_cell(samples.drop("cell").where("not (oid = 3 and step = 5)"), g)
    model = chain.learn(placed, 1).cache()
    move = collections.defaultdict(dict)
    for r in model.collect():
        move[r.s0][r.s1] = r.p
    col = {r.cell: (r.c, r.r) for r in spark.range(64).select(F.col("id").alias("cell"), *[x.alias(n) for x, n in zip(curves.col_row(g.curve, F.col("id"), 8), "cr", strict=True)]).collect()}
    at = {v: k for k, v in col.items()}
    cells = {(r.oid, r.step): r.cell for r in placed.collect()}
    regions = collections.defaultdict(set)
    for r in q.region_cells(queries, g).collect():
        regions[r.query_id].add(r.cell)

    def led(belief):
        out = collections.Counter()
        for a, p in belief.items():
            for b, w in move[a].items():
                out[b] += p * w
        return out

    def answer(oid, query, now=6, n=2, h=4):
        belief = None
        for step in range(now - h + 1, now + 1):
            belief = led(belief) if belief else None
            if (oid, step) not in cells:
                continue
            c, r = col[cells[oid, step]]
            seen = {at[c + i, r + j]: (1.0, 0.5, 0.25)[abs(i) + abs(j)] for i in (-1, 0, 1) for j in (-1, 0, 1) if (c + i, r + j) in at}
            both = {x: belief[x] * w for x, w in seen.items() if belief.get(x)} if belief else {}
            new = both or seen
            belief = {x: p / sum(new.values()) for x, p in new.items()}
        for _ in range(n):
            belief = led(belief)
        return sum(p for x, p in belief.items() if x in regions[query])

    found = q.population(placed, queries)
    got = verify.HiddenMarkov(model, g).apply(placed, found, queries).collect()
    assert len(got) == found.count() and any(0.01 < r.prob < 0.99 for r in got)
    assert all(abs(r.prob - answer(r.oid, r.query_id)) < 1e-9 for r in got)


def test_motion_edges(spark):
    rec = spark.createDataFrame([(1, 0, 0, 0), (1, 100, 1000, 500), (2, 5, 7, 7), (3, 20, 9, 9)], "oid bigint, us bigint, x bigint, y bigint")
    got = {(r.oid, r.step): (r.x, r.y) for r in motion.resample(rec, 20).collect()}
    assert got == {(1, 0): (0, 0), (1, 1): (200, 100), (1, 2): (400, 200), (1, 3): (600, 300), (1, 4): (800, 400), (1, 5): (1000, 500), (3, 1): (9, 9)}
    assert {(r.oid, r.step) for r in motion.resample(rec, 20, max_gap_us=50).collect()} == {(1, 0), (1, 5), (3, 1)}
    assert [r.trip for r in motion.segments(rec, 50).where("oid = 1").orderBy("us").collect()] == [0, 1]
    bad = spark.createDataFrame([(1, 0, None, 0), (1, 0, 60_000, 0)], "oid bigint, us bigint, x bigint, y bigint")
    assert tuple(motion.validate(bad).first()) == (2, 1, 1, 1)


def test_relational(spark, samples, queries):
    places = samples.where("step = 6")
    exact = pairs(q.range_now(samples, queries))
    assert pairs(relational.grid_range_join(places.drop("cell"), queries, GRID)) == exact
    rec = samples.selectExpr("oid", "step * 10 as us", "x", "y")
    probe = spark.createDataFrame([(1, 35), (1, -5)], "oid bigint, us bigint")
    got = {r.us: r.x for r in relational.asof(probe, rec).collect()}
    assert got[-5] is None and got[35] == rec.where("oid = 1 and us = 30").first().x
    assert relational.interval_join(rec, rec, 10).count() == 40 * 11
    with pytest.raises(ValueError):
        relational.cross_small(places, spark.range(relational.SMALL + 1))


def test_plan_has_no_cross_join_and_no_python(spark, samples, queries):
    found = prune.candidates(samples, queries, prune.generate(chain.learn(samples, 2), 2, queries, GRID, 0.01), 2)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan and "Python" not in plan and "Arrow" not in plan


@pytest.mark.parametrize(("k", "ahead", "wanted", "start"), [(1, 2, 3, 1000), (2, 3, 5, 20_000), (2, 1, 100, 1000)])
def test_nearest_neighbours_against_brute_force(spark, samples, k, ahead, wanted, start):
    x, y, now = 44_000, 9_000, 8
    training = samples.where("oid < 25")
    cells = {(r.oid, r.step): r.cell for r in samples.collect()}
    nexts, known = collections.defaultdict(collections.Counter), set()
    for o in range(25):
        for t in range(12 - k):
            path = tuple(cells[o, t + i] for i in range(k + 1))
            nexts[path[:-1]][path[-1]] += 1
            known |= {path[:-1], path[1:]}

    def expected(path, n):
        if not n:
            return math.hypot(path[-1] % 8 * 6250 + 3125 - x, path[-1] // 8 * 6250 + 3125 - y)
        to = nexts.get(path) or {path[-1]: 1}
        return sum(c * expected((*path[1:], e), n - 1) for e, c in to.items()) / sum(to.values())

    paths = {o: tuple(cells[o, now - k + 1 + i] for i in range(k)) for o in range(40)}
    want = sorted((round(expected(p, ahead), 6), o) for o, p in paths.items() if p in known)
    got = Engine(samples, training, GRID, k).predictive_knn(x, y, now, ahead, wanted, start).collect()
    assert [(round(r.distance_m, 6), r.oid) for r in got] == want[:wanted]
    assert [r.oid for r in got[:3]] != sorted(o for _, o in want)[:3]
