"""Worked examples, algebra against brute force, codec, curves, recurrence."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathsieve.functions import curves
from pathsieve.operators import chain, compressed, diagonals, prune
from pathsieve.operators import query as q


def tensor(spark, coords, m):
    return spark.createDataFrame([(*map(int, c), float(v)) for c, v in coords.items()], ", ".join([*[f"s{i} bigint" for i in range(m)], "p double"]))


def as_dict(df, m):
    return {tuple(r[f"s{i}"] for i in range(m)): r["p"] for r in df.collect() if r["p"]}


def test_worked_chain(spark):
    paths = [(0, 1, 1), (2, 1, 1), (2, 0, 2)]
    samples = spark.createDataFrame([(o, t, c) for o, p in enumerate(paths) for t, c in enumerate(p)], "oid bigint, step bigint, cell bigint")
    model = chain.learn(samples, 1).cache()
    assert as_dict(model, 2) == {(0, 1): 0.5, (0, 2): 0.5, (1, 1): 1.0, (2, 0): 0.5, (2, 1): 0.5}
    vector = spark.createDataFrame([(0, 2, 1.0)], "query_id bigint, cell bigint, p double")
    assert as_dict(prune.backward(model, 1, vector, 1), 1) == {(0,): 0.5}
    two = prune.backward(model, 1, vector, 2).cache()
    assert as_dict(two, 1) == {(2,): 0.25}
    assert [r["s0"] for r in prune.candidate_paths(two, 0.2).collect()] == [2]
    assert prune.candidate_paths(two, 0.25).count() == 0  # strict
    with pytest.raises(ValueError):
        prune.candidate_paths(two, 1.0)


def test_worked_diagonals(spark):
    ones = {c: 1.0 for c in [(0, 0, 0), (0, 1, 0), (1, 0, 1), (1, 1, 1), (1, 2, 1), (2, 1, 2), (2, 2, 2)]}
    t = tensor(spark, ones, 3)
    packed = {tuple(r["off"]): r["pos"] for r in diagonals.pack_sparse(t, 3).collect()}
    assert packed == {(0, 0): [0, 1, 2], (0, 1): [0, 1], (0, -1): [1, 2]}
    a, ia, ja = diagonals.csr_arrays(diagonals.pack_sparse(t, 3))
    assert (a, ia) == ([1.0] * 7, [0, 2, 5, 7]) and sorted(ja) == [0, 0, 1, 1, 1, 2, 2]
    ranges = {(r.d0, r.d1): (r.lo, r.hi) for r in diagonals.valid_range(diagonals.encode(t, 3, []).distinct(), 3, 3).collect()}
    assert ranges == {(0, 0): (0, 3), (0, 1): (0, 2), (0, -1): (1, 3)}
    assert as_dict(diagonals.decode(diagonals.encode(t, 3), 3), 3) == ones


def test_worked_projection(spark):
    offs = [((0, 0), [0, 1, 2]), ((1, 1), [0, 1]), ((0, -1), [1, 2])]
    t = tensor(spark, {(k + a, k + b, k): 1.0 for (a, b), pos in offs for k in pos}, 3)
    rows = {(r.d0, r.d1): r for r in diagonals.projection_table(t, 3).collect()}
    assert {k: r.shift for k, r in rows.items()} == {(0, 0): 0, (1, 1): 1, (0, -1): -1}
    assert rows[0, 0].beta == rows[1, 1].beta != rows[0, -1].beta  # the first two share the offset (0)
    assert len({r.gamma for r in rows.values()}) == 3


def brute(M, L, m, l, n):
    out = {}
    for c, v in M.items():
        if w := L.get(c[m - l :]):
            out[c[: m - 1]] = out.get(c[: m - 1], 0.0) + v * w
    return out


@pytest.mark.parametrize("m,l,n", [(2, 1, 5), (3, 1, 4), (3, 2, 4), (4, 3, 3), (4, 2, 3)])
def test_products_agree(spark, m, l, n):
    rng = random.Random(m * 10 + l)
    M = {c: rng.random() for c in itertools.product(range(n), repeat=m) if rng.random() < 0.3}
    L = {c: rng.random() for c in itertools.product(range(n), repeat=l) if rng.random() < 0.4}  # leaves whole diagonals out
    want = brute(M, L, m, l, n)
    Md = tensor(spark, M, m)
    Ld = tensor(spark, L, l).withColumn("query_id", F.lit(0).cast("long"))
    for got in (
        diagonals.multiply_rows(Md, Ld, m, l), diagonals.multiply_sparse_diagonals(Md, Ld, m, l),
        diagonals.multiply_dense_diagonals(Md, Ld, m, l, n), diagonals.multiply_ordinary(Md, Ld.drop("query_id"), m, l, n),
    ):
        found = as_dict(got, m - 1)
        assert found.keys() == want.keys() and all(abs(found[k] - want[k]) < 1e-12 for k in want)


@pytest.mark.parametrize("m,n", [(2, 6), (3, 5), (4, 4), (5, 3)])
def test_compressed_chain_against_brute_force(m, n):
    """All products of a recurrence, several queries at once, states that lack diagonals, sorted positions."""
    rng = random.Random(m)
    M = {c: rng.random() for c in itertools.product(range(n), repeat=m) if rng.random() < (0.3 if m < 5 else 0.15)}
    made = compressed.Chain(np.array(list(M)), np.array(list(M.values())))
    vectors = [{(0,): 1.0, (2,): 0.5}, {(n - 1,): 1.0}, {}]
    items = [(i, c[0], v) for i, x in enumerate(vectors) for c, v in x.items()]
    now, want, l = made.from_vector(*(np.array(x) for x in zip(*items, strict=True))), vectors, 1
    for _ in range(4):
        want = [brute(M, x, m, l, n) for x in want]
        l = m - 1
        got = [dict() for _ in vectors]
        for i, c, v in zip(now.query, now.coords().tolist(), now.val, strict=True):
            got[i][tuple(c)] = v
        for a, b in zip(got, want, strict=True):
            assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-12 for k in a)
        for i in range(2):
            d = now.diagonals(i)
            assert all((np.diff(d.pos[x:y]) > 0).all() for x, y in itertools.pairwise(d.start)) and len(d.pos) == d.start[-1] == len(want[i])
            assert (np.sort(d.coords().tolist(), axis=0) == np.sort([list(c) for c in want[i]], axis=0)).all() if len(want[i]) else True
        now = made.step(now)


def test_shift_between_the_last_two_offsets_is_wrong_beyond_two_dimensions():
    rng = np.random.default_rng(4)
    M, L, n = rng.random((4, 4, 4)) * (rng.random((4, 4, 4)) < 0.5), rng.random((4, 4)), 4
    def by(shift):
        K = np.zeros((n, n))
        for c in np.argwhere(M):
            d, k = (c[0] - c[2], c[1] - c[2]), c[2]
            at = k + shift(d)
            if 0 <= at < n and 0 <= at + d[0] - d[1] < n:
                K[at + d[0] - d[1], at] += M[tuple(c)] * L[k + d[1], k]
        return K
    want = (M * L[None]).sum(axis=2)
    assert np.allclose(by(lambda d: d[1]), want)
    assert not np.allclose(by(lambda d: d[1] - d[0]), want)


@pytest.mark.parametrize("m,n", [(2, 3), (3, 4), (4, 3)])
def test_number_of_diagonals(m, n):
    every = {tuple(c[i] - c[-1] for i in range(m - 1)) for c in itertools.product(range(n), repeat=m)}
    assert len(every) == n**m - (n - 1) ** m
    assert diagonals.Cost(n, m, 1, len(every)).diagonal_occupancy == 1.0


def test_curves_are_bijections_and_hilbert_is_continuous(spark):
    g = 8
    df = spark.range(g * g).selectExpr("id % 8 as c", "id div 8 as r")
    for name in curves.CURVES:
        z = df.withColumn("z", curves.cell_id(name, F.col("c"), F.col("r"), g))
        uc, ur = curves.col_row(name, F.col("z"), g)
        rows = sorted(z.withColumns({"uc": uc, "ur": ur}).collect(), key=lambda r: r.z)
        assert [r.z for r in rows] == list(range(g * g)) and all((r.c, r.r) == (r.uc, r.ur) for r in rows)
        if name == "hilbert":
            assert all(abs(a.c - b.c) + abs(a.r - b.r) == 1 for a, b in zip(rows, rows[1:]))
        if name == "morton":
            assert rows[3].c == rows[3].r == 1
    with pytest.raises(ValueError):
        curves.morton(F.lit(1), F.lit(1), 6)


def test_recurrence_equals_enumeration_and_is_linear(spark):
    rng = random.Random(7)
    samples = spark.createDataFrame([(o, t, rng.randrange(4)) for o in range(12) for t in range(8)], "oid bigint, step bigint, cell bigint")
    k, n = 2, 3
    model = chain.learn(samples, k).cache()
    M = as_dict(model, k + 1)
    def forward(path, steps, region):
        if steps == 0:
            return float(path[-1] in region)
        return sum(p * forward((*path[1:], c[-1]), steps - 1, region) for c, p in M.items() if c[:-1] == path)
    vec = spark.createDataFrame([(0, 1, 1.0), (0, 3, 1.0), (1, 1, 1.0), (2, 3, 1.0)], "query_id bigint, cell bigint, p double")
    rho = {(r.query_id, r.s0, r.s1): r.p for r in prune.backward(model, k, vec, n).collect()}
    for (qid, a, b), p in rho.items():
        assert abs(p - forward((a, b), n, {0: {1, 3}, 1: {1}, 2: {3}}[qid])) < 1e-12 and 0 <= p <= 1 + 1e-12
        if qid == 0:
            assert abs(p - rho.get((1, a, b), 0) - rho.get((2, a, b), 0)) < 1e-12
    everywhere = spark.createDataFrame([(0, c, 1.0) for c in range(4)], "query_id bigint, cell bigint, p double")
    full = chain.with_stays(model, k)
    assert all(abs(r.p - 1) < 1e-12 for r in prune.backward(full, k, everywhere, n).collect())
    mixed = prune.backward(model, k, vec, spark.createDataFrame([(0, 0), (1, 1), (2, 3)], "query_id bigint, n bigint"))
    by = {}
    for r in mixed.collect():
        by.setdefault(r.query_id, {})[r.s0, r.s1] = r.p
    assert all(b in (1, 3) for _, b in by[0]) and all(abs(p - forward(c, 1, {1})) < 1e-12 for c, p in by[1].items())


def test_merging_and_gaps(spark):
    samples = spark.createDataFrame([(1, 0, 5), (1, 1, 6), (1, 3, 7), (2, 0, 5), (2, 1, 6)], "oid bigint, step bigint, cell bigint")
    assert as_dict(chain.learn(samples, 1), 2) == {(5, 6): 1.0}  # the gap is not crossed
    a, b = chain.learn(samples.where("oid = 1"), 1), chain.learn(samples.where("oid = 2"), 1)
    assert chain.merge([a, b], 1).first()["cnt"] == 2


def test_steps_ahead():
    assert q.steps_ahead(0, 12, 6) == 2
    assert q.steps_ahead(0, 13, 6, "up") == 3 and q.steps_ahead(0, 13, 6, "down") == 2
    for bad in ((0, 13, 6), (6, 0, 6)):
        with pytest.raises(ValueError):
            q.steps_ahead(*bad)


def test_layout_choice_and_cost():
    assert diagonals.choose_layout(100, 90, 1000) == "rows"
    assert diagonals.choose_layout(10_000, 100, 1000) == "sparse_diagonals"
    assert diagonals.choose_layout(90_000, 100, 1000) == "dense_diagonals"
    assert diagonals.Cost(10_000, 3, 1, 1).bytes("ordinary") == 8.0e12
