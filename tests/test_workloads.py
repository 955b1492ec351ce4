"""The timed workloads run and agree: layouts on what they keep, batches with single queries, measures over their rows."""

from pyspark.sql import functions as F

from pathsieve import catalogue
from pathsieve.operators import chain, diagonals, metrics, prune
from pathsieve.operators import query as q
from pathsieve.plans import workloads

SF = "/root/testdata/sf0.001"


def test_generation_cost_tells_what_is_infeasible(spark):
    rows = {(r.k, r.layout): r for r in workloads.generation_cost(spark, SF, ks=(1, 2), ahead=2).collect()}
    assert rows[2, "ordinary"].seconds is None and rows[2, "ordinary"].bytes == 8.0 * 1024**3
    assert rows[1, "ordinary"].seconds > 0 and rows[2, "dense_diagonals"].seconds > 0
    assert rows[2, "sparse_diagonals"].bytes < rows[2, "dense_diagonals"].bytes < rows[2, "ordinary"].bytes
    space = {(r.k, r.layout): r for r in workloads.generation_space(spark, SF, ks=(1, 2)).collect()}
    assert all(rows[x].bytes == space[x].bytes for x in space)


def test_response_and_its_linearity(spark):
    rows = workloads.response(spark, SF, horizons=(2, 4), pruners=("max_speed", "markov", "none"), spread=16).cache()
    assert rows.count() == 6 and rows.where("selectivity > 1 or prune_s <= 0 or verify_s <= 0").count() == 0
    assert {r.selectivity for r in rows.where("pruner = 'none'").collect()} == {1.0}
    line = metrics.linearity(spark.createDataFrame([(0.1 * i, 2.0 + 3.0 * i) for i in range(5)], "selectivity double, verify_s double")).first()
    assert abs(line.corr - 1) < 1e-9 and abs(line.slope - 30) < 1e-9 and abs(line.r2 - 1) < 1e-9


def test_a_batch_equals_its_queries_one_by_one(spark):
    assert workloads.batching(spark, SF, sizes=(1, 4)).count() == 2
    e = catalogue.Setting(spark, SF)
    model, vectors = e.model(1), q.region_cells(e.queries, e.grid)
    rows = lambda df: sorted((r.query_id, r.s0, round(r.p, 9)) for r in df.collect())
    for layout in ("rows", "sparse_diagonals"):
        together = rows(prune.backward(model, 1, vectors, 3, layout, 1024))
        assert together == sorted(x for i in range(8) for x in rows(prune.backward(model, 1, vectors.where(F.col("query_id") == i), 3, layout, 1024)))


def test_observed_rows_and_plans(spark):
    e = catalogue.Setting(spark, SF)
    seen, told = metrics.observed(e.rho(2, 2), "contexts")
    rows = seen.collect()
    assert told.get["rows"] == len(rows) and abs(told.get["mass"] - sum(r.p for r in rows)) < 1e-9
    plan = metrics.plan_of(prune.candidates(e.test, e.queries, prune.generate(e.model(2), 2, e.queries, e.grid, 0.01), 2))
    # the stored samples are read with the steps and columns that base paths need, nothing is learnt again
    assert "Window" not in plan and "ReadSchema: struct<oid:bigint,step:bigint,cell:bigint>" in plan.replace("\n", "")


def test_layout_is_chosen_by_occupancy(spark):
    e = catalogue.Setting(spark, SF)
    nnz, diags = diagonals.occupancy(e.model(1), 2, 1024).select("nnz", "diagonals").first()
    assert diagonals.choose_layout(nnz, diags, 1024) == "sparse_diagonals"
    text = chain.learn(chain.letters(spark.createDataFrame([(1, "the quick brown fox"), (2, "jumps over the lazy dog")], "doc_id bigint, text string")), 3).cache()
    nnz, diags = diagonals.occupancy(text, 4, 29).select("nnz", "diagonals").first()
    assert diagonals.choose_layout(nnz, diags, 29) == "rows"  # text has no locality: about one element a diagonal
    near = diagonals.occupancy(text, 4, 29, exact=False).first()
    assert near.nnz == nnz and abs(near.diagonals - diags) <= 0.1 * diags
