"""What the experiments hold at a time: no population of a batch of queries, small row groups, one chain an order."""

import glob

import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from pathsieve import catalogue, lineage
from pathsieve.operators import metrics
from pathsieve.plans import workloads

SF = "/root/testdata/sf0.001"


def test_score_distinct_is_score(spark):
    """queries without objects, without candidates, without truth, and hits that are no objects."""
    frame = lambda rows: spark.createDataFrame(rows, "query_id bigint, oid bigint")
    objects = frame([(q, o) for q in (0, 1, 2, 3) for o in range(40)])
    found, truth = frame([(q, o) for q in (0, 2) for o in range(0, 60, 3)]), frame([(q, o) for q in (0, 1) for o in range(0, 60, 2)])
    queries = spark.createDataFrame([(i,) for i in range(5)], "query_id bigint")
    want = metrics.score(found, truth, objects, queries)
    got = metrics.score_distinct(found, truth, metrics.totals(truth, objects, queries))
    assert got.columns == want.columns and [f.dataType for f in got.schema] == [f.dataType for f in want.schema]
    assert sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))


@pytest.mark.parametrize("name", ["windows_second_city", "horizons_second_city"], ids=["F12", "F2"])
def test_a_sweep_writes_no_population(spark, monkeypatch, name):
    """F2, F12: two million rows a setting at 60 times sf0.1."""
    rows, cut = {}, workloads.cut
    monkeypatch.setattr(workloads, "cut", lambda df, label, *a: rows.setdefault(label, cut(df, label, *a)))
    scores = catalogue.queries()[name](spark, SF)
    population = scores.where("pruner = 'markov'").agg(F.sum("objects")).first()[0]
    pairs = {k: v.count() for k, v in rows.items() if {"query_id", "oid"} <= set(v.columns)}
    assert pairs and population > 0 and all(n < population for n in pairs.values())


def test_what_is_cut_has_small_row_groups(spark, tmp_path, monkeypatch):
    """a writer holds a row group in every task."""
    monkeypatch.setattr(lineage, "shared_path", lambda *a: f"{tmp_path}/cut")
    lineage.cut(spark.range(0, 6_000_000, 1, 1).select(F.xxhash64("id").alias("h")))
    (file,) = glob.glob(f"{tmp_path}/cut/*.parquet")
    whole = pq.ParquetFile(file).metadata
    assert whole.num_rows == 6_000_000 and max(whole.row_group(i).total_byte_size for i in range(whole.num_row_groups)) < 12 << 20


@pytest.mark.parametrize("name, orders", [("metrics_by_order_second_city", 4), ("metrics_by_grid_64_second_city", 1), ("metrics_by_interval_30d", 1)], ids=["F9", "F5", "F7"])
def test_pruning_writes_each_chain_once_and_no_population(spark, monkeypatch, name, orders):
    """products of a recurrence read the chain, and scores shuffle candidates and truth only."""
    labels, cut, asked = [], workloads.cut, []
    monkeypatch.setattr(workloads, "cut", lambda df, label, *a: labels.append(label) or cut(df, label, *a))
    backward = workloads.prune.backward
    monkeypatch.setattr(workloads.prune, "backward", lambda model, *a: asked.append(metrics.plan_of(model)) or backward(model, *a))
    plan = metrics.plan_of(catalogue.queries()[name](spark, SF))
    assert labels.count("model") == orders == len(asked) and not any("Exchange" in p for p in asked)
    assert labels.count("totals") == 1 and "max(o" not in plan
