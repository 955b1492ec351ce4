"""Standing queries and incremental counts: any split of the samples into batches gives what all of them give at once."""

import pytest
from pyspark.sql import functions as F

from pathsieve.functions.space import GridSpec, assign_cell
from pathsieve.operators import chain, prune
from pathsieve.streaming import standing

GRID = GridSpec(8)
SPLITS = {"a step a batch": "step", "out of order": "pmod(step * 5 + oid, 4)", "mixed": "pmod(xxhash64(oid, step), 3)"}


@pytest.mark.parametrize("split", SPLITS)
def test_batches_equal_the_whole(spark, tmp_path, split):
    k = 2
    rows = [(o, t, (o * 997 + t * 1500 * (1 + o % 3)) % 50_000, (o * 4_001 + t * 900 * (o % 4)) % 50_000) for o in range(30) for t in range(6) if (o + t) % 11]
    samples = spark.createDataFrame(rows, standing.SAMPLES)
    celled = assign_cell(samples, GRID).cache()
    queries = spark.createDataFrame([(0, 0, 0, 20_000, 20_000, 3, 5), (1, 20_000, 10_000, 50_000, 50_000, 4, 5)], "query_id bigint, x_lo bigint, y_lo bigint, x_hi bigint, y_hi bigint, step_now bigint, step_target bigint")
    paths = prune.generate(chain.learn(celled, k), k, queries, GRID, 0.0).cache()
    part = samples.withColumn("part", F.expr(SPLITS[split])).cache()
    for i in sorted(r.part for r in part.select("part").distinct().collect()):
        part.where(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(standing.SAMPLES).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    standing.standing(stream, queries, paths, GRID, k, f"{tmp_path}/alerts").awaitTermination()
    standing.learn_incrementally(stream, k, GRID, f"{tmp_path}/counts").awaitTermination()
    got = sorted((r.query_id, r.oid) for r in spark.read.parquet(f"{tmp_path}/alerts").collect())
    assert got and got == sorted((r.query_id, r.oid) for r in prune.candidates(celled, queries, paths, k).collect())
    rows_of = lambda m: sorted((r.s0, r.s1, r.s2, r.cnt, round(r.p, 9)) for r in m.collect())
    assert rows_of(standing.learnt(spark, f"{tmp_path}/counts", k)) == rows_of(chain.learn(celled, k))


def test_paths_are_given_once_and_old_state_goes(spark, tmp_path):
    rows = [(o, 1000 + t, (o * 3 + t * (1 + o % 2)) % 7) for o in range(12) for t in range(20) if (o + t) % 9]
    samples = spark.createDataFrame(rows, "oid bigint, step bigint, cell bigint")
    want = sorted(tuple(r) for r in chain.grams(samples, 3).collect())
    day = 24 * 3_600_000_000
    ready = samples.withColumn("ts", F.timestamp_micros(F.col("step") * day)).withColumn("part", F.expr("(step - 1000) div 4 * 2 + pmod(step + oid, 2)")).cache()  # neighbours arrive apart
    for i in range(10):
        ready.where(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(ready.drop("part").schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    got = standing.run_to_end(standing.paths(stream, 3, 8, day, "10 days"), "oid bigint, step bigint, s0 bigint, s1 bigint, s2 bigint")
    assert sorted(tuple(r) for r in got.collect()) == want
    with pytest.raises(ValueError):
        standing.paths(stream, 3, 2, day)


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    events = spark.createDataFrame([(i, i * 3600, i % 3) for i in range(400)], "event_id bigint, at bigint, user_id bigint").selectExpr(
        "event_id", "timestamp_seconds(at) ts", "user_id", "'view' event_type", "1.0D value", "'{}' props"
    )
    standing.slices(events, f"{tmp_path}/in", 4, [0, 2, 3, 1])
    counts = standing.phase_counts(standing.source(spark, f"{tmp_path}/in"))
    q = counts.writeStream.format("parquet").option("checkpointLocation", f"{tmp_path}/c").option("path", f"{tmp_path}/o").trigger(availableNow=True).start()
    q.awaitTermination()
    assert standing.dropped(q) > 0
    got = spark.read.parquet(f"{tmp_path}/o").agg(F.sum("n")).first()[0]
    assert 100 < got < 300  # of 400, a hundred came too late, some hours were never closed
