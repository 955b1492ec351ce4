"""Selectivity, precision, recall, and reports over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


def score(candidates: DataFrame, truth: DataFrame, objects: DataFrame, queries: DataFrame) -> DataFrame:
    """One row a query. Precision is null without candidates, recall without truth. One shuffle by (query, object)."""
    mark = lambda df, c: df.select("query_id", "oid", *[F.lit(1 if k == c else 0).alias(k) for k in ("o", "c", "t")])
    each = mark(objects, "o").unionByName(mark(candidates, "c")).unionByName(mark(truth, "t")).groupBy("query_id", "oid").agg(*[F.max(k).alias(k) for k in ("o", "c", "t")])
    sums = each.groupBy("query_id").agg(F.sum("o").alias("objects"), F.sum("c").alias("candidates"), F.sum("t").alias("truth"), F.sum(F.col("c") * F.col("t")).alias("hits"))
    return _rates(queries.select("query_id").join(sums, "query_id", "left"))


def totals(truth: DataFrame, objects: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, objects, truth): how many there are of each, for score_distinct. Counted where they lie."""
    each = objects.select("query_id", F.lit(0).alias("t")).unionByName(truth.select("query_id", F.lit(1).alias("t")))
    sums = each.groupBy("query_id").agg(F.count_if(F.col("t") == 0).alias("objects"), F.count_if(F.col("t") == 1).alias("truth"))
    return queries.select("query_id").join(sums, "query_id", "left")


def score_distinct(candidates: DataFrame, truth: DataFrame, counts: DataFrame) -> DataFrame:
    """The same where no (query, object) repeats in candidates, in truth or in what totals counted, which pruners keep so
    if samples have one place an object and step. Only candidates and truth are shuffled, never the population."""
    right = truth.select("query_id", "oid", F.lit(1).alias("_t"))
    sums = candidates.select("query_id", "oid").join(right, ["query_id", "oid"], "left").groupBy("query_id").agg(F.count("*").alias("candidates"), F.count("_t").alias("hits"))
    return _rates(counts.join(sums, "query_id", "left"))


def _rates(counted: DataFrame) -> DataFrame:
    return counted.na.fill(0, ["objects", "candidates", "truth", "hits"]).select(
        "query_id", "objects", "candidates", "truth", "hits", F.expr("try_divide(candidates, objects)").alias("selectivity"),
        F.expr("try_divide(hits, candidates)").alias("precision"), F.expr("try_divide(hits, truth)").alias("recall"),
    )


def summary(scores: DataFrame, by: list[str] = []) -> DataFrame:
    """Macro means over queries (nulls left out, and counted) and micro shares of sums."""
    return scores.groupBy(*by).agg(
        F.avg("selectivity").alias("selectivity"), F.avg("precision").alias("precision"), F.avg("recall").alias("recall"),
        F.expr("try_divide(sum(hits), sum(candidates))").alias("micro_precision"), F.expr("try_divide(sum(hits), sum(truth))").alias("micro_recall"), F.count_if(F.col("recall").isNull()).alias("without_truth"),
    )


def missed(truth: DataFrame, candidates: DataFrame) -> DataFrame:
    return truth.join(candidates, ["query_id", "oid"], "left_anti")


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """(both, only_a, only_b): how two candidate sets differ."""
    both = a.intersect(b).agg(F.count("*").alias("both"))
    return both.join(a.exceptAll(b).agg(F.count("*").alias("only_a"))).join(b.exceptAll(a).agg(F.count("*").alias("only_b")))


def wide(rows: DataFrame, index: str, pruner: str = "pruner", value: str = "selectivity") -> DataFrame:
    return rows.groupBy(index).pivot(pruner).agg(F.first(value))


def linearity(rows: DataFrame, x: str = "selectivity", y: str = "verify_s") -> DataFrame:
    return rows.agg(F.corr(x, y).alias("corr"), F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))


def narrow(table: DataFrame, index: str, names: list[str], pruner: str = "pruner", value: str = "selectivity") -> DataFrame:
    """The reverse of wide: one row for each pruner again."""
    return table.unpivot(index, names, pruner, value)


def owned(candidates: DataFrame, customer: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Candidates with the region, nation and segment of the object's owner."""
    return candidates.join(customer, F.col("oid") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))


def rollup_by_place(candidates: DataFrame, customer: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Candidates counted by region and nation of the object's owner, with subtotals."""
    return owned(candidates, customer, nation, region).rollup("r_name", "n_name").agg(F.count("*").alias("candidates"))


def cube_by_owner(candidates: DataFrame, customer: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Candidates counted by region and segment in every combination, grouping telling totals from null names."""
    return owned(candidates, customer, nation, region).cube("r_name", "c_mktsegment").agg(F.grouping_id().alias("level"), F.count("*").alias("candidates"))


def sets_by_owner(candidates: DataFrame, customer: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Candidates counted by query, by region, and in all, in one pass."""
    each = owned(candidates, customer, nation, region)
    return each.groupingSets([[F.col("query_id")], [F.col("r_name")], []], F.col("query_id"), F.col("r_name")).agg(F.count("*").alias("candidates"))


def observed(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """df, and an observation that has its number of rows and their mass p once df has been computed."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum("p"), F.lit(0.0)).alias("mass")), seen


def plan_of(df: DataFrame) -> str:
    """The physical plan as text, for checks of what is pushed down and shuffled."""
    return df._jdf.queryExecution().executedPlan().toString()
