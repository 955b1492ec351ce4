"""Paths, and order-k Markov chains learnt from them.

A chain of order k is a relation (s0..sk, cnt, p): p is the share of cnt among the rows with equal s0..s{k-1}. Counts
are kept next to p, so models of shards or days merge by adding.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def s(k: int, start: int = 0) -> list[str]:
    return [f"s{i}" for i in range(start, start + k)]


def grams(samples: DataFrame, n: int, state: str = "cell") -> DataFrame:
    """(oid, step, s0..s{n-1}): paths of n states whose last one is at step; none crosses an object or a gap."""
    w = Window.partitionBy("oid").orderBy("step")
    cols = {f"s{n - 1 - i}": F.lag(state, i).over(w) if i else F.col(state) for i in range(n)}
    out = samples.select("oid", "step", *[cols[c].alias(c) for c in s(n)], (F.lag("step", n - 1).over(w) if n > 1 else F.col("step")).alias("_b"))
    return out.where(F.col("_b") == F.col("step") - (n - 1)).drop("_b")


def base_paths(samples: DataFrame, k: int, now: int, state: str = "cell") -> DataFrame:
    """(oid, s0..s{k-1}): each object's last k states at step `now`. Reads k steps only; no window."""
    recent = samples.where(F.col("step").between(now - k + 1, now))
    cols = [F.max(F.when(F.col("step") == now - k + 1 + i, F.col(state))).alias(f"s{i}") for i in range(k)]
    return recent.groupBy("oid").agg(*cols).where(" and ".join(f"{c} is not null" for c in s(k)))


def normalise(counts: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy(*s(k))
    return counts.withColumn("p", F.col("cnt") / F.sum("cnt").over(w))


def count_grams(samples: DataFrame, k: int, state: str = "cell") -> DataFrame:
    return grams(samples, k + 1, state).groupBy(*s(k + 1)).agg(F.count("*").alias("cnt"))


def learn(samples: DataFrame, k: int, state: str = "cell") -> DataFrame:
    """Maximum likelihood: shuffles samples by object once, then partial counts of grams, then counts by context."""
    if k < 1:
        raise ValueError("order must be at least 1")
    return normalise(count_grams(samples, k, state), k)


def merge(models: list[DataFrame], k: int) -> DataFrame:
    """One chain from several: counts add, probabilities follow."""
    each = [m.select(*s(k + 1), "cnt") for m in models]
    return normalise(reduce(DataFrame.unionByName, each).groupBy(*s(k + 1)).agg(F.sum("cnt").alias("cnt")), k)


def save(model: DataFrame, k: int, path: str) -> None:
    """Clustered by the suffix s1..sk, which every backward product joins on."""
    model.repartition(*s(k, 1)).sortWithinPartitions(*s(k, 1)).write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def with_stays(model: DataFrame, k: int) -> DataFrame:
    """Gives contexts that only end trajectories a move to their own last state, so their mass is not lost."""
    ends = model.select(*[F.col(f"s{i + 1}").alias(f"s{i}") for i in range(k)]).distinct()
    dead = ends.join(model.select(*s(k)).distinct(), s(k), "left_anti")
    stay = dead.select(*s(k), F.col(f"s{k - 1}").alias(f"s{k}"), F.lit(0).cast("long").alias("cnt"), F.lit(1.0).alias("p"))
    return model.select(*s(k + 1), "cnt", "p").unionByName(stay)


def _step(tensor: DataFrame, model: DataFrame, k: int) -> DataFrame:
    """One more step of (s0..s{k-1}, t0..t{k-1}, p), the contexts and the k states that are then the last."""
    t, u = [f"t{i}" for i in range(k)], [f"u{i}" for i in range(k)]
    move = model.select(*[F.col(f"s{i}").alias(t[i]) for i in range(k)], F.col(f"s{k}").alias("_e"), F.col("p").alias("_p"))
    moved = tensor.join(move, t).select(*s(k), *[F.col(t[j + 1]).alias(u[j]) for j in range(k - 1)], F.col("_e").alias(u[k - 1]), (F.col("p") * F.col("_p")).alias("p"))
    return moved.groupBy(*s(k), *u).agg(F.sum("p").alias("p")).select(*s(k), *[F.col(u[j]).alias(t[j]) for j in range(k)], "p")


def _one_step(model: DataFrame, k: int) -> DataFrame:
    return model.select(*s(k), *[F.col(f"s{i + 1}").alias(f"t{i}") for i in range(k)], "p")


def _ends(tensor: DataFrame, k: int) -> DataFrame:
    return tensor.groupBy(*s(k), F.col(f"t{k - 1}").alias("e")).agg(F.sum("p").alias("p"))


def n_step(model: DataFrame, k: int, n: int) -> DataFrame:
    """(s0..s{k-1}, last state e after n steps, p): the n-step tensor."""
    from ..lineage import cut

    now = _one_step(model, k)
    for i in range(2, n + 1):
        now = _step(now, model, k)
        if i % 8 == 0:
            now = cut(now, "n-step")
    return _ends(now, k)


def convergence(model: DataFrame, n_most: int, k: int = 1) -> DataFrame:
    """(n, mean_tv, max_tv): total variation between what a context leads to after n and after n + 1 steps. Each tensor
    is written once and the next one is one product with it."""
    from ..lineage import cut

    out, now = [], cut(_one_step(model, k), "n-step")
    for n in range(1, n_most + 1):
        after = cut(_step(now, model, k), "n-step")
        d = _ends(now, k).withColumnRenamed("p", "pa").join(_ends(after, k).withColumnRenamed("p", "pb"), [*s(k), "e"], "full_outer")
        tv = d.groupBy(*s(k)).agg((F.sum(F.abs(F.coalesce("pa", F.lit(0.0)) - F.coalesce("pb", F.lit(0.0)))) / 2).alias("tv"))
        out.append(tv.agg(F.lit(n).alias("n"), F.avg("tv").alias("mean_tv"), F.max("tv").alias("max_tv")))
        now = after
    return reduce(DataFrame.unionByName, out)


#: State classes of text: 0-25 letters, 26 accented letters, 27 space, 28 all else.
LETTERS = 29


def letters(documents: DataFrame) -> DataFrame:
    """(oid, step, cell): the class of every character of every text."""
    chars = documents.select(F.col("doc_id").alias("oid"), F.posexplode(F.split(F.lower(F.coalesce("text", F.lit(""))), "")).alias("step", "ch")).where(F.length("ch") > 0)
    code = F.ascii("ch")
    cls = F.when((code >= 97) & (code <= 122), code - 97).when(F.col("ch") == " ", 27).when(code > 191, 26).otherwise(28)
    return chars.select("oid", F.col("step").cast("long"), cls.cast("long").alias("cell"))


def roles(conversations: DataFrame) -> DataFrame:
    """(oid, step, cell): the role of every turn: 0 user, 1 assistant, 2 all else."""
    role = F.when(F.col("role") == "user", 0).when(F.col("role") == "assistant", 1).otherwise(2)
    return conversations.select(F.col("conv_id").alias("oid"), F.col("turn").cast("long").alias("step"), role.cast("long").alias("cell"))
