"""Verification: any prediction function over the candidates' recent paths.

Each verifier turns (samples, candidates, queries) into (query_id, oid, prob); a result is what reaches a threshold.
All are column expressions and joins over all candidates at once.
"""

from __future__ import annotations

from dataclasses import dataclass
from typing import Protocol

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import curves
from ..functions.space import GridSpec
from ..lineage import cut
from . import prune
from . import query as q
from .chain import grams, s


class Verifier(Protocol):
    def apply(self, samples: DataFrame, candidates: DataFrame, queries: DataFrame) -> DataFrame:
        """(query_id, oid, prob) of the candidates."""


def _history(samples: DataFrame, candidates: DataFrame, queries: DataFrame, h: int) -> DataFrame:
    """Candidates with their query and their last h places x0,y0 (now), x1,y1 (one step ago), .."""
    wanted = candidates.join(queries, "query_id")
    back = wanted.select("query_id", "oid", F.explode(F.array(*[F.struct(F.lit(i).alias("i"), (F.col("step_now") - i).alias("step")) for i in range(h)])).alias("e")).select("query_id", "oid", "e.i", "e.step")
    seen = back.join(samples.select("oid", "step", "x", "y"), ["oid", "step"])
    places = seen.groupBy("query_id", "oid").agg(*[F.max(F.when(F.col("i") == i, F.col(c))).alias(f"{c}{i}") for i in range(h) for c in "xy"])
    return places.join(queries.withColumn("n", F.col("step_target") - F.col("step_now")), "query_id")


@dataclass
class LinearMotion:
    """Straight on at the velocity between the last two places."""

    def apply(self, samples, candidates, queries):
        p = _history(samples, candidates, queries, 2).where("x1 is not null and x0 is not null")
        at = p.withColumns({"px": F.expr("x0 + n * (x0 - x1)"), "py": F.expr("y0 + n * (y0 - y1)")})
        return at.select("query_id", "oid", F.expr("px >= x_lo and px < x_hi and py >= y_lo and py < y_hi").cast("double").alias("prob"))


@dataclass
class QuadraticMotion:
    """Least-squares parabola through the last h >= 3 places of each coordinate (exact for three)."""

    h: int = 3

    def apply(self, samples, candidates, queries):
        h = self.h
        t = -np.arange(h)  # place i was i steps ago
        fit = np.linalg.pinv(np.stack([np.ones(h), t, t**2], axis=1))  # coefficients as sums over places
        p = _history(samples, candidates, queries, h).where(" and ".join(f"x{i} is not null" for i in range(h)))
        at = lambda c: sum((F.col(f"{c}{i}") * (float(fit[0, i]) + F.col("n") * float(fit[1, i]) + F.col("n") * F.col("n") * float(fit[2, i])) for i in range(h)), F.lit(0.0))
        placed = p.withColumns({"px": F.round(at("x"), 6), "py": F.round(at("y"), 6)})
        return placed.select("query_id", "oid", F.expr("px >= x_lo and px < x_hi and py >= y_lo and py < y_hi").cast("double").alias("prob"))


@dataclass
class Truth:
    """The held-out place itself."""

    def apply(self, samples, candidates, queries):
        return candidates.join(q.truth(samples, queries), ["query_id", "oid"], "left_semi").withColumn("prob", F.lit(1.0))


@dataclass
class PatternMatch:
    """Where objects went n steps after the longest frequent suffix of the own path: share of them in the region."""

    training: DataFrame
    grid: GridSpec
    longest: int = 3
    support: int = 2

    def apply(self, samples, candidates, queries):
        n_of = queries.select("query_id", "step_now", (F.col("step_target") - F.col("step_now")).alias("n"))
        region = q.region_cells(queries, self.grid).select("query_id", F.col("cell").alias("_e"))
        later = self.training.select("oid", F.col("step").alias("_later"), F.col("cell").alias("_e"))
        out = None
        for k in range(self.longest, 0, -1):
            own = candidates.join(n_of.drop("step_now"), "query_id").join(prune.at_present(samples, queries, k), ["query_id", "oid"]).select("query_id", "oid", "n", *s(k))
            # only the history of paths that some candidate has, with the horizons that are asked of them
            asked = own.select("n", *s(k)).distinct()
            hist = grams(self.training, k).join(asked, s(k)).withColumn("_later", F.col("step") + F.col("n")).join(later, ["oid", "_later"]).groupBy("n", *s(k), "_e").agg(F.count("*").alias("c"))
            total = hist.groupBy("n", *s(k)).agg(F.sum("c").alias("total")).where(F.col("total") >= self.support)
            in_region = hist.join(region, "_e").groupBy("query_id", "n", *s(k)).agg(F.sum("c").alias("hit"))
            found = own.join(total, ["n", *s(k)]).join(in_region, ["query_id", "n", *s(k)], "left").select("query_id", "oid", (F.coalesce("hit", F.lit(0)) / F.col("total")).alias("prob"))
            out = found if out is None else out.unionByName(found.join(out, ["query_id", "oid"], "left_anti"))
        return out


@dataclass
class ForwardChain:
    """Pushes each candidate's own path forward through the order-k chain: the exact chain probability, which the
    backward recurrence must equal."""

    model: DataFrame
    k: int
    grid: GridSpec

    def apply(self, samples, candidates, queries):
        k = self.k
        n_of = queries.select("query_id", (F.col("step_target") - F.col("step_now")).alias("n"))
        now = candidates.join(n_of, "query_id").join(prune.at_present(samples, queries, k), ["query_id", "oid"]).select("query_id", "oid", "n", *s(k), F.lit(1.0).alias("p"))
        move = self.model.select(*s(k), F.col(f"s{k}").alias("_e"), F.col("p").alias("_p"))
        done, most = None, queries.agg(F.max(F.col("step_target") - F.col("step_now"))).first()[0] or 0
        for i in range(most + 1):
            here = now.where(F.col("n") == i).select("query_id", "oid", F.col(f"s{k - 1}").alias("cell"), "p")
            done = here if done is None else done.unionByName(here)
            if i < most:
                moved = now.where(F.col("n") > i).join(move, s(k)).select("query_id", "oid", "n", *[F.col(f"s{j + 1}").alias(f"u{j}") for j in range(k - 1)], F.col("_e").alias(f"u{k - 1}"), (F.col("p") * F.col("_p")).alias("p"))
                now = moved.groupBy("query_id", "oid", "n", *[f"u{j}" for j in range(k)]).agg(F.sum("p").alias("p")).select("query_id", "oid", "n", *[F.col(f"u{j}").alias(f"s{j}") for j in range(k)], "p")
                if i % 8 == 7:
                    now = cut(now, "forward")
        region = q.region_cells(queries, self.grid).select("query_id", "cell")
        inside = done.join(region, ["query_id", "cell"]).groupBy("query_id", "oid").agg(F.sum("p").alias("prob"))
        return candidates.join(inside, ["query_id", "oid"], "left").select("query_id", "oid", F.coalesce("prob", F.lit(0.0)).alias("prob"))


@dataclass
class HiddenMarkov:
    """Hidden state: the true cell; what is seen: the sampled cell, off by at most one cell a side with a weight by
    distance. A forward filter over the last h samples gives each object's belief, a few rows (cell, p).

    Where the belief leads in n steps of the order-1 chain is not pushed forward for each object: the chain runs
    backwards from the region once for all of them, and the answer is the sum of belief times that. A step without a
    sample moves the belief on; a sample that the belief rules out starts it anew; without samples prob is 0.
    """

    model: DataFrame
    grid: GridSpec
    h: int = 4
    blur: tuple = (1.0, 0.5, 0.25)
    layout: str = "rows"

    def apply(self, samples, candidates, queries):
        key = ["query_id", "oid"]
        wanted = candidates.join(queries.select("query_id", "step_now"), "query_id")
        move = self.model.select(F.col("s0").alias("cell"), F.col("s1").alias("_to"), F.col("p").alias("_p"))
        belief = None
        for back in range(self.h - 1, -1, -1):
            seen = self._weights(wanted.withColumn("step", F.col("step_now") - back).join(samples.select("oid", "step", "cell"), ["oid", "step"]).select(*key, "cell"))
            if belief is None:
                every = seen.withColumn("p", F.lit(0.0))
            else:
                led = belief.join(move, "cell").select(*key, F.col("_to").alias("cell"), (F.col("p") * F.col("_p")).alias("p"), F.lit(None).cast("double").alias("w"))
                every = led.unionByName(seen.withColumn("p", F.lit(0.0)))
            belief = self._updated(every, key)
            if back % 3 == 0:
                belief = cut(belief, "belief")
        ahead = queries.select("query_id", (F.col("step_target") - F.col("step_now")).alias("n"))
        later = ahead.where("n > 0")
        regions = q.region_cells(queries, self.grid)
        there = prune.backward(self.model, 1, regions, later, self.layout, self.grid.states).select("query_id", F.col("s0").alias("cell"), F.col("p").alias("_in"))
        here = regions.join(ahead.where("n = 0"), "query_id", "left_semi").select("query_id", "cell", F.col("p").alias("_in"))
        found = belief.join(there.unionByName(here), ["query_id", "cell"]).groupBy(*key).agg(F.sum(F.col("p") * F.col("_in")).alias("prob"))
        return candidates.join(found, key, "left").select(*key, F.coalesce("prob", F.lit(0.0)).alias("prob"))

    def _weights(self, seen: DataFrame) -> DataFrame:
        """(query_id, oid, cell, w): the cells that each sample may stand for."""
        g, curve = self.grid.g, self.grid.curve
        c, r = curves.col_row(curve, F.col("cell"), g)
        near = F.explode(F.array(*[F.struct(F.lit(i).alias("c"), F.lit(j).alias("r"), F.lit(float(self.blur[abs(i) + abs(j)])).alias("w")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
        spots = seen.withColumns({"_c": c, "_r": r}).select("query_id", "oid", "_c", "_r", near.alias("d")).select("query_id", "oid", (F.col("_c") + F.col("d.c")).alias("_c"), (F.col("_r") + F.col("d.r")).alias("_r"), "d.w")
        inside = spots.where((F.col("_c") >= 0) & (F.col("_c") < g) & (F.col("_r") >= 0) & (F.col("_r") < g))
        return inside.select("query_id", "oid", curves.cell_id(curve, F.col("_c"), F.col("_r"), g).alias("cell"), "w")

    @staticmethod
    def _updated(every: DataFrame, key: list[str]) -> DataFrame:
        """(key, cell, p) of rows with what the last belief leads to (p) and what was just seen (w). One shuffle by object:
        the sum by cell and the window share it."""
        dealt = every.repartition(*key).groupBy(*key, "cell").agg(F.sum("p").alias("p"), F.max("w").alias("w"))
        w = Window.partitionBy(*key)
        both = F.sum(F.col("p") * F.coalesce("w", F.lit(0.0))).over(w)
        sums = dealt.withColumns({"_both": both, "_seen": F.sum("w").over(w)})
        p = F.when(F.col("_seen").isNull(), F.col("p")).when(F.col("_both") > 0, F.col("p") * F.col("w") / F.col("_both")).otherwise(F.col("w") / F.col("_seen"))
        return sums.select(*key, "cell", p.alias("p")).where("p > 0")
