"""Whole predictive queries: prune, verify, answer."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import SIDE, GridSpec
from ..lineage import cut
from ..operators import baseline, prune
from ..operators import query as q
from ..operators.chain import learn, s, with_stays
from ..operators.verify import Verifier


@dataclass
class Engine:
    """A trained chain over a grid, the training samples that baselines learn from, and the test samples in the store."""

    samples: DataFrame
    training: DataFrame
    grid: GridSpec
    k: int = 2
    eps: float = 0.01
    max_lag: int = 12
    layout: str = "rows"
    _model: DataFrame | None = None
    _times: DataFrame | None = None

    @property
    def model(self) -> DataFrame:
        """The chain, written once: every product of every query reads it from there."""
        if self._model is None:
            self._model = cut(learn(self.training, self.k), "model")
        return self._model

    @property
    def times(self) -> DataFrame:
        """The travel-time grid, written once."""
        if self._times is None:
            self._times = cut(baseline.travel_times(self.training, self.max_lag), "travel-times")
        return self._times

    def candidates(self, queries: DataFrame, pruner: str = "markov") -> DataFrame:
        if pruner == "markov":
            return prune.candidates(self.samples, queries, prune.generate(self.model, self.k, queries, self.grid, self.eps, self.layout), self.k)
        if pruner == "max_speed":
            return baseline.max_speed(self.samples, queries, self.training)
        if pruner == "velocity":
            return baseline.velocity_one_shot(self.samples, queries, self.training, self.grid)
        if pruner == "travel_time":
            return baseline.travel_time(self.samples, queries, self.times, self.grid)
        if pruner == "none":
            return baseline.no_pruning(self.samples, queries)
        raise ValueError(pruner)

    def predictive_range(self, queries: DataFrame, verifier: Verifier, pruner: str = "markov", at_least: float = 0.5) -> DataFrame:
        """(query_id, oid, prob): candidates that the verifier finds probable enough. Pruning always comes first."""
        return verifier.apply(self.samples, self.candidates(queries, pruner), queries).where(F.col("prob") >= at_least)

    def predictive_knn(self, x: int, y: int, step_now: int, ahead: int, wanted: int, start_m: int = 1000) -> DataFrame:
        """(oid, distance_m, radius_m): the `wanted` objects with the least expected distance from a place, nearest first,
        equal ones by oid.

        The expectation is over the cells (their centres) where the chain sees an object after the steps; contexts that
        only end trajectories stay where they are. Objects whose recent path the chain has never seen have no
        expectation and are left out. Windows double, a job each, until they admit enough. An object that a window of
        half side h does not admit is expected at (1 - eps) h at least, so one more window makes sure of the nearest.
        """
        spark, k, half = self.samples.sparkSession, self.k, max(1, start_m // 2)
        # a stay may lead to a context that only other stays have; after k rounds none is new
        model = cut(reduce(lambda m, _: with_stays(m, k), range(k), self.model), "stays")
        schema = "query_id bigint, x_lo bigint, y_lo bigint, x_hi bigint, y_hi bigint, step_now bigint, step_target bigint"

        def window(half: int) -> tuple:
            return 0, max(0, x - half), max(0, y - half), min(SIDE, x + half), min(SIDE, y + half), step_now, step_now + ahead

        everywhere = spark.createDataFrame([(0, 0, 0, SIDE, SIDE, step_now, step_now + ahead)], schema)
        x_lo, y_lo, x_hi, y_hi = self.grid.bounds(F.col("cell"))
        far = F.hypot((x_lo + x_hi) / 2 - x, (y_lo + y_hi) / 2 - y)
        # the sums that carry probabilities back carry distances as well
        distances = prune.backward(model, k, q.region_cells(everywhere, self.grid).withColumn("p", far), ahead)
        seen = with_stays(self.model, k).select(*s(k)).distinct()
        distances = distances.join(seen, s(k), "left_semi")
        expected = cut(prune.at_present(self.samples, everywhere, k).join(distances, ["query_id", *s(k)]).select("oid", *s(k), F.col("p").alias("distance_m")), "expected")

        def admitted(half: int) -> DataFrame:
            asked = spark.createDataFrame([window(half)], schema)
            paths = prune.generate(model, k, asked, self.grid, self.eps, self.layout)
            return expected.join(paths, s(k), "left_semi").orderBy("distance_m", "oid").limit(wanted).select("oid", "distance_m")

        while True:
            whole = window(half)[1:5] == (0, 0, SIDE, SIDE)
            nearest = admitted(half)
            least = [r["distance_m"] for r in nearest.collect()]
            if whole or len(least) >= wanted:
                break
            half *= 2
        if not whole and least and least[-1] + 1 > (1 - self.eps) * half:  # a metre for rounding
            half = math.ceil((least[-1] + 1) / (1 - self.eps))
            nearest = admitted(half)
        return nearest.withColumn("radius_m", F.lit(half))
