"""Travel times: the last departure before each arrival, without a table of all pairs of an object."""

import collections
import random

from pathsieve import catalogue
from pathsieve.operators import baseline


def test_travel_times_hold_no_table_of_pairs(spark):
    rnd, rows = random.Random(5), []
    for oid in range(30):
        step = 0
        for _ in range(40):
            step += rnd.choice((1, 1, 1, 1, 2, 9))
            rows.append((oid, step, rnd.randrange(4)))  # objects stay, return and are lost from sight
    at = collections.defaultdict(dict)
    for o, t, c in rows:
        at[o][t] = c
    times = baseline.travel_times(spark.createDataFrame(rows, "oid bigint, step bigint, cell bigint"), 6)
    want = collections.defaultdict(list)
    for seen in at.values():
        for j, to in seen.items():
            if seen.get(j - 1, to) != to:
                last = {seen[t]: t for t in range(j - 6, j) if t in seen}
                for c, t in last.items():
                    if c != to:
                        want[c, to].append(j - t)
    got = {(r.cell_from, r.cell_to): (r.n, round(r.mean_steps, 9)) for r in times.collect()}
    assert got == {k: (len(v), round(sum(v) / len(v), 9)) for k, v in want.items()} and len(got) == 12
    # groups by object, moment and pair of cells would be as many as all pairs
    assert "Aggregate(keys=[oid" not in times._jdf.queryExecution().executedPlan().toString()


def test_a_sweep_over_horizons_holds_no_table_of_pairs(spark, monkeypatch):
    """as the horizons are answered, with their longest lag."""
    asked, times = [], baseline.travel_times
    monkeypatch.setattr(baseline, "travel_times", lambda *a: asked.append(times(*a)) or asked[-1])
    catalogue.queries()["horizons_second_city"](spark, "/root/testdata/sf0.001")
    assert len(asked) == 1 and "Aggregate(keys=[oid" not in asked[0]._jdf.queryExecution().executedPlan().toString()
