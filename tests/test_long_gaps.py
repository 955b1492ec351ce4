"""Objects that are not seen for years: a place times the microseconds of such a gap does not fit in 64 bits."""

import duckdb
import pytest

from pathsieve import catalogue
from pathsieve.sources import motion

SF = "/root/testdata/sf0.001"


def test_resample_is_exact_across_years(spark):
    rec = [(1, 13, 49_999, 0), (1, 2301 * motion.DAY + 7, 46_001, 49_998), (2, 0, 50_000 * 10**12, 3), (2, 365 * motion.DAY + 1, -(10**18), 2), (3, 5, 49_999, 49_999), (3, 8_000 * motion.DAY, 0, 0), (3, 8_001 * motion.DAY, 49_999, 1)]
    delta = 60 * motion.DAY
    want = {}
    for (o, us, *a), (p, us1, *b) in zip(rec, rec[1:]):
        for step in range(-(-us // delta), -(-us1 // delta) if o == p else 0):
            each = [u * (us1 - step * delta) + v * (step * delta - us) for u, v in zip(a, b)]
            want[o, step] = tuple(abs(e) // (us1 - us) * (1 if e >= 0 else -1) for e in each)  # div cuts towards zero
    df = spark.createDataFrame(rec, "oid bigint, us bigint, x bigint, y bigint")
    assert {(r.oid, r.step): (r.x, r.y) for r in motion.resample(df, delta).collect()} == want and len(want) > 150
    short = {(r.oid, r.step): (r.x, r.y) for r in motion.resample(df, delta, max_gap_us=1000 * motion.DAY).collect()}
    assert short == {k: v for k, v in want.items() if k[0] == 2}


@pytest.fixture(scope="module")
def long_gaps(tmp_path_factory):
    """Orders of the smallest tables, and a test and a training customer at the far borders who return after 2,404 days."""
    path = f"{tmp_path_factory.mktemp('gaps')}"
    more = ", ".join(f"({10**6 + 2 * c + i}, {c}, 'O', {p}, TIMESTAMP '{d}', '3-MEDIUM')" for c in (1004, 1045) for i, (p, d) in enumerate(((490_000.0, "1995-01-01"), (1_000.0, "2001-08-01"))))
    duckdb.sql(f"COPY (SELECT * FROM '{SF}/orders.parquet' UNION ALL SELECT * FROM (VALUES {more})) TO '{path}/orders.parquet' (FORMAT parquet)")
    return path


def wide(sql: str) -> str:
    """The query's SQL with products of the interpolation in 128 bits: as it is, it stops at such gaps."""
    out = sql.replace("((x * (us1", "((x::HUGEINT * (us1").replace("((y * (us1", "((y::HUGEINT * (us1").replace("+ x1 * (", "+ x1::HUGEINT * (").replace("+ y1 * (", "+ y1::HUGEINT * (")
    assert out.count("::HUGEINT") == 4 * sql.count("places AS (")
    return out


NAMES = [
    "resample_orders_60d",
    "compare_second_city",
    "metrics_by_grid_16_second_city",
    "metrics_by_interval_120d",
    "metrics_by_interval_30d",
    "metrics_by_interval_90d",
    "windows_second_city",
    "metrics_by_grid_64_second_city",
    "metrics_by_eps_second_city",
    "occupancy_second_city",
    "horizons_second_city",
    "metrics_by_order_second_city",
]


@pytest.mark.parametrize("name", NAMES)
def test_queries_across_years(spark, long_gaps, name):
    db = duckdb.connect()
    db.sql(f"CREATE VIEW orders AS SELECT * FROM '{long_gaps}/orders.parquet'")
    got = catalogue.queries()[name](spark, long_gaps)
    cols = sorted(got.columns)
    plain = lambda v: v if v is None or isinstance(v, str) else float(v)
    want = db.sql(f"SELECT {', '.join(cols)} FROM ({wide(catalogue.oracle_sql()[name])})").fetchall()
    mine = sorted((tuple(map(plain, r)) for r in got.select(*cols).collect()), key=repr)
    assert mine and mine == sorted((tuple(map(plain, r)) for r in want), key=repr)
