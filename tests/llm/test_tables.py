"""Url filter, mixing and WARC: exact results, brute force, and odd inputs."""

import base64
import collections
import hashlib
import math
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from pathsieve.llm import mixing, queries, url_filter, warc

URLS = [
    "https://Example.COM/en/7?x=1", "http://a.example.com/en/8", "http://net/de/1", "http://example.net/de/8#a", "http://notexample.net/de/8", "https://x.org/es/", "https://x.org",
    "nothing", "", None, "http://h?q/en/", "ftp://b.com/en/", "http://com/en/7",
]
WANT = [
    ("example.com", "/en/7", "example.com/en/7", "allow"), ("a.example.com", "/en/8", "com/en/", "block"), ("net", "/de/1", "net/de/", "allow"), ("example.net", "/de/8", "example.net/de/8", "block"),
    ("notexample.net", "/de/8", "net/de/", "allow"), ("x.org", "/es/", "org/es/", "block"), ("x.org", "", None, None), ("", "", None, None), ("", "", None, None), ("", "", None, None),
    ("h", "", None, None), ("b.com", "/en/", "com/en/", "block"), ("com", "/en/7", "com/en/", "block"),
]


def test_rules(spark):
    df = spark.createDataFrame([(i, u) for i, u in enumerate(URLS)], "page_id bigint, url string")
    got = url_filter.judge(df, url_filter.UrlModel(prior=-6.0, rates={})).orderBy("page_id").collect()
    for r, (h, p, rule, verdict) in zip(got, WANT, strict=True):
        assert (r.host, r.path, r.rule, r.verdict) == (h, p, rule, verdict or "allow")


def test_trees_learn_held_out_urls(spark):
    rows = [(f"http://{'win' if i % 3 == 0 else 'site'}{i}.example.com/{'a/b/c/d?x=1&y=2&z=3' if i % 3 == 0 else 'page'}", int(i % 3 == 0)) for i in range(600)]
    model = url_filter.fit(spark.createDataFrame(rows[:400], "url string, label int"), trees=3)
    got = url_filter.judge(spark.createDataFrame(rows[400:], "url string, label int"), model, rules=[]).collect()
    assert sum((r.verdict == "block") == bool(r.label) for r in got) > 0.95 * len(got)
    empty = url_filter.fit(spark.createDataFrame([], "url string, label int"))
    assert empty.trees == [] and empty.prior < 0
    plan = url_filter.judge(spark.createDataFrame(rows, "url string, label int"), model)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


DOCS = [(1, "a b c", "s1", 9), (2, None, None, 9), (3, "", "s2", 9), (4, "x " * 50, "s1", 9), (4, "x " * 50, "s1", 9), (5, "long " * 5000, "s2", 9), (None, "q w", "s3", 9)]


def test_mixing_against_sql_and_limits(spark):
    df = spark.createDataFrame(DOCS + [(100 + i, "w " * (i % 90), f"src{i % 4}", 9) for i in range(400)], "doc_id bigint, text string, source string, size int")
    mixed = mixing.mix(df, columns=["doc_id"]).selectExpr("row.doc_id", "size", "source_size", "target", "size * copies taken").cache()
    got = mixed.toPandas()
    con = duckdb.connect()
    documents = df.toArrow()  # noqa: F841  the rows that the SQL reads
    want = con.sql(queries.OP10_SQL).fetchall()
    norm = lambda rows: sorted((str(r[0]), int(r[1]), int(r[2]), round(r[3], 6), int(r[4])) for r in rows)
    assert norm(mixed.collect()) == norm(want)
    total = got["size"].sum()
    per = got.drop_duplicates("source_size")
    assert (got["taken"] <= 2 * got["size"]).all() and (per["target"] <= 2 * per["source_size"] + 1e-9).all()
    assert abs(got["taken"].sum() - 1.5 * total) < 0.25 * total
    # each source of a whole table comes within 3 % or one document of its target
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    for r in mixing.mix(docs, columns=["source"]).groupBy("row.source").agg(F.max("target").alias("target"), F.sum(F.col("size") * F.col("copies")).alias("taken"), F.max("size").alias("largest")).collect():
        assert abs(r.taken - r.target) <= max(0.03 * r.target, r.largest)
    assert mixing.mix(df.limit(0)).count() == 0 and mixing.emit(mixing.mix(df.limit(0))).columns == df.columns


def test_mixing_keeps_columns_of_any_name_and_breaks_ties_by_content(spark):
    rows = [(1, f"same size {i}", "s", 7, i, {"k": i}) for i in range(9)] + [(2, None, None, 8, 1, None)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string, size int, _m_x int, row map<string,int>")
    out = mixing.emit(mixing.mix(df))
    assert out.columns == df.columns and out.schema == df.schema
    key = lambda r: (r.text or "", r._m_x)
    first = sorted(map(key, out.collect()))
    for _ in range(2):
        shuffled = spark.createDataFrame(random.sample(rows, len(rows)), df.schema).repartition(3)
        assert sorted(map(key, mixing.emit(mixing.mix(shuffled)).collect())) == first
    assert len(first) < 2 * len(rows)


def test_targets_fill_up(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 1000), (None, 100)], "source string, source_size bigint")
    t = {r.source: r.target for r in mixing.targets(sizes).collect()}
    assert t["a"] == 20.0 and abs(sum(t.values()) - 1.5 * 2110) < 1e-6 and t["b"] == 2 * t["c"] or t["b"] == 2000.0


PAGES = [(1, "http://a", "same"), (2, "http://b", "same"), (3, "http://c", "ünï\r\n\r\nWARC/1.1\r\nWARC-Type: response"), (4, None, None), (5, "http://e", ""), (6, "http://f", "x" * 300_000), (7, "http://g", "same")]


def test_warc_round_trip(spark, tmp_path):
    df = spark.createDataFrame(PAGES, "page_id bigint, url string, html string")
    got = {r.page_id: r for r in warc.round_trip(df).collect()}
    by = collections.defaultdict(list)
    for i, _, h in PAGES:
        by[h or ""].append(i)
    for i, _, h in PAGES:
        raw, lead = (h or "").encode(), max(by[h or ""])
        r = got[i]
        assert (r.payload_bytes, r.payload_digest) == (len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode())
        assert (r.record_type, r.refers_to) == (("response", None) if i == lead else ("revisit", lead))
    assert warc.round_trip(df.limit(0)).count() == 0


def test_warc_reading_skips_and_pushes_down(spark, tmp_path):
    warc.register(spark)
    path = str(tmp_path / "w")
    warc.write(spark.createDataFrame(PAGES, "page_id bigint, url string, html string"), path)
    r = spark.read.format("warc").load(path)
    assert r.count() == len(PAGES)
    assert r.where("record_type = 'revisit'").count() == 3
    assert {x.page_id for x in r.where("target_uri in ('http://a', 'http://c')").collect()} == {1, 3}
    lean = spark.read.format("warc").option("payload", "false").load(path)
    assert lean.where("payload is not null").count() == 0
    reader = warc.WarcReader({"path": path})
    from pyspark.sql.datasource import EqualTo, GreaterThan

    left = list(reader.pushFilters([EqualTo(("record_type",), "response"), GreaterThan(("page_id",), 2), EqualTo(("payload_bytes",), 3)]))
    assert len(left) == 1 and not reader.wanted({"warc-type": "revisit"})
    assert not reader.wanted({"warc-type": "response", "warc-record-id": "<urn:pathsieve:page:2>"}) and reader.wanted({"warc-type": "response", "warc-record-id": "<urn:pathsieve:page:3>"})
    assert {x.page_id for x in r.where("page_id >= 6").collect()} == {6, 7} and {x.page_id for x in lean.where("page_id in (1, 4)").collect()} == {1, 4}


def test_warc_pieces_read_each_record_once(spark, tmp_path):
    """Payloads that quote whole records are no records, wherever files are cut."""
    warc.register(spark)
    path = str(tmp_path / "r")
    quote = "x\r\n\r\n\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:pathsieve:page:999>\r\nContent-Length: 1\r\n\r\ny\r\n\r\n"
    warc.write(spark.createDataFrame([(i, f"http://{i}", f"page {i} " * 20 + quote * (i % 3)) for i in range(200)], "page_id bigint, url string, html string").coalesce(1), path)
    whole = spark.read.format("warc").load(path)
    assert sorted(r.page_id for r in whole.collect()) == list(range(200)) and whole.rdd.getNumPartitions() == 1
    warc.write_index(spark, path, piece=1000)
    cut = spark.read.format("warc").load(path)
    assert sorted(r.page_id for r in cut.collect()) == list(range(200)) and cut.rdd.getNumPartitions() > 20


def test_warc_damage_is_told(spark, tmp_path):
    warc.register(spark)
    path = tmp_path / "d"
    warc.write(spark.createDataFrame([(i, None, "abc") for i in range(3)], "page_id bigint, url string, html string").coalesce(1), str(path))
    file = next(f for f in path.iterdir() if f.name.startswith("part"))
    raw = file.read_bytes()
    for bad in (raw[:-30], raw[: len(raw) // 2], raw + b"junk\r\n\r\n", b"junk" + raw):
        file.write_bytes(bad)
        (path / f".{file.name}.crc").unlink(missing_ok=True)
        with pytest.raises(Exception, match="Damaged"):
            spark.read.format("warc").load(str(path)).collect()


def test_warc_odd_rows(spark):
    rows = [(1, "u", "a", 0), (1, "u", "a", 0), (None, None, "a", 0), (None, None, "n", 0), (None, "v", "n", 0), (3, "w", None, 0)]
    got = sorted(((r.page_id, r.record_type, r.refers_to) for r in warc.round_trip(spark.createDataFrame(rows, "page_id bigint, url string, html string, digest int")).collect()), key=repr)
    assert got == sorted([(1, "response", None), (1, "response", None), (None, "revisit", 1), (None, "response", None), (None, "response", None), (3, "response", None)], key=repr)


def test_warc_without_broadcasting_the_groups(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = spark.createDataFrame([(i, "u", f"body {i % 30 if i < 300 else i}") for i in range(900)], "page_id bigint, url string, html string")
        got = {r.page_id: (r.record_type, r.refers_to) for r in warc.round_trip(df).collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert all(got[i] == (("response", None) if i >= 270 else ("revisit", 270 + i % 30)) for i in range(900))


def test_base32(spark):
    raw = b"some bytes"
    got = spark.range(1).select(warc.base32(F.sha1(F.lit(raw)))).first()[0]
    assert got == base64.b32encode(hashlib.sha1(raw).digest()).decode()


def test_every_labelled_suffix_keeps_its_rate(spark):
    # 300 domains and sections of four rows each; a domain's rows all have one label, and nothing else tells them apart
    rows = [(f"http://d{i:03d}.{'com' if j % 2 else 'net'}/s{i:03d}/p", int(i % 2 == 0)) for i in range(300) for j in range(4)]
    df = spark.createDataFrame(rows, "url string, label int")
    model = url_filter.fit(df, depth=1, trees=1)
    assert {k: t.count() for k, t in model.rates.items()} == {"tld": 2, "domain": 600, "extension": 1, "section": 300}
    rates = {r.key: r.rate for r in model.rates["domain"].collect()}
    assert abs(rates["d299.net"] - 5 / 12) < 1e-12 and abs(rates["d298.com"] - 7 / 12) < 1e-12
    judged = url_filter.judge(df.withColumns({"_u_key": F.monotonically_increasing_id(), "Host": F.lit(1)}), model, rules=[])
    assert judged.columns == ["url", "label", "_u_key", "host", "path", "rule", "score", "verdict"]
    got = judged.collect()
    assert len(got) == len(rows) and all((r.verdict == "block") == bool(r.label) for r in got)


def test_entropy_reads_the_whole_url(spark):
    paths = ["/" + "a" * 2100, "/" + "a" * 2100 + "bcdefghij" * 40, "", "/é😀é", "/" + "ab" * 30_000]
    df = spark.createDataFrame([(i, f"http://x.y{p}") for i, p in enumerate(paths)], "i int, url string")
    host, path = url_filter.split_url(F.col("url"))
    got = {r.i: r.e for r in df.select("i", url_filter.lexical(F.col("url"), host, path)["entropy"].alias("e")).collect()}
    for i, p in enumerate(paths):
        n = len("x.y" + p)
        assert abs(got[i] - sum(c / n * math.log2(n / c) for c in collections.Counter("x.y" + p).values())) < 1e-9


def test_trees_against_brute_force(spark):
    """The first split of the first tree is the best one over all features and cuts, its leaves are Newton steps."""
    rng = random.Random(5)
    rows = [(f"http://h{rng.randrange(9)}.x.org/{'a/' * rng.randrange(6)}{rng.randrange(10 ** rng.randrange(1, 7))}", 0) for _ in range(300)]
    rows = [(u, int((u.count("/") > 5) ^ (rng.random() < 0.1))) for u, _ in rows]
    df = spark.createDataFrame(rows, "url string, label int")
    model = url_filter.fit(df, trees=1, depth=1, bins=64, rate=0.5, l2=1.0, least_rows=10)
    host, path = url_filter.split_url(F.col("_u_url"))
    base = df.selectExpr("url _u_url", "label").withColumns({"_u_host": host, "_u_path": path})
    seen = model.add_features(base, F.col("_u_url"), F.col("_u_host"), F.col("_u_path"), fold=url_filter._fold(F.col("_u_url"))).toPandas()
    p = seen["label"].mean()
    g, h = seen["label"].to_numpy() - p, 0 * seen["label"].to_numpy() + p * (1 - p)
    best = (0, None)
    for c in [c for c in seen.columns if c.startswith("_u_f_")]:
        x = seen[c].to_numpy()
        for cut in sorted(set(x)):
            low = x < cut
            if 10 <= low.sum() <= len(x) - 10:
                gain = g[low].sum() ** 2 / (h[low].sum() + 1) + g[~low].sum() ** 2 / (h[~low].sum() + 1)
                best = max(best, (gain, c.removeprefix("_u_f_"), cut, 0.5 * g[low].sum() / (h[low].sum() + 1), 0.5 * g[~low].sum() / (h[~low].sum() + 1)), key=lambda b: b[0])
    name, cut, low, high = model.trees[0]
    assert (name, low, high) == (best[1], pytest.approx(best[3]), pytest.approx(best[4])) and model.prior == pytest.approx(math.log(p / (1 - p)))
    judged = {r.url: r.score for r in url_filter.judge(df, model, rules=[]).collect()}
    odds = {r.url: model.prior + (low if r.x < cut else high) for r in model.add_features(base, F.col("_u_url"), F.col("_u_host"), F.col("_u_path")).selectExpr("_u_url url", f"_u_f_{name} x").collect()}
    assert all(judged[u] == pytest.approx(1 / (1 + math.exp(-odds[u]))) for u in judged)


def test_url_filter_odd_tables(spark):
    some = spark.createDataFrame([(1, "http://a.com/x"), (1, "http://a.com/x"), (None, None), (2, "http://b.org/" + "y" * 100_000)], "page_id bigint, url string")
    model = url_filter.fit(url_filter.labelled_by_rules(some))
    assert url_filter.judge(some.limit(0), model).count() == 0
    got = url_filter.judge(some, model).collect()
    assert len(got) == 4 and all(r.verdict in ("allow", "block") for r in got) and len({r.score for r in got if r.page_id == 1}) == 1
