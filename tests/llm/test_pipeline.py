"""The pipeline's stages keep what they should and pass on the columns of documents; the whole run against SQL and a
tokenizer of whole texts."""

import collections
import zlib

import duckdb
import numpy as np
import pytest

import corpus_pipeline
from pathsieve.llm import queries, tokens, toxicity
from pathsieve.llm.common import table


def test_stages(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    n = None
    for name, stage in corpus_pipeline.STAGES[:3]:
        out = stage(spark, docs, sf).cache()
        if name != "mixing":
            assert out.columns == docs.columns and out.count() <= docs.count() and out.select("doc_id").distinct().count() == out.count()
        else:
            assert out.groupBy("doc_id").count().agg({"count": "max"}).first()[0] <= 2
        n, docs = out.count(), out
    assert n > 0 and corpus_pipeline.ORACLE_SQL is None
    pieces = corpus_pipeline.STAGES[3][1](spark, docs, sf)
    assert pieces.where("length < 1 or offset < 0 or offset + length > 2048").count() == 0


@pytest.mark.parametrize("sf", ["/root/testdata/sf0.001", "/root/testdata/sf0.01"])
def test_run_against_sql_and_whole_texts(spark, sf):
    from tokenizers import Tokenizer

    docs = table(spark, sf, "documents")
    model = toxicity.fit(toxicity.training_sample(docs.select("doc_id", "text"), table(spark, sf, "labels")))
    clean = {r.doc_id for r in toxicity.score(docs.select("doc_id", "text"), model).where("score < 0.7").collect()}
    con = duckdb.connect()
    con.sql(f"CREATE TABLE whole AS SELECT * FROM '{sf}/documents.parquet'")
    con.execute("CREATE TABLE clean AS SELECT unnest(?) AS doc_id", [sorted(clean)])
    con.sql("CREATE TABLE documents AS SELECT * FROM whole SEMI JOIN clean USING (doc_id)")
    kept = [r[0] for r in con.sql(f"SELECT doc_id FROM ({queries.OP9_SQL}) WHERE kept").fetchall()]
    con.execute("CREATE TABLE kept AS SELECT unnest(?) AS doc_id", [kept])
    con.sql("CREATE TABLE rest AS SELECT * FROM documents SEMI JOIN kept USING (doc_id)")
    con.sql("DROP TABLE documents")
    con.sql("ALTER TABLE rest RENAME TO documents")
    # texts without words add none to what is taken, so how often they come is left open
    copies = {i: (t // n if n else None) for i, t, n in con.sql(f"SELECT doc_id, taken, size FROM ({queries.OP10_SQL})").fetchall()}
    texts = dict(con.sql("SELECT doc_id, coalesce(text, '') FROM documents").fetchall())
    encode = Tokenizer.from_file(tokens.word_bpe()).encode

    got = collections.defaultdict(list)
    for r in corpus_pipeline.run(spark, sf).collect():
        got[r.doc_id].append(r)
    assert set(got) <= set(texts)
    for i, times in copies.items():
        ids = np.array(encode(texts[i], add_special_tokens=False).ids + [1], "<u4")
        pieces = got.get(i, [])
        if times is not None:
            assert sum(r.length for r in pieces) == times * len(ids)
        assert all(r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes()) for r in pieces)
        # each copy's ids lie in exactly one piece each
        cover = collections.Counter(p for r in pieces for p in range(r.start, r.start + r.length))
        assert len(set(cover.values())) <= 1
    for rows in by_sequence(got).values():
        at = 0
        for offset, length in sorted(rows):
            assert offset == at and at + length <= 2048
            at += length


def by_sequence(got):
    out = collections.defaultdict(list)
    for rows in got.values():
        for r in rows:
            out[r.sequence_id].append((r.offset, r.length))
    return out


def test_odd_rows_pass_all_stages(spark, tmp_path):
    rows = [(1, None, "en", "a", 0, "x"), (2, "", None, None, 0, "x"), (3, "some plain words " * 30, "en", "a", 1, None), (3, "some plain words " * 30, "en", "a", 1, None), (None, "no id at all", "en", "b", 1, "y"), (4, "z " * 40_000, "de", "b", 1, "y")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, _k_id string")
    spark.createDataFrame([(3, 1, 0)], "doc_id bigint, quality int, toxic int").coalesce(1).write.parquet(str(tmp_path / "labels.parquet"))
    for some in (docs, docs.limit(0)):
        now = some
        for _, stage in corpus_pipeline.STAGES[:3]:
            now = stage(spark, now, str(tmp_path)).cache()
            assert now.columns == docs.columns
        pieces = corpus_pipeline.STAGES[3][1](spark, now, str(tmp_path)).collect()
        assert {r.doc_id for r in pieces} <= {1, 2, 3, 4, None} and bool(pieces) == bool(some.count())


def test_names():
    assert [n.split("_")[0] for n in queries.queries()] == [f"op{i}" for i in range(1, 11)]
