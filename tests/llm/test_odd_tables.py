"""Empty tables, repeated rows, very long texts, clashing columns and large groups, operator by operator."""

import collections
import random
import zlib

import numpy as np
import pytest

from pathsieve.llm import dac, embedding_dedup, katz, media, minhash_dedup, mixing, packing, tokens, toxicity


def groups(rows):
    return {r.doc_id: r.component_id for r in rows}


def brute_groups(docs, similarity=0.8):
    sets = {}
    for i, t in docs:
        w = (t or "").encode().lower().split()
        n = min(5, len(w))
        many = collections.Counter(tuple(w[j : j + n]) for j in range(len(w) - n + 1 if w else 0))
        bag = [(s, j) for s, c in many.items() for j in range(c)]
        sets[i] = frozenset(bag)
    root, text = {i: i for i in sets}, {i: t or "" for i, t in docs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            one, two = sets[a], sets[b]
            if (text[a] == text[b]) or (one and two and len(one & two) / len(one | two) >= similarity):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {i: find(i) for i in ids}


@pytest.mark.parametrize("block", [4, 512])
def test_near_copies_of_a_text_that_is_not_their_hub(spark, monkeypatch, block):
    """Copies are near their original, which has the largest id, but mostly not near each other: one component, found
    over all pairs of large buckets, whatever the size of blocks."""
    monkeypatch.setattr(minhash_dedup, "BLOCK", block)
    rng = random.Random(3)
    base = [f"w{i}" for i in range(150)]
    docs = []
    for i in range(70):
        t = list(base)
        for _ in range(3):
            t[rng.randrange(150)] = f"x{rng.randrange(10_000)}"
        docs.append((i, " ".join(t)))
    docs += [(500, " ".join(base)), (501, " ".join(base[:40] * 4)), (502, " ".join(base[:40] * 5)), (503, "  "), (504, None), (505, "long " * 60_000 + "end"), (506, "long " * 60_000 + "END")]
    got = groups(minhash_dedup.near_duplicates(spark.createDataFrame(docs + docs[:3], "doc_id bigint, text string").repartition(5)).collect())
    assert got == brute_groups(docs)
    assert len({got[i] for i in range(70)} | {got[500]}) < 10 and got[505] == got[506] == 505


def test_keep_first_with_clashing_columns_and_empty_tables(spark):
    df = spark.createDataFrame([(1, "a b c", 5, "k"), (1, "a b c", 5, "k"), (2, "A b C", 6, "l"), (3, None, 7, None), (None, "x", 8, None)], "doc_id bigint, text string, kept_id int, rep string")
    out = minhash_dedup.keep_first(df)
    assert out.columns == df.columns and sorted((r.doc_id or 0, r.kept_id) for r in out.collect()) == [(0, 8), (1, 5), (3, 7)]
    assert minhash_dedup.keep_first(df.limit(0)).count() == 0 and minhash_dedup.near_duplicates(df.limit(0)).count() == 0


def test_embeddings(spark):
    rng = np.random.default_rng(1)
    x = rng.standard_normal(16).tolist()
    y = (np.array(x) * 2).tolist()
    rows = [(1, x, 0, "a"), (1, x, 0, "a"), (2, y, 0, "b"), (3, x, None, "c"), (4, None, 0, "d"), (5, [0.0] * 16, 0, "e"), (6, [*x[:15], float("nan")], 0, "f"), (7, [], 0, "g"), (None, x, 0, "h"), (8, x[:8], 0, "i"), (9, x, 1, "j")]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, label int, rep string")
    got = [(r.vec_id, r.n_links, r.component_id) for r in embedding_dedup.near_duplicates(df).collect()]
    assert sorted(got, key=repr) == sorted([(1, 2, 1), (1, 2, 1), (2, 2, 1), (3, 0, 3), (4, 0, 4), (5, 0, 5), (6, 0, 6), (7, 0, 7), (None, 0, None), (8, 0, 8), (9, 0, 9)], key=repr)
    assert embedding_dedup.near_duplicates(df.limit(0)).count() == 0


def test_media(spark):
    df = spark.createDataFrame([(1, None, b"junk"), (1, "x", None)], "doc_id bigint, text string, rgb binary")
    assert media.round_trip(df.limit(0)).count() == 0
    got = media.round_trip(df).collect()
    assert sorted((r.n_bytes, r.payload_bytes) for r in got) == [(0, 64), (1, 64)]
    again = media.decode_column(df.withColumnRenamed("rgb", "media").withColumn("rgb", df.doc_id), "media")
    assert again.columns == ["doc_id", "text", "media", "rgb_height", "rgb_width", "rgb"] and {r.rgb for r in again.collect()} == {None}
    assert media.decode_column(df.limit(0), "rgb", "t").count() == 0
    with pytest.raises(ValueError):
        media.decode_column(df, "rgb")


def test_token_files_of_a_text_cut_into_pieces(spark, monkeypatch):
    monkeypatch.setattr(tokens, "TOGETHER", 7)
    text = " ".join(f"word{i % 13}, Über{i}" for i in range(60))
    from tokenizers import Tokenizer

    ids = np.array(Tokenizer.from_file(tokens.word_bpe()).encode(text, add_special_tokens=False).ids + [1], "<u4")
    some = [text.encode(), b"", b"one two", text.encode()]
    for most in (5, 10_000):
        got = tokens.Encoder(tokens.word_bpe(), most=most).encode_many(some)
        assert (got[0] == ids).all() and (got[3] == ids).all() and got[1].tolist() == [1]
    df = spark.createDataFrame([(3, "w " * 250_000, 1), (1, None, 1), (1, None, 1)], "doc_id bigint, text string, start int")
    rows = sorted(dac.round_trip(df, tokens.word_bpe()).collect(), key=lambda r: r.start)
    long = np.array(Tokenizer.from_file(tokens.word_bpe()).encode("w " * 250_000, add_special_tokens=False).ids + [1], "<u4")
    assert [(r.doc_id, r.n_tokens) for r in rows] == [(1, 1), (1, 1), (3, len(long))] and rows[-1].ids_crc32 == zlib.crc32(long.tobytes())


def test_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id bigint, text string, source string")
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    model = toxicity.fit(toxicity.training_sample(docs, labels))
    assert toxicity.score(docs, model).count() == 0 and toxicity.keep_clean(docs, model).count() == 0
    assert toxicity.score(spark.createDataFrame([(1, None), (2, "")], "doc_id bigint, text string"), model).where("score < 0.01").count() == 2
    assert packing.pack(docs, tokens.word_bpe()).count() == 0 and katz.score(docs).count() == 0 and mixing.mix(docs).count() == 0
