"""Toxicity, media, near duplicates, scoring, token files and packing on small inputs, against brute force."""

import collections
import hashlib
import itertools
import math
import random
import zlib

import numpy as np
import pytest

from pathsieve.llm import dac, embedding_dedup, jpeg, katz, media, minhash_dedup, packing, tokens, toxicity
from pathsieve.llm.common import Ids, components

ODD = [(1, None), (2, ""), (3, "   "), (4, "one two"), (5, "the end of a longer text, with words"), (5, "the end of a longer text, with words"), (6, "ß" * 3000 + " <|endoftext|> x"), (None, "no id")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, "doc_id bigint, text string")


def damerau_free(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        before, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, before + (x != y))
    return row[-1]


def test_automaton_equals_edit_distance():
    rng = random.Random(3)
    trie = toxicity.Trie()
    terms = {"".join(rng.choice("abc") for _ in range(rng.randint(2, 7))) for _ in range(30)}
    for t in terms:
        trie.add(t, 1.0, False)
    for _ in range(200):
        w = "".join(rng.choice("abc") for _ in range(rng.randint(1, 8)))
        for most in (1, 2):
            best = min(damerau_free(w, t) for t in terms)
            found = trie.near(w, most)
            assert (found[0] if found else None) == (best if best <= most else None)


def test_scanner_context_and_misspellings():
    m = toxicity.ToxicModel(terms=[("pathetic", 4.0, False), ("vequ", 3.0, True)], bias=-4, slope=2)
    scan = m.scanner()
    plain = scan.evidence(b"what a pathetic thing")[0]
    assert scan.evidence(b"what a pathetik thing")[0] == pytest.approx(0.75 * plain)
    assert scan.evidence(b"what a p4thetic thing")[0] == plain
    assert scan.evidence("ici vequté là".encode())[0] == 3.0
    assert scan.evidence(b'he said "pathetic" today')[0] < plain < scan.evidence(b"you are pathetic")[0]
    assert scan.evidence(b"")[0] == 0.0


def test_toxicity_learns_and_leaves_clean_texts(spark, odd):
    rng = random.Random(1)
    words = ["".join(rng.choice("aeioulmnrst") for _ in range(rng.randint(2, 8))) for _ in range(400)]
    rows = []
    for i in range(900):
        t = [rng.choice(words) for _ in range(60)]
        if i % 6 == 0:
            t[10:12] = ["zorgblat", "wumpfexx"] if i % 12 else ["zorgblat", "zorgblat"]
        rows.append((i, " ".join(t), int(i % 6 == 0)))
    sample = spark.createDataFrame([(t, y) for _, t, y in rows[:600]], "text string, toxic int")
    model = toxicity.fit(sample)
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows[600:]], "doc_id bigint, text string")
    got = {r.doc_id: r.score for r in toxicity.score(docs, model).collect()}
    assert all((got[i] >= 0.7) == bool(y) for i, _, y in rows[600:])
    kept = toxicity.keep_clean(docs, model)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {i for i, _, y in rows[600:] if not y}
    assert toxicity.score(odd, model).count() == len(ODD)
    assert toxicity.score(odd, toxicity.fit(sample.limit(0))).where("score >= 0.7").count() == 0


def test_jpeg_payloads(spark, odd):
    rng = np.random.default_rng(2)
    for n in (0, 1, 64, 383, 384, 385, 4000, jpeg.MAX_UNITS * 384 + 5):
        p = media.padded(rng.integers(0, 256, n, dtype=np.uint8).tobytes())
        assert jpeg.load(jpeg.store(p)) == p
    by = collections.defaultdict(set)
    for r in media.round_trip(odd).collect():
        raw = (dict(ODD).get(r.doc_id) or "").encode()
        p = raw + b"\0" * (max(64, -(-len(raw) // 64) * 64) - len(raw))
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        by[raw].add((r.media_sha256, r.feature))
    assert all(len(v) == 1 for v in by.values())


def _scan(bits, comp, first, last, high, low):
    return jpeg._scan_marker(comp, first, last, high, low) + jpeg._packed(np.array(bits, np.uint8))


def test_jpeg_general_scans():
    """A grey picture of two blocks whose scans use runs, end-of-band runs, refinement of zeros and no restarts."""
    num = jpeg._number_bits
    dc, ac = jpeg.Table.of({0: 2, 2: 2, 3: 2}), jpeg.Table.of({0x01: 2, 0x21: 2, 0x00: 3, 0x10: 3})
    code = lambda t, s: num(*t.codes[s])
    head = b"\xff\xd8" + jpeg._marker(0xDB, b"\0" + b"\1" * 64) + jpeg._marker(0xC2, bytes([8, 0, 8, 0, 16, 1, 1, 0x11, 0])) + jpeg._table_marker(0, dc) + jpeg._table_marker(0x10, ac)
    s1 = _scan(code(dc, 3) + num(5, 3) + code(dc, 2) + num(1, 2), 1, 0, 0, 0, 1)  # 5, then -2 less: 3
    s2 = _scan(code(ac, 0x01) + [1] + code(ac, 0x21) + [0] + code(ac, 0x10) + [0], 1, 1, 63, 0, 1)  # 1, two zeros, -1; both blocks end
    # refinement: block 0 corrects +1 -> 3, adds a new -1 after one zero, corrects at its end; block 1 gets a new +1
    t = jpeg.Table.of({0x11: 2, 0x01: 2, 0x00: 2})
    s3 = jpeg._table_marker(0x10, t) + _scan(code(t, 0x11) + [0] + [1] + code(t, 0x00) + [1] + code(t, 0x01) + [1] + code(t, 0x00), 1, 1, 63, 1, 0)
    image, _ = jpeg.decode(head + s1 + s2 + s3 + b"\xff\xd9")
    c = image.components[0].coefficients[0]
    assert c[0, 0] == 10 and c[1, 0] == 6
    assert c[0, 1:6].tolist() == [3, 0, -1, -3, 0] and c[1, 1:4].tolist() == [1, 0, 0]
    assert image.rgb().shape == (8, 16, 3)
    with pytest.raises(jpeg.JpegError):
        jpeg.decode(head + s1)


def test_misspellings_by_each_terms_own_limits():
    # two edits away from both: the longer one may have two, the shorter and stronger one may not
    scan = toxicity.ToxicModel(terms=[("abcdefgh", 4.0, False), ("abcdefxyz", 1.0, False)]).scanner()
    assert scan.trie.near("abcdefxh", 2)[1] == "abcdefgh" and scan.fuzzy("abcdefxy")[0] == "abcdefxyz"
    scan = toxicity.ToxicModel(terms=[("abcdefgh", 4.0, False), ("abcdefijk", 1.0, False)]).scanner()
    assert scan.trie.near("abcdefik", 2)[1] == "abcdefijk" and scan.trie.near("abcdefi", 2)[1] == "abcdefgh" and scan.fuzzy("abcdefi")[0] == "abcdefijk"
    # one swap is one edit, at every place of a term; a four-letter term has no misspellings
    scan = toxicity.ToxicModel(terms=[("stumble", 3.0, False), ("grime", 2.0, False), ("mean", 2.0, False)]).scanner()
    for term in ("stumble", "grime"):
        for i in range(len(term) - 1):
            assert scan.fuzzy(term[:i] + term[i + 1] + term[i] + term[i + 2 :])[0] == term
        assert scan.fuzzy(term) is None
    assert scan.fuzzy("maen") is None and scan.fuzzy("mea") is None


def test_media_column(spark):
    df = spark.createDataFrame([(1, jpeg.store(media.padded(b"abc"))), (2, None), (3, b"\xff\xd8junk")], "id int, media binary")
    got = {r.id: r for r in media.decode_column(df, "media").collect()}
    assert (got[1].rgb_height, got[1].rgb_width, len(got[1].rgb)) == (16, 16, 768) and got[2].rgb is None and got[3].rgb is None


def test_media_column_holds_all_images(spark):
    most = jpeg.MAX_UNITS * jpeg.UNIT_BLOCKS * 64
    payload = random.Random(3).randbytes(most + 5_000)
    value = jpeg.store(payload)
    row = media.decode_column(spark.createDataFrame([(1, value)], "id int, media binary"), "media").first()
    units = jpeg.MAX_UNITS + -(-5_000 // (jpeg.UNIT_BLOCKS * 64))
    assert (row.rgb_height, row.rgb_width) == (16, 16 * units)
    got = np.frombuffer(row.rgb, np.uint8).reshape(16, -1, 3)
    parts = [jpeg.decode(jpeg.store(payload[a : a + most]))[0].rgb() for a in (0, most)]
    assert (got == np.concatenate(parts, axis=1)).all()


def test_components(spark):
    rng = random.Random(5)
    edges = [(i, i + 1) for i in range(60)] + [(200 + rng.randrange(30), 200) for _ in range(40)] + [(500, 501), (501, 502), (502, 500), (7, 7)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert all(got[i] == 0 for i in range(61)) and got[502] == 500 and all(v == 200 for k, v in got.items() if 200 <= k < 300)


def test_embeddings_against_brute_force(spark, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "BLOCK", 64)
    rng = np.random.default_rng(1)
    base = rng.standard_normal((120, 32))
    x = np.concatenate([base, base[:30] + 0.1 * rng.standard_normal((30, 32)), np.repeat(base[40:41], 9, 0), base[50] + 0.2 * rng.standard_normal((150, 32))])
    lab, ids = np.arange(len(x)) % 2, rng.permutation(len(x))
    lab[-150:] = 0
    rows = [(int(i), [float(v) for v in r], int(k)) for i, r, k in zip(ids, x, lab, strict=True)] + [(9000, None, 1), (9001, [0.0] * 32, 1), (9002, [float("nan")] * 32, 1), (9003, [1.0, None], 1), (9004, [1.0], None)]
    got = {r.vec_id: r for r in embedding_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, label int")).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (u @ u.T >= 0.93) & (lab[:, None] == lab[None, :])
    np.fill_diagonal(near, False)
    comp = ids.copy()
    while True:
        new = np.array([min([comp[i], *comp[near[i]]]) for i in range(len(x))])
        if (new == comp).all():
            break
        comp = new
    links = np.array([got[i].n_links for i in ids])
    assert (links <= near.sum(1)).all() and links.sum() >= 0.98 * near.sum()
    assert np.mean([got[i].component_id == c for i, c in zip(ids, comp, strict=True)]) > 0.99
    assert all(got[i].n_links == 0 and got[i].kept for i in range(9000, 9005))


def test_darts_estimate_similarity():
    rng = np.random.default_rng(0)
    e = rng.integers(0, 2**63, 600, dtype=np.int64).astype(np.uint64)
    both = minhash_dedup.darts(np.repeat([0, 1], 500), np.concatenate([e[:500], e[100:]]), np.ones(1000), 2, 1500)
    assert abs((both[0] == both[1]).mean() - 4 / 6) < 0.05
    w, v = rng.uniform(0.2, 6, 300), rng.uniform(0.2, 6, 300)
    both = minhash_dedup.darts(np.repeat([0, 1], 300), np.concatenate([e[:300], e[:300]]), np.concatenate([w, v]), 3, 2000)
    assert abs((both[0] == both[1]).mean() - np.minimum(w, v).sum() / np.maximum(w, v).sum()) < 0.05
    assert not both[2].any()


def test_signatures_do_not_depend_on_the_batch():
    rng = random.Random(1)
    some = [" ".join(rng.choice("abcdefgh") for _ in range(rng.choice([0, 1, 3, 4, 5, 6, 40, 900]))).encode() for _ in range(60)]
    all_, has = minhash_dedup.signatures(some, Ids())
    for none in ([], [b""], [b"", b" \n"]):  # batches without a word
        sigs, words = minhash_dedup.signatures(none, Ids())
        assert sigs.shape == (len(none), 120) and not words.any() and minhash_dedup.band_keys(sigs[words]).shape == (0, 24)
    for t, sig, words in zip(some, all_, has, strict=True):
        one, there = minhash_dedup.signatures([t], Ids())
        assert (one[0] == sig).all() and bool(there[0]) == bool(words) == bool(t.split())
    owner, element, weight = minhash_dedup.weighted_sets([Ids().of(t.split()) for t in some])
    for i, t in enumerate(some):
        elements, weights = minhash_dedup.weighted_shingles(t, Ids())
        assert (element[owner == i] == elements).all() and (weight[owner == i] == weights).all()


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(9)
    vocab = [f"w{i}" for i in range(3000)]
    texts = []
    for i in range(60):
        texts.append([rng.choice(vocab) for _ in range(rng.randint(3, 120))])
    for i in range(80):  # near copies of a few, some beyond the threshold; many of one
        t = list(texts[0 if i < 40 else i % 6])
        for _ in range(rng.randint(0, max(1, len(t) // 30))):
            t[rng.randrange(len(t))] = rng.choice(vocab)
        texts.append(t)
    for i in range(20):  # the same passages, repeated more or less often: alike as sets, not as weighted sets
        texts.append(texts[10] * (1 + i % 4) + texts[11])
    docs = [(i * 3 + 1, " ".join(t)) for i, t in enumerate(texts)] + [(1000, ""), (1001, None), (1002, "a b"), (1003, "A  b"), (None, "q"), (None, "q"), (1, " ".join(texts[0])), (1, " ".join(texts[0]))]
    got = {r.doc_id: r.component_id for r in minhash_dedup.near_duplicates(spark.createDataFrame(docs, "doc_id bigint, text string")).collect()}
    ids, sets = Ids(), {}
    for d, t in docs:
        if d is not None:
            sets[d] = collections.Counter(dict(zip(*(x.tolist() for x in minhash_dedup.weighted_shingles((t or "").encode(), ids)), strict=True)))
    comp = {d: d for d in sets}
    def root(d):
        while comp[d] != d:
            d = comp[d]
        return d
    for a, b in itertools.combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        if (not x and not y) or (x | y and (x & y).total() / (x | y).total() >= 0.8):
            ra, rb = root(a), root(b)
            comp[max(ra, rb)] = min(ra, rb)
    assert all(got[d] == root(d) for d in sets) and got[None] is None
    kept = minhash_dedup.keep_first(spark.createDataFrame(docs, "doc_id bigint, text string"))
    assert sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == sorted(d for d in sets if root(d) == d)


def test_katz_sums_to_one_and_counts(spark, odd):
    texts = ["a b a b c", "a b d", "b a a c d e f", "c c c", "a b a b c"] * 3
    docs = [(i, t) for i, t in enumerate(texts)]
    train = [t for i, t in docs if zlib.crc32(str(i).encode()) % 5 != 1]
    words = sorted({w for t in train for w in t.split()})
    # probabilities of every word after a text's beginning: scores of one-word texts less what follows
    probe = docs + [(i, f"a {w}") for i, w in zip([k for k in range(10_000, 20_000) if zlib.crc32(str(k).encode()) % 5 == 1], [*words, "zzz"], strict=False)]
    got = {r.doc_id: r for r in katz.score(spark.createDataFrame(probe, "doc_id bigint, text string")).collect()}
    assert all(got[i].n_tokens == len(t.split()) + 1 for i, t in docs)
    total = sum(len(t.split()) + 1 for t in train)
    assert all(r.train_tokens == total for r in got.values()) and all(r.score < 0 for r in got.values())
    d = katz.discounts([100, 40, 20, 10, 8, 6])
    assert all(0 < x <= 1 for x in d[1:]) and d[-1] == 1
    seen, kept, lower = np.array([10.0, 5.0]), np.array([8.0, 5.0]), np.array([0.3, 0.2])
    divisor, back = katz.Model.weights(seen, kept, lower)
    assert np.allclose(kept / divisor + back * (1 - lower), 1)  # seen and backed-off shares of a context
    assert katz.score(odd).count() == len(ODD) and katz.score(odd.limit(0)).count() == 0


def test_katz_planes():
    a = np.array([0, 1, 2**40, 2**63], np.uint64)
    assert (katz.unplanes(katz.planes(a), "<u8") == a).all()
    keys = np.sort(np.random.default_rng(1).integers(0, 2**63, 100, dtype=np.int64).astype(np.uint64) * np.uint64(2))
    rows = list(katz.pieces(1, 7, keys, [np.arange(100, dtype="<u4")], 5))
    assert (np.concatenate([np.cumsum(katz.unplanes(r[3], "<u8"), dtype=np.uint64) for r in rows]) == keys).all()


def test_codes():
    rng = np.random.default_rng(3)
    for ids in (np.zeros(0, np.uint32), rng.integers(0, 300, 700).astype(np.uint32), rng.integers(0, 2**32, 2000, dtype=np.uint32)):
        for width in (4, 8):
            c = dac.Codes.from_bytes(memoryview(dac.Codes.of(ids, width).to_bytes()))
            assert (c.stretch(0, len(ids)) == ids).all()
            for i in range(0, len(ids), 97):
                assert c.access(i) == ids[i] and (c.stretch(i, min(i + 50, len(ids))) == ids[i : i + 50]).all()
    with pytest.raises(ValueError):
        dac.TokenFile.from_bytes(b"DAC1xxxxxxxx")


def whole(text):
    from tokenizers import Tokenizer

    t = whole.__dict__.setdefault("t", Tokenizer.from_file(tokens.word_bpe()))
    return np.array(t.encode(text or "", add_special_tokens=False).ids + [1], "<u4")


def test_chunks_give_the_ids_of_whole_texts():
    e = tokens.Encoder(tokens.word_bpe(), most=5)
    for t in ["Hello, wörld's  end\t\tof x y\x1cz", "", " ", "ΑΣ ΣΑΣ,Σ <|endoftext|>x é ́a", "don't 12 3,4!!", "a b c d e f g h i j k"]:
        assert (e.encode(t.encode()) == whole(t)).all(), t


def test_token_files(spark, odd):
    got = dac.round_trip(odd, tokens.word_bpe()).collect()
    at = 0
    for (i, t), r in zip(sorted(ODD, key=lambda x: (x[0] is not None, x[0] or 0)), sorted(got, key=lambda r: r.start), strict=True):
        ids = whole(t)
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert dac.round_trip(odd.limit(0), tokens.word_bpe()).count() == 0


def test_packing(spark, odd):
    docs = odd.unionByName(spark.createDataFrame([(100 + i, "some words " * (i % 40)) for i in range(60)], "doc_id bigint, text string"))
    rows = packing.pack(docs, tokens.word_bpe(), length=64).collect()
    by_seq = collections.defaultdict(list)
    for r in rows:
        by_seq[r.sequence_id].append((r.offset, r.length))
    assert sorted(by_seq) == list(range(len(by_seq)))
    sizes = []
    for v in by_seq.values():
        at = 0
        for o, n in sorted(v):
            assert o == at
            at += n
        sizes.append(at)
    assert max(sizes) <= 64 and sum(s < 64 for s in sizes) <= 1
    want = sum(len(whole(r.text)) for r in docs.collect())
    assert sum(sizes) == want
    for r in rows:
        if r.doc_id and r.doc_id >= 100:
            ids = whole("some words " * ((r.doc_id - 100) % 40))
            assert r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes()) and r.doc_tokens == len(ids)
    assert packing.pack(odd.limit(0), tokens.word_bpe()).count() == 0


def test_hilbert():
    pts = np.array(list(itertools.product(range(8), repeat=3)))
    k = packing.hilbert_key(pts, 3)
    order = pts[np.argsort(k)]
    assert sorted(k) == list(range(512)) and (np.abs(np.diff(order, axis=0)).sum(axis=1) == 1).all()
    assert packing.places([]).shape == (0, 3) and not packing.places([np.zeros(0, "<u2")] * 2).any()
    some = [np.array([5, 5, 9, 1], "<u2"), np.zeros(0, "<u2"), np.array([9], "<u2"), np.array([1, 5, 9, 5], "<u2")]
    at = packing.places(some)
    assert (at[0] == at[3]).all() and not at[1].any() and all((packing.places([x])[0] == y).all() for x, y in zip(some, at, strict=True))
