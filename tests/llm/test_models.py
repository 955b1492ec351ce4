"""Learnt models against brute force: Katz of several orders and its stored tables, toxicity's scores and factors."""

import collections
import functools
import math
import random
import zlib

import numpy as np
import pytest

from pathsieve.llm import katz, packing, tokens, toxicity


def zipf_texts(n: int, seed: int) -> list[str]:
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(4000)]
    weights = [1 / (i + 1) for i in range(4000)]
    return [" ".join(rng.choices(words, weights, k=rng.randrange(40))) for _ in range(n)]


def brute_katz(train: list[list[str]], order: int):
    """log10 probability of a token list, by dictionaries."""
    padded = lambda t: ["<s>"] * (order - 1) + t + ["</s>"]
    counts = {n: collections.Counter() for n in range(1, order + 1)}
    for t in train:
        p = padded(t)
        for i in range(order - 1, len(p)):
            for n in counts:
                counts[n][tuple(p[i - n + 1 : i + 1])] += 1
    d = {}
    for n, c in counts.items():
        often = collections.Counter(c.values())
        tail = 6 * often[6] / often[1] if often[1] else 1.0
        d[n] = {}
        for r in range(1, 6):
            good = (((r + 1) * often[r + 1] / (r * often[r])) - tail) / (1 - tail) if often[r] and often[r + 1] and tail < 1 else 0
            d[n][r] = good if 0 < good < 1 else (r - 0.5) / r
    total = sum(counts[1].values())
    kept = sum(v * (1 - d[1].get(v, 1)) for v in counts[1].values())
    by_context = {n: collections.defaultdict(list) for n in counts}
    for n, c in counts.items():
        for g, v in c.items():
            by_context[n][g[:-1]].append((g, v))
    known = {}

    def weight(context):
        if context not in known:
            n = len(context) + 1
            here = by_context[n].get(context, [])
            seen, left = sum(v for _, v in here), sum(v * d[n].get(v, 1) for _, v in here)
            whole = bool(here) and left >= seen * (1 - 1e-12)
            divisor = max(seen + whole, 1)
            lower = sum(p(g[1:]) for g, _ in here)
            known[context] = (divisor, (1 / divisor if whole else 1 - left / divisor) / max(1 - lower, 1e-15)) if here else (1, 1.0)
        return known[context]

    def p(g):
        n, c = len(g), counts[len(g)].get(g, 0)
        if n == 1:
            return c * d[1].get(c, 1) / (total + (0 if kept else 1)) if c else (kept or 1) / max(total + (0 if kept else 1), 1)
        divisor, back = weight(g[:-1])
        return c * d[n].get(c, 1) / divisor if c else back * p(g[1:])

    def text(t):
        q = padded(t)
        return sum(math.log10(p(tuple(q[i - order + 1 : i + 1]))) for i in range(order - 1, len(q)))

    return text, p, counts, d


@pytest.mark.parametrize("order", [1, 2, 3])
def test_katz_against_brute_force(spark, tmp_path, order):
    texts = zipf_texts(220, order) + ["long " * 6000 + "tail", "", "A b\x1cC"]
    docs = list(enumerate(texts))
    split = lambda t: t.lower().encode().split()
    as_words = lambda t: [w.decode() for w in split(t)]
    train = [as_words(t) for i, t in docs if zlib.crc32(str(i).encode()) % 5 != 1]
    text, p, counts, d = brute_katz(train, order)
    assert any(d[1][r] != (r - 0.5) / r for r in range(1, 6))  # the proper discounts occur
    path = str(tmp_path / "model")
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(3)
    for r in katz.score(df, order=order, block_tokens=700, model_path=path).collect():
        assert r.score == pytest.approx(text(as_words(texts[r.doc_id])), rel=1e-9)
    if order == 2:  # probabilities of all words after a context sum to one
        words = [g[0] for g in counts[1]]
        for context in [("w0",), ("w7",), ("<s>",), ("w3999",)]:
            assert sum(p((*context, w)) for w in words) + p((*context, "never seen")) == pytest.approx(1)
    others = zipf_texts(30, 99) + ["", "never seen", "w0 never w1"]
    got = katz.score_texts(spark.createDataFrame(list(enumerate(others)), "doc_id bigint, text string").repartition(2), path, block_tokens=300).collect()
    assert len(got) == len(others) and all(r.score == pytest.approx(text(as_words(others[r.doc_id])), rel=1e-9) and r.held_out for r in got)
    assert katz.score_texts(spark.createDataFrame([], "doc_id bigint, text string"), path).count() == 0
    if order > 1:
        assert sorted(x.name for x in (tmp_path / "model" / "ngrams").iterdir() if x.is_dir()) == [f"level={n}" for n in range(1, order + 1)]


def edits(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        before, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, before + (x != y))
    return row[-1]


def test_toxicity_scores_against_brute_force(spark):
    rng = random.Random(4)
    letters = "abcdefghij"
    word = lambda a, b: "".join(rng.choice(letters) for _ in range(rng.randint(a, b)))
    terms = [(word(3, 12), round(rng.uniform(0.5, 4), 3), False) for _ in range(25)] + [(word(4, 6), 2.0, True) for _ in range(5)]
    model = toxicity.ToxicModel(terms=terms, bias=-2.0, slope=0.7)
    strongest: dict[str, float] = {}
    whole = {}
    for t, w, beginning in terms:
        if not beginning:
            whole[t] = w

    @functools.cache
    def look(t):
        fits = [(w, term + "*" * b) for term, w, b in terms if (t.startswith(term) if b else t == term)]
        if fits:
            return max(fits)[1], max(fits)[0], 1.0
        swaps = {t[:i] + t[i + 1] + t[i] + t[i + 2 :] for i in range(len(t) - 1)}
        near = []
        for term, w in whole.items():
            most = 2 if len(term) >= 9 else 1 if len(term) >= 5 else 0
            e = 1 if term in swaps and most else edits(t, term)
            if 0 < e <= most:
                near.append((e, -w, term))
        if near:
            e, w, term = min(near)
            return term, -w, 0.75 if len(term) >= 7 else 0.35
        return None

    def mangled():
        t = list(rng.choice(list(whole)))
        for _ in range(rng.randrange(3)):
            i, how = rng.randrange(len(t)), rng.randrange(4)
            if how == 0:
                t[i] = rng.choice(letters)
            elif how == 1:
                t.insert(i, rng.choice(letters))
            elif how == 2 and len(t) > 2:
                del t[i]
            elif i + 1 < len(t):
                t[i], t[i + 1] = t[i + 1], t[i]
        return "".join(t)

    texts = [" ".join(mangled() if rng.random() < 0.3 else word(2, 12) for _ in range(rng.randrange(60))) for _ in range(120)] + ["", None, "x " * 200_000 + terms[0][0], "y" * 300_000]
    got = {r.doc_id: r for r in toxicity.score(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), model).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        best, n = {}, 0
        for w in (t or "").split():
            if found := look(w):
                n += 1
                best[found[0]] = max(best.get(found[0], 0), found[1] * found[2])
        assert got[i].hits == n and got[i].score == pytest.approx(1 / (1 + math.exp(2.0 - 0.7 * sum(best.values())))), t


def test_factors_are_learnt_from_contexts():
    """Where reported quotations are clean and addressed words toxic, the fit says so; unseen contexts keep their start."""
    rows = [(1.0, 1.0, ["t"], [3.0], [0], [toxicity.ADDRESSED])] * 40 + [(0.0, 1.0, ["t"], [3.0], [0], [toxicity.REPORTED])] * 40 + [(0.0, 1.0, [], [], [], [])] * 100 + [(1.0, 1.0, ["t"], [3.0], [0], [toxicity.PLAIN])] * 20
    y, share, terms, weights, spellings, contexts = zip(*rows, strict=True)
    factors, bias, slope = toxicity._fitted(np.array(y), np.array(share), terms, weights, spellings, contexts)
    assert factors[0][toxicity.REPORTED] < 0.35 < factors[0][toxicity.ADDRESSED] and slope > 0
    assert factors[0][toxicity.QUOTED] == toxicity.FACTORS[0][toxicity.QUOTED] and factors[1] == toxicity.FACTORS[1]
    assert toxicity._fitted(np.array([0.0, 1.0]), np.ones(2), [[], []], [[], []], [[], []], [[], []])[0] == toxicity.FACTORS


def test_a_larger_lexicon_never_loses_a_hit():
    rng = random.Random(8)
    letters = "abcd"
    terms = ["".join(rng.choice(letters) for _ in range(rng.randint(4, 11))) for _ in range(40)]
    small = toxicity.ToxicModel(terms=[(t, 1.0, False) for t in terms[:15]]).scanner()
    large = toxicity.ToxicModel(terms=[(t, 1.0, False) for t in terms]).scanner()
    for _ in range(3000):
        t = list(rng.choice(terms[:15]))
        for _ in range(rng.randrange(3)):
            t[rng.randrange(len(t))] = rng.choice(letters)
        t = "".join(t).encode()
        assert large.look(t) or not small.look(t)


def test_neighbours_on_the_curve_share_words(spark):
    """Documents of two topics: a sequence holds far more of one topic than sequences in order of id."""
    rng = random.Random(2)
    topics = [[f"{a}{w}" for w in ("house", "river", "stone", "light", "green", "paper", "winter", "market")] for a in ("north", "south", "east", "west")]
    docs = [(i, " ".join(rng.choice(topics[i % 4]) for _ in range(60))) for i in range(400)]
    rows = packing.pack(spark.createDataFrame(docs, "doc_id bigint, text string"), tokens.word_bpe()).collect()
    of = collections.defaultdict(collections.Counter)
    for r in rows:
        of[r.sequence_id][r.doc_id % 4] += r.length
    share = sum(max(c.values()) for c in of.values()) / sum(sum(c.values()) for c in of.values())
    assert share > 0.5  # a quarter and a little in order of id


def test_packing_of_a_very_long_text_and_of_repeated_rows(spark):
    docs = [(1, "word " * 30_000), (2, "same"), (2, "same"), (None, "no id"), (3, None)]
    rows = packing.pack(spark.createDataFrame([(*d, "x") for d in docs], "doc_id bigint, text string, sequence string"), tokens.word_bpe()).collect()
    assert sum(r.length for r in rows if r.doc_id == 1) == rows[0].doc_tokens or sum(r.length for r in rows if r.doc_id == 1) == max(r.doc_tokens for r in rows)
    assert len([r for r in rows if r.doc_id == 2]) == 2 and [r.length for r in rows if r.doc_id == 3] == [1]
    taken = sorted((r.sequence_id, r.offset, r.length) for r in rows)
    for s in {x[0] for x in taken}:
        at = 0
        for _, o, n in (x for x in taken if x[0] == s):
            assert o == at and o + n <= 2048
            at += n
