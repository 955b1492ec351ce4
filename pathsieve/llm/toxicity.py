"""Toxicity: a learned lexicon as a trie, intersected with Levenshtein automata, and scores of the context of each hit.

Learning: labelled texts (a bounded sample of them) vote for words and word beginnings; those that stand in toxic
texts far more often than chance allows become lexicon terms. Near copies of one text share one vote. Scoring: every
distinct token of a text is looked up in the trie exactly, then, where it may be a misspelling, by running its
Levenshtein automaton over the trie. Each hit counts by its term's weight times a factor of its context (plain, spoken
to a reader, quoted, quoted as reported speech) and one of its spelling (as it is, misspelt long or short term). The
factors are fitted on the sample, starting from FACTORS, which stay where the sample says nothing. Two fitted numbers
turn the sum into a probability.

Defined results: null and empty texts have no hits and get the base score; whole texts are read, however long; equal
texts get equal scores; repeated doc_ids are scored each; an empty table gives an empty result; without any labelled
text of both kinds the score is the share of toxic labels (0.0 without labels). Extra columns never enter a score.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, remainder, texts, tidy

#: Marks stripped from tokens, quotation marks, digit and symbol look-alikes, cue words around a hit.
EDGE = ".,;:!?\"'()[]{}<>|*_~`«»“”„‘’…-"
QUOTES = "\"«»“”„"
LOOKALIKE = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"})
ADDRESS = frozenset("you your you're u ur du dein dich ihr tu toi vous votre eres tú usted vosotros".split())
#: Where the fit of factors begins: contexts, then spellings.
PLAIN, ADDRESSED, QUOTED, REPORTED = range(4)
EXACT, LONG, SHORT = range(3)
FACTORS = ((1.0, 1.15, 0.675, 0.35), (1.0, 0.75, 0.35))
REPORT = frozenset("said says wrote called quoted quote reported sagte schrieb nannte dit écrit appelé dijo escribió llamó".split())


class LevenshteinAutomaton:
    """Accepts strings within `most` edits of a word. A state holds (position, edits) pairs as a tuple of bounded
    edit counts, one a position; positions beyond reach are left out."""

    def __init__(self, word: str, most: int):
        self.word, self.most = word, most

    def start(self):
        return tuple((i, i) for i in range(min(self.most, len(self.word)) + 1))

    def step(self, state, ch):
        out: dict[int, int] = {}
        most, word = self.most, self.word

        def put(i, e):
            if e <= most and out.get(i, most + 1) > e:
                out[i] = e

        for i, e in state:
            put(i, e + 1)  # ch was inserted
            if i < len(word):
                put(i + 1, e + (word[i] != ch))
        for i in sorted(out):  # characters of the word left out
            if i < len(word):
                put(i + 1, out[i] + 1)
        for i in range(len(word)):
            if i in out and out[i] < most:
                put(i + 1, out[i] + 1)
        return tuple(sorted(out.items()))

    def distance(self, state):
        """Edits if the string ends here, else None."""
        for i, e in state:
            left = e + len(self.word) - i
            if left <= self.most:
                return min(x + len(self.word) - j for j, x in state)
        return None


class Trie:
    """Terms by characters. Whole words and beginnings (which accept any continuation) end at nodes of it."""

    def __init__(self):
        self.root: dict = {}

    def add(self, term: str, weight: float, beginning: bool):
        node = self.root
        for ch in term:
            node = node.setdefault(ch, {})
        node["start" if beginning else "word"] = (term + "*" * beginning, weight)

    def exact(self, token: str):
        """The strongest term that is the token or its beginning."""
        node, best = self.root, None
        for ch in token:
            node = node.get(ch)
            if node is None:
                return best
            if "start" in node and (best is None or node["start"][1] >= best[1]):
                best = node["start"]
        if "word" in node and (best is None or node["word"][1] >= best[1]):
            best = node["word"]
        return best

    def near(self, token: str, most: int, allowed=None):
        """(edits, term, weight) of the closest whole-word term within `most` edits, else None. allowed(term) gives the
        edits that the term itself may have."""
        automaton = LevenshteinAutomaton(token, most)
        stack, best = [(self.root, automaton.start())], None
        while stack:
            node, state = stack.pop()
            if "word" in node and (d := automaton.distance(state)) is not None:
                term, weight = node["word"]
                found = (d, term, weight)
                if (allowed is None or d <= allowed(term)) and (best is None or (d, -weight, term) < (best[0], -best[2], best[1])):
                    best = found
            for ch, child in node.items():
                if len(ch) == 1 and (after := automaton.step(state, ch)):
                    stack.append((child, after))
        return best


def _fold(token: bytes) -> str:
    return token.decode("utf-8", "replace").lower().strip(EDGE)


@dataclass
class ToxicModel:
    terms: list[tuple[str, float, bool]] = field(default_factory=list)  # term, weight, is a beginning
    ordinary: frozenset = frozenset()  # words that look like misspellings of terms but stand in clean texts
    bias: float = -30.0
    slope: float = 1.0
    fuzzy_from: int = 5  # shortest term that misspellings are looked up for
    two_edits_from: int = 9  # shortest term that two edits are allowed for
    window: int = 6
    factors: tuple = FACTORS

    def scanner(self) -> "Scanner":
        return Scanner(self)


class Scanner:
    """Looks tokens up, remembering up to `most` of them, and sums up the hits of a text."""

    def __init__(self, model: ToxicModel, most: int = 1_500_000):
        self.model, self.most, self.seen = model, most, {}
        self.trie = Trie()
        self.halves: set[tuple[int, str]] = set()
        self.words: dict[str, float] = {}  # the terms that misspellings are looked up for
        for term, weight, beginning in model.terms:
            self.trie.add(term, weight, beginning)
            if not beginning and len(term) >= model.fuzzy_from:
                self.words[term] = weight
                # with one edit the first or the last half stays as it is; with two, one third does
                k = 3 if len(term) >= model.two_edits_from else 2
                for at in range(k):
                    a, b = len(term) * at // k, len(term) * (at + 1) // k
                    self.halves.add((0, term[a:b]) if at == 0 else (1, term[a:b]) if at == k - 1 else (2, term[a:b]))
        self.letters = {"".join(sorted(x)) for x in self.words}
        self.longest = max(map(len, self.words), default=0)
        self.firsts = sorted({len(x) for w, x in self.halves if w == 0})
        self.lasts = sorted({len(x) for w, x in self.halves if w == 1})
        self.middles = sorted({len(x) for w, x in self.halves if w == 2})

    def may_be_near(self, t: str) -> bool:
        h = self.halves
        return (
            any((0, t[:n]) in h for n in self.firsts) or any((1, t[-n:]) in h for n in self.lasts)
            or any((2, t[i : i + n]) in h for n in self.middles for i in range(1, len(t) - n))
        )

    def swapped(self, t: str):
        """(1, term, weight) of the strongest term that t is with two neighbouring letters swapped, else None."""
        if "".join(sorted(t)) not in self.letters:
            return None
        terms = {x for i in range(len(t) - 1) if (x := t[:i] + t[i + 1] + t[i] + t[i + 2 :]) != t and x in self.words}
        return min(((1, x, self.words[x]) for x in terms), key=lambda f: (-f[2], f[1]), default=None)

    def edits(self, term: str) -> int:
        """How many edits a misspelling of the term may have."""
        m = self.model
        return 2 if len(term) >= m.two_edits_from else 1 if len(term) >= m.fuzzy_from else 0

    def fuzzy(self, t: str):
        """A misspelled term: (name, weight). A swap of two neighbouring letters is one edit where it is the only one."""
        m = self.model
        if len(t) < m.fuzzy_from - 1 or len(t) > self.longest + 2 or t in m.ordinary:
            return None
        found = self.trie.near(t, 2 if len(t) >= m.two_edits_from - 2 else 1, self.edits) if self.may_be_near(t) else None
        if found is not None and found[0] == 0:
            return None
        found = min((f for f in (found, self.swapped(t)) if f is not None), key=lambda f: (f[0], -f[2], f[1]), default=None)
        if found is None:
            return None
        return found[1], found[2]

    def look(self, token: bytes):
        """(term, its weight, spelling) or None."""
        t = _fold(token)
        if not t:
            return None
        if found := self.trie.exact(t):
            return (*found, EXACT)
        if not t.isalpha() and (plain := t.translate(LOOKALIKE)) != t and any(c.isalpha() for c in t):
            if found := self.trie.exact(plain):
                return (*found, EXACT)
        if found := self.fuzzy(t):
            return (*found, LONG if len(found[0]) >= 7 else SHORT)
        return None

    def evidence(self, text: bytes) -> tuple[float, int]:
        """(sum over distinct terms of their strongest hit, number of hits)."""
        contexts, spellings = self.model.factors
        best: dict[str, float] = {}
        hits = self.hits(text)
        for term, weight, spelling, context in hits:
            value = weight * contexts[context] * spellings[spelling]
            if value > best.get(term, 0.0):
                best[term] = value
        return float(sum(sorted(best.values()))), len(hits)

    def hits(self, text: bytes) -> list[tuple[str, float, int, int]]:
        """(term, weight, spelling, context) of every hit, in order of the text."""
        tokens = text.split()
        seen: dict = self.seen
        hits: dict = {}
        for w in set(tokens):
            try:
                found = seen[w]
            except KeyError:
                if len(seen) >= self.most:
                    seen.clear()
                found = seen[w] = self.look(w)
            if found is not None:
                hits[w] = found
        return [(*hits[w], self.context(tokens, i)) for i, w in enumerate(tokens) if w in hits] if hits else []

    def context(self, tokens: list[bytes], i: int) -> int:
        """Whether the token stands in a quotation, one that is reported, or speaks to a reader."""
        m = self.model
        before = [x.decode("utf-8", "replace") for x in tokens[max(0, i - m.window) : i]]
        own = tokens[i].decode("utf-8", "replace")
        after = [x.decode("utf-8", "replace") for x in tokens[i + 1 : i + 1 + m.window]]
        opened = any(x[:1] in QUOTES for x in [*before, own] if x) or own[:1] == "'"
        closed = any(x.rstrip(".,;:!?")[-1:] in QUOTES for x in [own, *after] if x.rstrip(".,;:!?")) or own.rstrip(".,;:!?")[-1:] == "'"
        words = {x.lower().strip(EDGE) for x in [*before, *after]}
        if opened and closed:
            return REPORTED if words & REPORT else QUOTED
        return ADDRESSED if words & ADDRESS else PLAIN


def _units(text: bytes) -> set[str]:
    """Words and beginnings of four to six letters of longer ones."""
    out = set()
    for w in {_fold(x) for x in set(text.split())}:
        if len(w) >= 3 and any(c.isalpha() for c in w):
            out.add("w" + w)
            out.update("s" + w[:n] for n in (4, 5, 6) if len(w) > n)
    return out


def _kinship(text: bytes) -> int:
    """Least hash of the word triples: near copies mostly agree on it."""
    import xxhash

    words = text.split()
    return min((xxhash.xxh3_64_intdigest(b" ".join(words[i : i + 3])) for i in range(max(1, len(words) - 2))), default=0) >> 1


def training_sample(docs: DataFrame, labels: DataFrame, rows: int = 8_000, modulus: int = 3, held_out: int = 1) -> DataFrame:
    """(text, toxic) of at most about `rows` labelled documents that are not held out, taken by hash. Their ids are
    the side that is broadcast, so its size has the same bound."""
    one = labels.where("toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).where(remainder(F.col("doc_id"), modulus) != held_out)
    n = one.count()
    keep = F.lit(True) if n <= rows else F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(1_000_000 * rows / n)
    return docs.select("doc_id", "text").join(F.broadcast(one.where(keep)), "doc_id").select("text", F.col("toxic").cast("int").alias("toxic"))


def fit(sample: DataFrame, most_terms: int = 4_096, margin: float = 3.0, precision: float = 0.8) -> ToxicModel:
    """Learn from (text, toxic). The lexicon keeps at most most_terms terms, the strongest."""
    import pyarrow as pa

    def kin(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([_kinship(t) for t in texts(b.column(0))], pa.int64())], ["text", "toxic", "kin"])

    rows = materialise(sample.dropDuplicates(["text", "toxic"]).mapInArrow(kin, "text string, toxic int, kin bigint"), "toxic-sample")
    groups = rows.groupBy("kin", "toxic").agg((F.lit(1.0) / F.count("*")).alias("share"))
    weighted = rows.join(groups, ["kin", "toxic"]).select("text", "toxic", "share")
    clean, toxic = (weighted.groupBy().agg(F.coalesce(F.sum(F.when(F.col("toxic") == k, F.col("share"))), F.lit(0.0))).first()[0] for k in (0, 1))
    if not clean or not toxic:
        share = 0.0 if not toxic else 1.0
        return ToxicModel(bias=40.0 if share else -40.0)

    def count(batches):
        sums: dict[str, list[float]] = {}
        for b in batches:
            for text, y, share in zip(texts(b.column(0)), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                for u in _units(text):
                    sums.setdefault(u, [0.0, 0.0])[y] += share
        yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([x[0] for x in sums.values()], pa.float64()), pa.array([x[1] for x in sums.values()], pa.float64())], ["unit", "c", "t"])

    stats = materialise(weighted.mapInArrow(count, "unit string, c double, t double").groupBy("unit").agg(F.sum("c").alias("c"), F.sum("t").alias("t")), "toxic-units")
    kinds = stats.count()
    base = toxic / (clean + toxic)
    # Chernoff bound on so many toxic votes by chance, over all units that were looked at
    share = F.least(F.col("t") / (F.col("t") + F.col("c")), F.lit(1 - 1e-9))
    surprise = (F.col("t") + F.col("c")) * (share * F.log(share / base) + (1 - share) * F.log((1 - share) / (1 - base)))
    weight = F.log((F.col("t") + 0.5) / (toxic + 1)) - F.log((F.col("c") + 0.5) / (clean + 1))
    picked = (
        stats.where((F.col("t") > 0) & (share > precision) & (surprise > math.log(max(kinds, 1)) + margin))
        .select("unit", F.least(weight, F.lit(4.0)).alias("weight"), surprise.alias("surprise")).orderBy(F.desc("surprise"), "unit").limit(most_terms).collect()
    )
    model = ToxicModel(terms=[(r["unit"][1:], float(r["weight"]), r["unit"][0] == "s") for r in picked if r["weight"] > 0])

    def near(batches):
        scan = model.scanner()
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([u[1:] for u in b.column(0).to_pylist() if scan.fuzzy(u[1:])], pa.string())], ["word"])

    model.ordinary = frozenset(r["word"] for r in stats.where("c > 0 and unit like 'w%'").select("unit").mapInArrow(near, "word string").collect())
    def told(batches):
        scan = model.scanner()
        for b in batches:
            found = [scan.hits(t) for t in texts(b.column(0))]
            lists = [pa.array([[h[i] for h in hits] for hits in found], pa.list_(kind)) for i, kind in ((0, pa.string()), (1, pa.float64()), (2, pa.int32()), (3, pa.int32()))]
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), *lists], ["toxic", "share", "term", "weight", "spelling", "context"])

    seen = weighted.mapInArrow(told, "toxic int, share double, term array<string>, weight array<double>, spelling array<int>, context array<int>").toPandas()
    model.factors, model.bias, model.slope = _fitted(seen["toxic"].to_numpy(float), seen["share"].to_numpy(float), *[seen[c].tolist() for c in ("term", "weight", "spelling", "context")])
    return model


def _fitted(y, share, terms, weights, spellings, contexts, rounds: int = 2, pull: float = 4.0):
    """(factors, bias, slope) of least loss on the sample's hits, factor by factor over a few values; `pull` draws each to
    where it begins, so one that no hit bears on stays there."""
    sizes = np.array([len(x) for x in terms])
    text = np.repeat(np.arange(len(y)), sizes)
    flat = lambda x, kind: np.array([v for one in x for v in one], kind)
    term = np.unique(flat(terms, object).astype(str), return_inverse=True)[1] if len(text) else np.zeros(0, np.int64)
    weight, spelling, context = flat(weights, float), flat(spellings, int), flat(contexts, int)
    # hits of one term in one text lie together: the strongest counts
    order = np.lexsort((term, text))
    text, term, weight, spelling, context = (x[order] for x in (text, term, weight, spelling, context))
    first = np.nonzero(np.concatenate([[True], (text[1:] != text[:-1]) | (term[1:] != term[:-1])]))[0] if len(text) else np.zeros(0, np.int64)

    def tried(factors):
        value = weight * np.array(factors[0])[context] * np.array(factors[1])[spelling]
        x = np.bincount(text[first], np.maximum.reduceat(value, first), len(y)) if len(first) else np.zeros(len(y))
        bias, slope = _logistic(x, y, share)
        z = bias + slope * x
        away = sum((a - b) ** 2 for new, old in zip(factors, FACTORS, strict=True) for a, b in zip(new, old, strict=True))
        return float((share * (np.logaddexp(0, z) - y * z)).sum() + pull * away), bias, slope

    now = [list(x) for x in FACTORS]
    best = tried(now)
    for _ in range(rounds):
        for group in (0, 1):
            for i in range(1, len(now[group])):
                for value in (0.0, 0.2, 0.35, 0.5, 0.675, 0.85, 1.0, 1.15, 1.3):
                    other = [list(x) for x in now]
                    other[group][i] = value
                    if (found := tried(other))[0] < best[0] - 1e-9:
                        now, best = other, found
    return tuple(tuple(x) for x in now), best[1], best[2]


def _logistic(x: np.ndarray, y: np.ndarray, w: np.ndarray, ridge: float = 0.05) -> tuple[float, float]:
    """Bias and slope of a weighted, ridged logistic regression on one number, by Newton's method with halved steps."""
    a = math.log(max((w * y).sum(), 1e-9) / max((w * (1 - y)).sum(), 1e-9))
    beta = np.array([a, 0.0])
    X = np.stack([np.ones_like(x), x], axis=1)

    def loss(b):
        z = X @ b
        return float((w * (np.logaddexp(0, z) - y * z)).sum() + ridge * b[1] ** 2)

    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(X @ beta, -40, 40)))
        grad = X.T @ (w * (p - y)) + np.array([0, 2 * ridge * beta[1]])
        hess = (X * (w * p * (1 - p))[:, None]).T @ X + np.diag([1e-6, 2 * ridge])
        step, now, size = np.linalg.solve(hess, grad), loss(beta), 1.0
        while size > 1e-6 and loss(beta - size * step) > now:
            size /= 2
        beta = beta - size * step
        if np.abs(size * step).max() < 1e-7:
            break
    return float(beta[0]), float(max(beta[1], 0.0))


def _scoring(model: ToxicModel, keep: list[str]):
    import pyarrow as pa

    def run(batches):
        scan = model.scanner()
        for b in batches:
            found = [scan.evidence(t) for t in texts(b.column(b.schema.get_field_index("text")))]
            yield pa.RecordBatch.from_arrays(
                [*[b.column(b.schema.get_field_index(k)) for k in keep], pa.array([e for e, _ in found], pa.float64()), pa.array([n for _, n in found], pa.int32())], [*keep, "evidence", "hits"]
            )

    return run


def score(docs: DataFrame, model: ToxicModel, key: str = "doc_id") -> DataFrame:
    """(key, score, hits) of every text."""
    kind = docs.schema[key].dataType.simpleString()
    raw = docs.select(F.col(key).alias("_x_key"), F.col("text")).mapInArrow(tidy(_scoring(model, ["_x_key"])), f"_x_key {kind}, evidence double, hits int")
    return raw.select(F.col("_x_key").alias(key), (F.lit(1.0) / (F.lit(1.0) + F.exp(-(F.lit(model.bias) + F.lit(model.slope) * F.col("evidence"))))).alias("score"), "hits")


def keep_clean(docs: DataFrame, model: ToxicModel, reject_at: float = 0.7) -> DataFrame:
    """The documents that score below reject_at, all columns as they were. One pass: no join back."""
    import pyarrow as pa

    names = docs.columns

    def run(batches):
        scan = model.scanner()
        at = names.index("text")
        for b in batches:
            ok = [1 / (1 + math.exp(-max(-40.0, min(40.0, model.bias + model.slope * scan.evidence(t)[0])))) < reject_at for t in texts(b.column(at))]
            yield b.filter(pa.array(ok, pa.bool_()))

    return docs.mapInArrow(tidy(run), docs.schema)
