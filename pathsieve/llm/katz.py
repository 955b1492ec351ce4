"""LM scoring by Katz backoff, over a corpus of any size.

Documents are tokenised once into blocks of a few million tokens, each with its own word numbers and the 64-bit hashes
of its words. Whatever is known of the corpus passes through one kind of exchange: a block sends its distinct n-grams
(or contexts), sorted by hash, in pieces by hash range; a range merges the pieces of all blocks and sends each block the
totals of what it sent, in the same order. So every n-gram crosses the network once for each block that has it, never
once for each occurrence, no key is hot (a block sends a key once), and nothing is collected. The totals are written as
tables of such pieces, a folder a level, and read back level by level for the recursion. Only counts of counts reach
the driver. A range is merged in one task; there are as many as keep its pieces below RANGE_BYTES, and at least as many
as shuffle partitions.

Other texts. With model_path, score also writes what it has learnt: a folder a level that holds, by hash range, the
n-grams' hashes with their counts and the contexts' hashes with divisors and backoff weights. score_texts reads such a
model and scores any texts with it through the same exchange; the model takes part in it like one more block.

The model. Counts r <= 5 are discounted by Good-Turing (where its counts of counts allow no proper discount, by 1/2).
Level 1 gives the discounted mass to one class of unknown words. Level n gives a context's discounted mass to the
n-grams it has not seen, in proportion to level n-1: the backoff weight is that mass over one minus the level n-1
probabilities of all words that the context has seen, summed over the whole corpus, so each context's probabilities
sum to one. A context none of whose n-grams is discounted counts one more, which leaves mass for the unseen. Contexts
at the start of a text hold a start mark; every text ends with an end token.

Defined results: null and empty texts are the end token alone; repeated rows are texts of their own; a null doc_id is
its empty text for the split; an empty table gives an empty result; without training texts all words are unknown with
probability one. Whole texts are scored, however long.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, mix64, partitions, remainder, small_batches, texts

MOST_DISCOUNTED = 5
BLOCK_TOKENS = 1_500_000
FIELDS = ["level", "part", "block", "d0", "d1", "d2", "d3", "d4"]
DDL = "level int, part int, block bigint, d0 binary, d1 binary, d2 binary, d3 binary, d4 binary"
END, START = np.uint64(0x1F83D9ABFB41BD6B), np.uint64(0x5BE0CD19137E2179)
SUMMARY, MODEL = -1, -2
#: Bytes of pieces that one task merges, about.
RANGE_BYTES = 64 << 20


def planes(a: np.ndarray) -> bytes:
    """Little-endian numbers byte plane by byte plane: what is mostly zero or alike lies together and compresses."""
    return np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T.tobytes()


def unplanes(data: bytes, kind: str) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(size, -1).T).view(kind).ravel()


def _several(data: bytes) -> np.ndarray:
    """(MOST_DISCOUNTED + 1, n) numbers, each row's planes after the other's."""
    size = len(data) // (MOST_DISCOUNTED + 1)
    return np.stack([unplanes(data[i * size : (i + 1) * size], "<u4") for i in range(MOST_DISCOUNTED + 1)])


def _packed(a: np.ndarray) -> bytes:
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(planes(a))


def _unpacked(data: bytes, kind: str) -> np.ndarray:
    import zstandard

    return unplanes(zstandard.ZstdDecompressor().decompress(data), kind)


def _batch(rows: list[tuple]):
    import pyarrow as pa

    kinds = [pa.int32(), pa.int32(), pa.int64(), *[pa.binary()] * 5]
    return pa.RecordBatch.from_arrays([pa.array([r[i] if i < len(r) else None for r in rows], kind) for i, kind in enumerate(kinds)], FIELDS)


# ---- blocks


class Block:
    """Tokens of some documents: local word numbers, hashes of the words, and where documents begin."""

    def __init__(self, tokens, hashes, lengths, ids, null_id, train):
        self.tokens, self.hashes, self.lengths, self.ids, self.null_id, self.train = tokens, hashes, lengths, ids, null_id, train
        self.first = np.zeros(len(tokens), bool)
        self.doc = np.repeat(np.arange(len(lengths)), lengths)
        if len(tokens):
            self.first[np.cumsum(lengths) - lengths] = True
        self.train_at = np.nonzero(train[self.doc])[0]

    def row(self, number: int) -> tuple:
        flags = self.train.astype(np.uint8) | self.null_id.astype(np.uint8) << 1
        return (0, 0, number, _packed(self.tokens), self.hashes.tobytes(), self.lengths.tobytes(), self.ids.tobytes(), flags.tobytes())

    @classmethod
    def of(cls, d: list[bytes]) -> "Block":
        flags = np.frombuffer(d[4], np.uint8)
        return cls(
            _unpacked(d[0], "<u4").astype(np.int64), np.frombuffer(d[1], np.uint64), np.frombuffer(d[2], np.uint32).astype(np.int64), np.frombuffer(d[3], np.int64), (flags & 2) > 0, (flags & 1) > 0
        )

    def levels(self, order: int) -> list["Level"]:
        out = [Level(self.tokens, self.hashes, None, None, None)]
        words = max(len(self.hashes), 1)
        for n in range(2, order + 1):
            before = out[-1]
            context = np.zeros(len(self.tokens), np.int64)
            context[1:] = before.at[:-1] + 1
            context[self.first] = 0
            kinds, where, at = np.unique(context * words + self.tokens, return_index=True, return_inverse=True)
            ctx_hash = np.concatenate([mix64(np.full(1, START + np.uint64(n), np.uint64)), before.hashes])
            ctx = kinds // words
            hashes = mix64(ctx_hash[ctx] * np.uint64(0x9E3779B97F4A7C15) ^ mix64(self.hashes[kinds % words] + np.uint64(n)))
            out.append(Level(at, hashes, ctx, ctx_hash, before.at[where]))
        return out


class Level:
    """n-grams of one length: which one ends at each token, hashes, contexts, and the n-gram less its oldest word."""

    def __init__(self, at, hashes, context, context_hashes, lower):
        self.at, self.hashes, self.context, self.context_hashes, self.lower = at, hashes, context, context_hashes, lower


def tokenised(docs: DataFrame, key: str, text: str, modulus: int, held_out: int, block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    import xxhash

    def build(batches):
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 24
        words: dict[bytes, int] = {b"": 0}  # number 0 is the end token: no word is empty
        tokens, lengths, ids, null_id, train, held = [], [], [], [], [], 0

        def close():
            h = np.fromiter((xxhash.xxh3_64_intdigest(w) for w in words), np.uint64, len(words))
            h[0] = END
            block = Block(np.concatenate(tokens), h, np.array(lengths, np.uint32), np.array(ids, np.int64), np.array(null_id, bool), np.array(train, bool))
            return _batch([block.row(number)])

        for b in batches:
            for i, t, y in zip(b.column(0).to_pylist(), texts(b.column(1)), b.column(2).to_pylist(), strict=True):
                own = t.lower().split()
                put = words.setdefault
                one = np.array([put(w, len(words)) for w in own] + [0], np.uint32)
                tokens.append(one)
                lengths.append(len(one))
                ids.append(0 if i is None else i)
                null_id.append(i is None)
                train.append(y)
                held += len(one)
                if held >= block_tokens:
                    yield close()
                    number += 1
                    words = {b"": 0}
                    tokens, lengths, ids, null_id, train, held = [], [], [], [], [], 0
        if lengths:
            yield close()

    split = docs.select(F.col(key).cast("long"), F.col(text), (remainder(F.col(key), modulus) != held_out).alias("train"))
    return materialise(split.mapInArrow(build, DDL), "corpus")


# ---- the exchange


def pieces(level: int, number: int, keys: np.ndarray, values: list[np.ndarray], parts: int):
    """Rows that send keys and values to the ranges of the hash; keys are sorted first."""
    order = np.argsort(keys, kind="stable")
    keys, values = keys[order], [v[..., order] for v in values]
    part = ((keys >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)
    edge = np.searchsorted(part, np.arange(parts + 1, dtype=np.uint64))
    for p in range(parts):
        a, b = edge[p], edge[p + 1]
        if a < b:
            yield (level, p, number, planes(np.diff(keys[a:b], prepend=np.uint64(0))), *[b"".join(planes(x) for x in v[..., a:b].reshape(-1, b - a)) if v.ndim > 1 else planes(v[a:b]) for v in values])


def _merged(rows: list[tuple]):
    """(block numbers, keys per block, place of every key among the distinct ones, number of distinct keys)."""
    keys = [np.cumsum(unplanes(r[3], "<u8"), dtype=np.uint64) for r in rows]
    kinds, at = np.unique(np.concatenate(keys), return_inverse=True)
    return np.cumsum([0, *map(len, keys)]), at, len(kinds)


def _rows(table) -> list[tuple]:
    return sorted(zip(*[table.column(n).to_pylist() for n in FIELDS], strict=True), key=lambda r: (r[2], r[0], r[1]))


def _sum_counts(table):
    """A range's n-grams of one level: total counts back to the blocks, which of them owns each n-gram, and a summary.
    A model among the pieces holds the counts of all."""
    import pyarrow as pa

    rows = _rows(table)
    edge, at, n = _merged(rows)
    counts = np.concatenate([unplanes(r[4], "<u4") for r in rows]).astype(np.int64)
    total = np.bincount(at, weights=counts, minlength=n).astype(np.int64)
    have = np.nonzero(counts)[0]
    owner = np.zeros(len(at), bool)
    owner[have[np.unique(at[have], return_index=True)[1]]] = True
    out = [(r[0], r[1], r[2], planes(total[at[a:b]].astype("<u4")), np.packbits(owner[a:b]).tobytes()) for r, a, b in zip(rows, edge[:-1], edge[1:], strict=True)]
    often = np.bincount(total[(total > 0) & (total <= MOST_DISCOUNTED + 1)], minlength=MOST_DISCOUNTED + 2)
    summary = np.array([total.sum(), (total > 0).sum(), *often[1:]], np.int64)
    return pa.Table.from_batches([_batch([*out, (rows[0][0], rows[0][1], SUMMARY, summary.tobytes())])])


def _distinct_keys(rows: list[tuple]) -> np.ndarray:
    return np.unique(np.concatenate([np.cumsum(unplanes(r[3], "<u8"), dtype=np.uint64) for r in rows]))


def _kept_counts(table):
    """A range's row of the model: its n-grams, ascending, and their counts."""
    import pyarrow as pa

    rows = _rows(table)
    _, at, n = _merged(rows)
    total = np.bincount(at, weights=np.concatenate([unplanes(r[4], "<u4") for r in rows]), minlength=n).astype(np.int64)
    keys, have = _distinct_keys(rows), total > 0
    return pa.Table.from_batches([_batch([(rows[0][0], rows[0][1], MODEL, planes(np.diff(keys[have], prepend=np.uint64(0))), planes(total[have].astype("<u4")))])])


def _look_up(table):
    """A range's contexts of one level: what the model says of those that blocks ask for; 1 and 1 where it knows none."""
    import pyarrow as pa

    rows = _rows(table)
    keys, divisor, back = np.zeros(0, np.uint64), np.zeros(0, np.uint32), np.zeros(0)
    for r in (r for r in rows if r[2] == MODEL):
        keys, divisor, back = np.cumsum(unplanes(r[3], "<u8"), dtype=np.uint64), unplanes(r[4], "<u4"), unplanes(r[5], "<f8")
    out = []
    for r in (r for r in rows if r[2] != MODEL):
        asked = np.cumsum(unplanes(r[3], "<u8"), dtype=np.uint64)
        at = np.minimum(np.searchsorted(keys, asked), max(len(keys) - 1, 0))
        known = keys[at] == asked if len(keys) else np.zeros(len(asked), bool)
        d, b = np.ones(len(asked), "<u4"), np.ones(len(asked))
        d[known], b[known] = divisor[at[known]], back[at[known]]
        out.append((r[0], r[1], r[2], planes(d), planes(b)))
    return pa.Table.from_batches([_batch(out)], schema=_batch([]).schema)


def _sum_contexts(model: "Model", keep: bool = False):
    """A range's contexts: how often each was seen and how its n-grams' counts are spread make divisor and backoff weight.
    With keep also the range's row of the model."""
    import pyarrow as pa

    def run(table):
        rows = _rows(table)
        edge, at, n = _merged(rows)
        d = model.d[-rows[0][0]]
        spread = np.concatenate([_several(r[4]) for r in rows], axis=1)
        add = lambda w: np.bincount(at, weights=w, minlength=n)
        kinds, rest = [add(spread[r - 1]) for r in range(1, MOST_DISCOUNTED + 1)], add(spread[-1])
        seen = sum(r * k for r, k in enumerate(kinds, 1)) + rest
        discounted = sum(d[r] * r * k for r, k in enumerate(kinds, 1)) + rest
        divisor, back = model.weights(seen, discounted, add(np.concatenate([unplanes(r[5], "<f8") for r in rows])))
        out = [(r[0], r[1], r[2], planes(divisor[at[a:b]].astype("<u4")), planes(back[at[a:b]])) for r, a, b in zip(rows, edge[:-1], edge[1:], strict=True)]
        if keep:
            keys, have = _distinct_keys(rows), seen > 0
            out.append((rows[0][0], rows[0][1], MODEL, planes(np.diff(keys[have], prepend=np.uint64(0))), planes(divisor[have].astype("<u4")), planes(back[have])))
        return pa.Table.from_batches([_batch(out)])

    return run


def _returned(rows: list[tuple], level: int, keys: np.ndarray, fields: list[tuple[int, str]]) -> list[np.ndarray]:
    """What the ranges sent back for the keys of a level, in the keys' own order."""
    mine = sorted((r for r in rows if r[0] == level), key=lambda r: r[1])
    order = np.argsort(keys, kind="stable")
    out = []
    for i, kind in fields:
        if kind == "bits":
            flat = np.concatenate([np.unpackbits(np.frombuffer(r[3 + i], np.uint8), count=len(r[3]) // 4) for r in mine]) if mine else np.zeros(0, np.uint8)
        else:
            flat = np.concatenate([unplanes(r[3 + i], kind) for r in mine]) if mine else np.zeros(0, kind)
        back = np.empty(len(keys), flat.dtype)
        back[order] = flat
        out.append(back)
    return out


# ---- the model


def discounts(often: list[int], most: int = MOST_DISCOUNTED) -> np.ndarray:
    """d[r] for r = 0..most+1 (d[0] unused, d[most+1] = 1 stands for all larger) from the counts of counts 1..most+1."""
    d = np.ones(most + 2)
    n = [0, *often]
    tail = (most + 1) * n[most + 1] / n[1] if n[1] else 1.0
    for r in range(1, most + 1):
        good = (n[r] > 0 and n[r + 1] > 0 and tail < 1) and (((r + 1) * n[r + 1] / (r * n[r])) - tail) / (1 - tail)
        d[r] = good if good and 0 < good < 1 else (r - 0.5) / r
    return d


class Model:
    """Per level the sum of counts, the number of kinds, and the discounts."""

    def __init__(self, facts: dict[int, list[int]]):
        self.tokens = {n: f[0] for n, f in facts.items()}
        self.kinds = {n: f[1] for n, f in facts.items()}
        self.d = {n: discounts(f[2:]) for n, f in facts.items()}
        often, d, total = facts[1][2:], self.d[1], self.tokens[1]
        kept = sum(r * often[r - 1] * (1 - d[r]) for r in range(1, MOST_DISCOUNTED + 1))
        self.total1 = total + (0 if kept else 1)
        self.unknown = (kept or 1) / max(self.total1, 1)

    def kept(self, level: int, counts: np.ndarray) -> np.ndarray:
        return self.d[level][np.minimum(counts, MOST_DISCOUNTED + 1)] * counts

    def level1(self, counts: np.ndarray) -> np.ndarray:
        p = self.kept(1, counts) / max(self.total1, 1)
        return np.where(counts > 0, p, self.unknown)

    @staticmethod
    def weights(seen: np.ndarray, discounted: np.ndarray, lower: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(divisor of discounted counts, backoff weight) of contexts."""
        whole = (seen > 0) & (discounted >= seen * (1 - 1e-12))
        divisor = np.maximum(seen + whole, 1)
        mass = np.where(whole, 1 / divisor, 1 - discounted / divisor)
        return divisor, np.where(seen > 0, mass / np.maximum(1 - lower, 1e-15), 1.0)


def _probabilities(block: Block, rows: list[tuple], levels: list[Level], model: Model, upto: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """(probability of each n-gram of level `upto`, counts by level): backs off level by level."""
    counts = [_returned(rows, 1, levels[0].hashes, [(0, "<u4")])[0].astype(np.int64)]
    p = model.level1(counts[0])
    for n in range(2, upto + 1):
        level = levels[n - 1]
        c = _returned(rows, n, level.hashes, [(0, "<u4")])[0].astype(np.int64)
        used = np.unique(level.context)
        divisor, back = np.ones(len(level.context_hashes)), np.ones(len(level.context_hashes))
        divisor[used], back[used] = _returned(rows, -n, level.context_hashes[used], [(0, "<u4"), (1, "<f8")])
        p = np.where(c > 0, model.kept(n, c) / divisor[level.context], back[level.context] * p[level.lower])
        counts.append(c)
    return p, counts


def _ranges(spark, corpus: DataFrame, order: int, block_tokens: int) -> int:
    """How many hash ranges: at least the shuffle partitions, and so many that a task merges about RANGE_BYTES."""
    return max(partitions(spark), -(-corpus.count() * block_tokens * order * 12 // RANGE_BYTES))


def _counted(order: int, parts: int):
    def run(batches):
        for b in batches:
            for r in _rows(b):
                block = Block.of(r[3:])
                for n, level in enumerate(block.levels(order), 1):
                    c = np.bincount(level.at[block.train_at], minlength=len(level.hashes)).astype("<u4")
                    for piece in pieces(n, r[2], level.hashes, [c], parts):
                        yield _batch([piece])

    return run


def score(
    docs: DataFrame, key: str = "doc_id", text: str = "text", order: int = 2, modulus: int = 5, held_out: int = 1, block_tokens: int = BLOCK_TOKENS, model_path: str | None = None,
) -> DataFrame:
    """(key, held_out, n_tokens, n_known, train_tokens, base_score, score) of every text, having learnt from those whose
    crc32(key as text) mod modulus is not held_out. With model_path the model is written there, for score_texts."""
    import pyarrow as pa

    spark = docs.sparkSession
    small_batches(spark)
    corpus = tokenised(docs, key, text, modulus, held_out, block_tokens)
    parts = _ranges(spark, corpus, order, block_tokens)
    sent = corpus.mapInArrow(_counted(order, parts), DDL)
    known = materialise(sent.groupBy("level", "part").applyInArrow(_sum_counts, DDL), "ngram-totals", "level")
    facts = {n: [0] * (MOST_DISCOUNTED + 3) for n in range(1, order + 1)}
    # a few numbers for each range: bounded by ranges times levels
    for r in known.where(F.col("block") == SUMMARY).select("level", "d0").collect():
        facts[r["level"]] = [int(a + b) for a, b in zip(facts[r["level"]], np.frombuffer(r["d0"], np.int64), strict=True)]
    model = Model(facts)
    back = known.where(F.col("block") != SUMMARY)
    if model_path is not None:
        sent.groupBy("level", "part").applyInArrow(_kept_counts, DDL).write.partitionBy("level").parquet(f"{model_path}/ngrams")
        spark.createDataFrame([(n, parts, [int(x) for x in f]) for n, f in facts.items()], "level int, parts int, facts array<bigint>").coalesce(1).write.parquet(f"{model_path}/facts")

    def context_sums(n: int):
        def contexts(t):
            rows = _rows(t)
            block = Block.of(next(r for r in rows if r[0] == 0)[3:])
            levels = block.levels(n)
            level = levels[-1]
            lower = _probabilities(block, rows, levels, model, n - 1)[0][level.lower]
            c, own = _returned(rows, n, level.hashes, [(0, "<u4"), (1, "bits")])
            c, own = c.astype(np.int64), own.astype(bool)
            size = len(level.context_hashes)
            context, c, p = level.context[own], c[own], lower[own]
            spread = [np.bincount(context[c == r], minlength=size) for r in range(1, MOST_DISCOUNTED + 1)]
            large = c > MOST_DISCOUNTED
            spread.append(np.bincount(context[large], weights=c[large], minlength=size))
            used = np.unique(level.context)
            sums = np.stack(spread)[:, used].astype("<u4")
            out = [_batch([x]) for x in pieces(-n, rows[0][2], level.context_hashes[used], [sums, np.bincount(context, weights=p, minlength=size)[used]], parts)]
            return pa.Table.from_batches(out, schema=_batch([]).schema)

        return contexts

    for n in range(2, order + 1):
        sent = corpus.unionByName(back.where(F.col("level") <= n)).groupBy("block").applyInArrow(context_sums(n), DDL)
        weights = materialise(sent.groupBy("level", "part").applyInArrow(_sum_contexts(model, model_path is not None), DDL), "context-weights", "level")
        if model_path is not None:
            weights.where(F.col("block") == MODEL).write.mode("append").partitionBy("level").parquet(f"{model_path}/contexts")
        back = back.unionByName(weights.where(F.col("block") != MODEL))
    return _scored(corpus, back, model, order, key)


def score_texts(docs: DataFrame, model_path: str, key: str = "doc_id", text: str = "text", block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """What score gives, of any texts, by a model that score has written; held_out is true of all."""
    import pyarrow as pa

    spark = docs.sparkSession
    small_batches(spark)
    facts = spark.read.parquet(f"{model_path}/facts").collect()  # one row a level
    order, parts, model = max(r["level"] for r in facts), facts[0]["parts"], Model({r["level"]: r["facts"] for r in facts})
    corpus = tokenised(docs, key, text, 1, 0, block_tokens)
    stored = lambda name: spark.read.schema(DDL).parquet(f"{model_path}/{name}").select(FIELDS)
    asked = corpus.mapInArrow(_counted(order, parts), DDL).unionByName(stored("ngrams"))
    back = materialise(asked.groupBy("level", "part").applyInArrow(_sum_counts, DDL).where(F.col("block") >= 0), "ngram-totals", "level")

    def contexts(batches):
        for b in batches:
            for r in _rows(b):
                for n, level in enumerate(Block.of(r[3:]).levels(order), 1):
                    if n > 1:
                        for piece in pieces(-n, r[2], level.context_hashes[np.unique(level.context)], [], parts):
                            yield _batch([piece])

    if order > 1:
        asked = corpus.mapInArrow(contexts, DDL).unionByName(stored("contexts"))
        back = back.unionByName(materialise(asked.groupBy("level", "part").applyInArrow(_look_up, DDL), "context-weights", "level"))
    return _scored(corpus, back, model, order, key)


def _scored(corpus: DataFrame, back: DataFrame, model: Model, order: int, key: str) -> DataFrame:
    """The scores of a corpus's texts from what the ranges sent back to its blocks."""
    import pyarrow as pa

    half = 0.5
    train_tokens, kinds = model.tokens[1], model.kinds[1]

    def scored(t):
        rows = _rows(t)
        block = Block.of(next(r for r in rows if r[0] == 0)[3:])
        levels = block.levels(order)
        p, counts = _probabilities(block, rows, levels, model, order)
        docs_ = len(block.lengths)
        starts = np.cumsum(block.lengths) - block.lengths  # no text is without tokens
        by_doc = lambda v: np.add.reduceat(v.astype(np.longdouble), starts).astype(np.float64) if docs_ else np.zeros(0)
        c = counts[0][block.tokens]
        base = by_doc(np.log10((c + half) / (train_tokens + half * (kinds + 1))))
        full = by_doc(np.log10(p)[levels[-1].at])
        return pa.table({
            "id": pa.array(block.ids, pa.int64(), mask=block.null_id), "held_out": pa.array(~block.train), "n_tokens": pa.array(block.lengths), "n_known": pa.array(by_doc(c > 0).astype(np.int64)),
            "train_tokens": pa.array(np.full(docs_, train_tokens, np.int64)), "base_score": pa.array(base), "score": pa.array(full),
        })

    out = corpus.unionByName(back).groupBy("block").applyInArrow(scored, "id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double")
    return out.withColumnRenamed("id", key)
