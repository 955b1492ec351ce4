"""MinHash near-dedup: DartMinHash signatures, banded joining, exact checks, connected components.

A text is the weighted set of its word shingles, a shingle's weight being how often it stands there. Every element
throws darts, an endless hashed Poisson process in time over the region of its weight (one process for each doubling of
the weight, so that equal parts of two sets throw equal darts). A dart hits one of k coordinates by its hash; a
coordinate keeps its earliest dart. Darts are thrown up to a time at which about k ln k + 2k are expected; while some
coordinate is empty, that time doubles. Elements of large sets mostly need one comparison, so a signature costs
O(elements + k log k); the texts of a batch are signed together. Two sets agree on a coordinate with the probability of
their weighted Jaccard similarity (sum of least weights over sum of greatest), the similarity that is checked.

Exact copies are one class, and only its least id takes part. Classes that share a band are candidates, in two rounds:
first each class against one hub, the least id in any of its buckets; then, in the buckets that this leaves in several
components, all members of different components, in blocks that meet two by two. A pair goes to the exact check where
its signatures allow the similarity (five standard deviations below it). In the second round pairs are formed, and
checked against the words, inside a task only, each in the first band in which the two meet; a task gives out no more
links than connect its block. So no pair in any bucket is lost, and no row stands for a pair but one hub for each
class and the links that matter. The texts of the second round go to blocks only where the signatures found a pair.

Words are runs of non-white-space bytes with A-Z lower-cased; shingles are five of them in a row; a text with fewer
words is one shingle. Defined results: null counts as empty text; texts without words are near nothing but their exact
copies; the smallest doc_id of a component stays; repeated rows of one doc_id are copies of it, of which all are kept
together; rows of one doc_id with different texts follow their texts (texts that share their least doc_id count as
one); a null doc_id is a component of its own and kept; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Ids, components, fresh, materialise, mix64, partitions, small_batches, texts, tidy, unit

BANDS = 24
ROWS = 5
BLOCK = 512
#: Words of the texts that are signed together, and texts: each throws some 800 darts or more, however short it is.
TOGETHER, MOST_TEXTS = 60_000, 256


def shingles(word_ids: np.ndarray, n: int = 5) -> np.ndarray:
    """Hashes of runs of n words, with repeats; one hash of all words where there are fewer."""
    if not len(word_ids):
        return np.zeros(0, np.uint64)
    n = min(n, len(word_ids))
    h = np.zeros(len(word_ids) - n + 1, np.uint64)
    for i in range(n):
        h = mix64(h ^ word_ids[i : i + len(h)])
    return h


def weighted_shingles(text: bytes, ids: Ids, n: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingles of a text, sorted, and how often each stands in it."""
    return np.unique(shingles(ids.of(text.lower().split()), n), return_counts=True)


def weighted_sets(words: list[np.ndarray], n: int = 5) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(owner, element, weight) of many texts at once: rows in order of owner, then element."""
    lengths = np.array([len(w) for w in words], np.int64)
    flat = np.concatenate(words) if len(words) else np.zeros(0, np.uint64)
    of = np.repeat(np.arange(len(words)), lengths)
    h = shingles(flat, n) if len(flat) >= n else np.zeros(0, np.uint64)
    whole = of[: len(h)] == of[n - 1 :][: len(h)]  # runs that stay in one text
    few = [i for i in np.nonzero((lengths > 0) & (lengths < n))[0]]
    owner = np.concatenate([of[: len(h)][whole], np.array(few, np.int64)])
    h = np.concatenate([h[whole], *[shingles(words[i], n) for i in few]])
    order = np.lexsort((h, owner))
    owner, h = owner[order], h[order]
    first = np.ones(len(h), bool)
    first[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
    at = np.nonzero(first)[0]
    return owner[at], h[at], np.diff(np.append(at, len(h))).astype(np.float64)


def darts(owner: np.ndarray, elements: np.ndarray, weights: np.ndarray, owners: int, k: int, seed: int = 1) -> np.ndarray:
    """Signatures (owners x k dart hashes) of weighted sets given as rows (owner, hashed element, weight). The row of an
    owner without elements is zeros."""
    total = np.bincount(owner, weights, owners)
    until = np.divide(k * math.log(k) + 2 * k, total, out=np.zeros(owners), where=total > 0)
    out = np.zeros((owners, k), np.uint64)
    rows = np.arange(len(owner))
    with np.errstate(over="ignore"):
        while len(rows):
            time, dart, at = _thrown(owner[rows], elements[rows], weights[rows], until, np.uint64(seed))
            hit = np.zeros((owners, k), bool)
            last = np.argsort(-time, kind="stable")  # the earliest comes last and stays
            slot = at[last] * k + (mix64(dart[last] ^ np.uint64(0x2545F4914F6CDD1D)) % np.uint64(k)).astype(np.int64)
            out.reshape(-1)[slot], hit.reshape(-1)[slot] = dart[last], True
            short = ~hit.all(axis=1)
            until[short] *= 2
            rows = rows[short[owner[rows]]]
    return out


def _thrown(owner, elements, weights, until, seed):
    """(time, dart, owner) of all darts up to their owner's time that hit their element's region."""
    got = []
    for level in range(math.ceil(math.log2(max(float(weights.max()), 1))) + 1):
        # level 0 is the weight region [0, 1), level j the region [2^(j-1), 2^j)
        low, size = (0.0, 1.0) if level == 0 else (2.0 ** (level - 1), 2.0 ** (level - 1))
        who = np.nonzero(weights > low)[0]
        base = mix64(elements[who] ^ mix64(np.full(1, seed * np.uint64(1000003) + np.uint64(level), np.uint64)))
        time, limit, i = np.zeros(len(who)), until[owner[who]], 0
        while len(who):
            dart = mix64(base + np.uint64(2 * i + 1) * np.uint64(0xD1342543DE82EF95))
            time = time - np.log(unit(dart)) / size
            live = time <= limit
            who, base, time, limit, dart = who[live], base[live], time[live], limit[live], dart[live]
            # weights are mostly one: their whole region is theirs
            hit = weights[who] >= low + size
            part = np.nonzero(~hit)[0]
            hit[part] = low + size * unit(mix64(dart[part] ^ np.uint64(0x5851F42D4C957F2D))) < weights[who[part]]
            got.append((time[hit], dart[hit], owner[who[hit]]))
            i += 1
    return tuple(np.concatenate(x) for x in zip(*got, strict=True))


def signatures(some: list[bytes], ids: Ids, k: int = BANDS * ROWS, n: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(signatures of texts, one row each; which texts have words)."""
    out, has, held, size = [], np.zeros(len(some), bool), [], 0
    for i, t in enumerate(some):
        held.append(ids.of(t.lower().split()))
        has[i] = len(held[-1]) > 0
        size += len(held[-1])
        if size >= TOGETHER or len(held) >= MOST_TEXTS or i == len(some) - 1:
            owner, element, weight = weighted_sets(held, n)
            out.append(darts(owner, element, weight, len(held), k) if len(owner) else np.zeros((len(held), k), np.uint64))
            held, size = [], 0
    return (np.concatenate(out) if out else np.zeros((0, k), np.uint64)), has


def band_keys(sigs: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """One key for each signature (row) and band."""
    parts = sigs.reshape(len(sigs), bands, sigs.shape[1] // bands)  # not -1: there may be no signature
    h = np.tile(np.arange(bands, dtype=np.uint64), (len(sigs), 1))
    for j in range(parts.shape[2]):
        h = mix64(h ^ mix64(parts[:, :, j]))
    return h


def jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Of two weighted sets, given as (sorted distinct hashes, weights)."""
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    both = int(np.minimum(a[1][i], b[1][j]).sum())
    return both / max(1, int(a[1].sum()) + int(b[1].sum()) - both)


def _least(similarity: float, k: int) -> float:
    """What signatures must show: five standard deviations of an estimate below the wanted similarity."""
    return similarity - 5 * math.sqrt(similarity * (1 - similarity) / k)


def _likely(pairs: DataFrame, reps: DataFrame, similarity: float, k: int) -> DataFrame:
    """Those pairs (a, b) whose signatures allow the similarity."""
    import pyarrow as pa

    sig = reps.select("rep", "sig")
    both = pairs.join(sig.select(F.col("rep").alias("a"), F.col("sig").alias("sa")), "a").join(sig.select(F.col("rep").alias("b"), F.col("sig").alias("sb")), "b")
    least = _least(similarity, k)

    def run(batches):
        for b in batches:
            x, y = (np.frombuffer(b"".join(b.column(i).to_pylist()), "<u2").reshape(b.num_rows, k) for i in (2, 3))
            yield b.select(["a", "b"]).filter(pa.array((x == y).mean(axis=1) >= least, pa.bool_()))

    return both.select("a", "b", "sa", "sb").mapInArrow(run, "a bigint, b bigint")


def _texts(asked: DataFrame, docs: DataFrame, reps: DataFrame, label: str) -> DataFrame:
    """(rep, text) of representatives, one row each. docs holds (id, print, text)."""
    prints = asked.distinct().join(reps.select("rep", "print"), "rep").withColumnRenamed("rep", "id")
    # repeated rows of an id have one text for a print, so any of them will do
    held = docs.join(prints, ["id", "print"], "left_semi").dropDuplicates(["id", "print"]).select(F.col("id").alias("rep"), "text")
    return materialise(held, f"{label}-texts")


def _verified(pairs: DataFrame, docs: DataFrame, reps: DataFrame, similarity: float, label: str) -> DataFrame:
    """Pairs (a, b) of representatives whose texts are similar enough."""
    import pyarrow as pa

    pairs = materialise(pairs, f"{label}-pairs")
    held = _texts(pairs.select(F.explode(F.array("a", "b")).alias("rep")), docs, reps, label)
    both = pairs.join(held.select(F.col("rep").alias("a"), F.col("text").alias("ta")), "a").join(held.select(F.col("rep").alias("b"), F.col("text").alias("tb")), "b")

    def check(batches):
        ids, held = Ids(), {}
        def of(t):
            if t not in held:
                if len(held) > 256:
                    held.clear()
                held[t] = weighted_shingles(t, ids)
            return held[t]
        for b in batches:
            ok = [jaccard(of(x), of(y)) >= similarity for x, y in zip(texts(b.column(2)), texts(b.column(3)), strict=True)]
            yield b.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return materialise(both.select("a", "b", "ta", "tb").mapInArrow(tidy(check), "a bigint, b bigint"), f"{label}-links")


def _joined(parts: DataFrame | None, links: DataFrame) -> DataFrame:
    """parts (node, component) with the components that links (a, b) connect made one. Only components are searched."""
    if parts is None:
        return materialise(components(links, "text-components"), "text-parts")
    of = lambda c: (links.select(c).distinct().join(parts, F.col(c) == F.col("node"), "left").select(c, F.coalesce("component", c).alias(f"p{c}")))
    edges = links.join(of("a"), "a").join(of("b"), "b").select(F.col("pa").alias("a"), F.col("pb").alias("b")).where("a <> b").distinct()
    up = materialise(components(edges, "text-components"), "text-merges").select(F.col("node").alias("was"), F.col("component").alias("is"))
    old = parts.join(up, F.col("component") == F.col("was"), "left").select("node", F.coalesce("is", "component").alias("component"))
    new = up.join(parts, F.col("was") == F.col("node"), "left_anti").select(F.col("was").alias("node"), F.col("is").alias("component"))
    return materialise(old.unionByName(new), "text-parts")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float = 0.8, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(key, class_id, component_id, kept), one row a row of the input: class_id is the smallest id with an equal text,
    component_id the smallest id that links lead to."""
    import pyarrow as pa

    spark = docs.sparkSession
    k = bands * rows
    small_batches(spark)
    base = docs.select(F.col(key).cast("long").alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    printed = base.where("id is not null").select("id", F.unhex(F.sha2(F.col("text").cast("binary"), 256)).alias("print"), "text")

    def sign(batches):
        ids = Ids()
        for b in batches:
            sigs, has = signatures(texts(b.column(2)), ids, k)
            flat = band_keys(sigs[has], bands).view(np.int64).reshape(-1)
            starts = np.concatenate([[0], np.cumsum(has) * bands]).astype(np.int32)
            # sixteen bits of each coordinate: agreement by chance adds little to an estimate
            short = [(x & np.uint64(0xFFFF)).astype("<u2").tobytes() if y else b"" for x, y in zip(sigs, has, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(pa.array(starts), pa.array(flat)), pa.array(short, pa.binary())], ["id", "print", "bands", "sig"])

    # texts are signed where they lie; from here on only signatures are shuffled, and the texts of likely pairs
    signed = materialise(printed.mapInArrow(tidy(sign), "id bigint, print binary, bands array<bigint>, sig binary"), "signatures")
    # copies of one text are counted where they lie before they are shuffled
    classes = materialise(signed.groupBy("print").agg(F.min("id").alias("rep")), "text-classes")
    reps = signed.join(classes.withColumnRenamed("rep", "id"), ["id", "print"], "left_semi").dropDuplicates(["id", "print"])
    reps = materialise(reps.withColumnRenamed("id", "rep"), "representatives")

    places = reps.select("rep", F.posexplode("bands").alias("t", "band"))
    shared = places.groupBy("band").agg(F.min("rep").alias("hub"), F.max("rep").alias("last")).where("hub <> last").select("band", "hub")
    met = materialise(places.join(shared, "band"), "buckets")
    star = met.where("rep <> hub").groupBy(F.col("rep").alias("a")).agg(F.min("hub").alias("b"))
    parts = _joined(None, _verified(_likely(star, reps, similarity, k), printed, reps, similarity, "hub"))

    told = met.join(parts, F.col("rep") == F.col("node"), "left").select("band", "t", "rep", F.coalesce("component", "rep").alias("part"))
    in_two = told.groupBy("band").agg(F.min("part").alias("p0"), F.max("part").alias("p1"), F.count("*").alias("n")).where("p0 <> p1").select("band", "n")
    links = _across(materialise(told.join(in_two, "band"), "torn-buckets"), printed, reps, similarity, bands, rows)
    if not links.isEmpty():
        parts = _joined(parts, links)
    member_of = signed.select("id", "print").join(classes, "print").select("id", "rep")
    out = member_of.join(parts, F.col("rep") == F.col("node"), "left").select("id", F.col("rep").alias("class_id"), F.coalesce("component", "rep").alias("component_id"))
    out = out.unionByName(base.where("id is null").select("id", F.col("id").alias("class_id"), F.col("id").alias("component_id")))
    return out.select(F.col("id").alias(key), "class_id", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


def _across(torn: DataFrame, docs: DataFrame, reps: DataFrame, similarity: float, bands: int, rows: int) -> DataFrame:
    """Links (a, b) between the components of buckets (band, t, rep, part, n) that lie in several: as many as join what
    the buckets' pairs join. A bucket of over BLOCK members is dealt to blocks, which meet two by two."""
    import pyarrow as pa

    n, k = partitions(torn.sparkSession), bands * rows
    blocks = F.ceil(F.col("n") / F.lit(BLOCK)).cast("int")
    placed = torn.withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    side = F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1)
    work = placed.select(F.xxhash64("band", F.least("own", "other"), F.greatest("own", "other")).alias("g"), side.alias("side"), "t", "rep", "part")
    dealt = lambda df: df.repartition(n, "g").sortWithinPartitions("g", "rep")

    def whole(batches, most_rows: int, most_bytes: int):
        """Tables that hold whole groups."""
        held = []
        for b in batches:
            held.append(b)
            if sum(x.num_rows for x in held) < most_rows and sum(x.nbytes for x in held) < most_bytes:
                continue
            t = pa.Table.from_batches(held)
            g = t.column("g").to_numpy()
            if cut := int(np.searchsorted(g, g[-1])):
                yield t.slice(0, cut)
                held = t.slice(cut).to_batches()
        if held:
            yield pa.Table.from_batches(held)

    least = _least(similarity, k)

    def pairs(t):
        """Places (i, j) of likely pairs of different components that first meet in this band."""
        g, side, part, band = (t.column(c).to_numpy() for c in ("g", "side", "part", "t"))
        sig = np.frombuffer(b"".join(t.column("sig").to_pylist()), "<u2").reshape(t.num_rows, k)
        live, step = np.arange(len(g)), 1
        while True:
            live = live[live + step < len(g)]
            live = live[g[live] == g[live + step]]
            if not len(live):
                return
            i, j = live, live + step
            ok = ((side[i] != side[j]) | (side[i] == 2)) & (part[i] != part[j])
            i, j = i[ok], j[ok]
            if len(i):
                same = sig[i] == sig[j]
                ok = (same.mean(axis=1) >= least) & (same.reshape(len(i), bands, rows).all(axis=2).argmax(axis=1) == band[i])
                yield i[ok], j[ok]
            step += 1

    def mark(batches):
        for t in whole(batches, 20_000, 32 << 20):
            some = np.zeros(t.num_rows, bool)
            for i, j in pairs(t):
                some[i] = some[j] = True
            yield from t.filter(pa.array(some)).to_batches()

    kinds = "g bigint, side int, t int, rep bigint, part bigint, sig binary"
    likely = materialise(dealt(work.join(reps.select("rep", "sig"), "rep").select("g", "side", "t", "rep", "part", "sig")).mapInArrow(tidy(mark), kinds), "likely-members")

    def connect(batches):
        ids = Ids()
        for t in whole(batches, 20_000, 32 << 20):
            rep, root = t.column("rep").to_numpy(), t.column("part").to_numpy().copy()
            sets = [_occurrences(*weighted_shingles(x, ids)) for x in texts(t.column("text").combine_chunks())]
            g = t.column("g").to_numpy()
            first, end = np.searchsorted(g, g), np.searchsorted(g, g, "right")
            found = list(pairs(t))
            i, j = (np.concatenate([x[y] for x in found]) if found else np.zeros(0, np.int64) for y in (0, 1))
            order = np.lexsort((j, i))
            i, j = i[order], j[order]
            out = []
            for at, stop in _runs(i):
                a, js = i[at], j[at:stop]
                js = js[root[js] != root[a]]
                if not len(js):
                    continue
                mine = sets[a]
                flat = np.concatenate([sets[x] for x in js])
                sizes = np.array([len(sets[x]) for x in js])
                place = np.minimum(np.searchsorted(mine, flat), len(mine) - 1)
                both = np.add.reduceat((mine[place] == flat).astype(np.int64), np.cumsum(sizes) - sizes)
                js = js[both / (len(mine) + sizes - both) >= similarity]
                for x in js:
                    if root[x] != root[a]:
                        out.append((max(rep[a], rep[x]), min(rep[a], rep[x])))
                        mates = root[first[a] : end[a]]
                        mates[mates == root[x]] = root[a]
            yield pa.RecordBatch.from_arrays([pa.array([int(x[y]) for x in out], pa.int64()) for y in (0, 1)], ["a", "b"])

    held = _texts(likely.select("rep"), docs, reps, "torn")
    return materialise(dealt(likely.join(held, "rep")).mapInArrow(tidy(connect), "a bigint, b bigint").distinct(), "torn-links")


def _runs(a: np.ndarray):
    """(first, end) of each run of equal numbers."""
    edge = np.concatenate([[0], np.nonzero(np.diff(a))[0] + 1, [len(a)]]) if len(a) else np.zeros(1, np.int64)
    return zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)


def _occurrences(elements: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """A weighted set as a plain sorted set: an element of weight w is w members."""
    if weights.max(initial=0) <= 1:
        return elements
    nth = np.arange(weights.sum()) - np.repeat(np.cumsum(weights) - weights, weights)
    each = np.repeat(elements, weights)
    return np.sort(np.where(nth == 0, each, mix64(each ^ mix64(nth.astype(np.uint64)))))


def keep_first(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float = 0.8) -> DataFrame:
    """One document of each component, all columns as they were. Rows that repeat a kept id with an equal text are one."""
    found = near_duplicates(docs, key, text, similarity)
    own = fresh(docs, "kept_id")
    kept = found.where("kept").select(F.col(key).alias(own)).distinct()
    return docs.dropDuplicates([key, text]).join(kept, F.col(key).eqNullSafe(F.col(own)), "left_semi")
