"""Near duplicates of embeddings: p-stable hashing of normalised vectors, exact cosine checks, connected components.

Equal vectors of one label are one class first. Each class is hashed into `tables` tables by `width`-quantised random
projections; classes that share a bucket of a table are checked by cosine in double precision. A pair is counted in the
first table in which it meets, so no pair is counted twice and no set of pairs is ever built: a bucket gives out, for
each of its vectors, how many new neighbours it has and the least vector that it reaches inside the bucket.
Buckets of over BLOCK classes are cut into blocks that meet two by two, so no task holds a large bucket.

Recall: two vectors at the threshold 0.93 (distance 0.374) agree on a projection of width 2 with probability 0.851,
on all twelve of a table with 0.143, and meet in one of 32 tables with 0.993; closer ones meet more surely.

Defined results: vectors that are null, empty, zero or hold null or non-finite components, and rows without a label,
link with nothing: 0 links, a component of their own, kept. Equal vectors of a label link (cosine 1). Vectors of other
lengths under one label never link. A null vec_id is a row of its own that links with nothing. Rows that repeat
a vec_id count as separate vectors of that id.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, materialise, mix64, partitions

BLOCK = 512


def projections(dims: int, tables: int, width_of: int, width: float, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Normal directions (dims, tables * width_of) and uniform shifts, from the seed alone."""
    rng = np.random.default_rng([seed, dims])
    return rng.standard_normal((dims, tables * width_of)), rng.uniform(0, width, tables * width_of)


def bucket_keys(x: np.ndarray, tables: int, width_of: int, width: float, seed: int) -> np.ndarray:
    """(n, tables) 64-bit bucket numbers of unit vectors x."""
    a, b = projections(x.shape[1], tables, width_of, width, seed)
    cells = np.floor((x @ a + b) / width).astype(np.int64).reshape(len(x), tables, width_of)
    key = np.broadcast_to(np.arange(tables, dtype=np.uint64), (len(x), tables)).copy()
    for j in range(width_of):
        key = mix64(key ^ mix64(cells[:, :, j].astype(np.uint64)))
    return key


def _spread(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least index that each of n nodes reaches over the edges a-b."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        before = label.copy()
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        np.minimum.at(label, a, low)
        np.minimum.at(label, b, low)
        label = label[label]
        if (label == before).all():
            break
    return label


def _meet(groups: np.ndarray, side: np.ndarray, ids: np.ndarray, copies: np.ndarray, x: np.ndarray, keys: np.ndarray, table: np.ndarray, cosine: float):
    """All pairs inside each run of equal `groups` (of different sides where a group has two blocks), checked and
    counted. Returns (new links of each row, least id that it reaches)."""
    n = len(groups)
    links, reach_a, reach_b = np.zeros(n, np.int64), [], []
    step = 1
    live = np.arange(n)
    while True:
        live = live[live + step < n]
        live = live[groups[live] == groups[live + step]]
        if not len(live):
            break
        i, j = live, live + step
        # one block with itself: all pairs; two blocks: only pairs across them
        ok = (side[i] != side[j]) | (side[i] == 2)
        i, j = i[ok], j[ok]
        for at in range(0, len(i), 65_536):
            p, q = i[at : at + 65_536], j[at : at + 65_536]
            near = np.einsum("ij,ij->i", x[p], x[q]) >= cosine
            p, q = p[near], q[near]
            if len(p):
                earlier = ((keys[p] == keys[q]) & (np.arange(keys.shape[1])[None, :] < table[p][:, None])).any(axis=1)
                u, v = p[~earlier], q[~earlier]
                np.add.at(links, u, copies[v])
                np.add.at(links, v, copies[u])
                reach_a.append(u)
                reach_b.append(v)
        step += 1
    a = np.concatenate(reach_a) if reach_a else np.zeros(0, np.int64)
    b = np.concatenate(reach_b) if reach_b else np.zeros(0, np.int64)
    # rows in order of id within a group would make the least index the least id; take the minimum by id instead
    order = np.argsort(ids, kind="stable")
    place = np.empty(n, np.int64)
    place[order] = np.arange(n)
    return links, ids[order[_spread(n, place[a], place[b])[place]]]


def near_duplicates(
    vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", label: str = "label", cosine: float = 0.93,
    tables: int = 32, width_of: int = 12, width: float = 2.0, seed: int = 20,
) -> DataFrame:
    """(key, n_links, component_id, kept), one row a row of the input."""
    import pyarrow as pa

    spark = vectors.sparkSession
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"), F.col(label).cast("string").alias("label"))
    finite = F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) != float("inf")))
    usable = F.col("id").isNotNull() & F.col("label").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & finite & F.exists("v", lambda c: c != 0)
    rows = rows.withColumn("ok", F.coalesce(usable, F.lit(False)))
    # adding zero turns -0.0 into 0.0, so equal vectors group together
    classes = materialise(
        rows.where("ok").withColumn("v", F.transform("v", lambda c: c + F.lit(0.0)))
        .groupBy("label", "v").agg(F.min("id").alias("rep"), F.count("*").alias("copies")), "vector-classes"
    )

    def hashed(batches):
        for b in batches:
            lists, lab = b.column(b.schema.get_field_index("v")), b.column(b.schema.get_field_index("label"))
            ids = b.column(b.schema.get_field_index("rep")).to_numpy()
            sizes = np.diff(lists.offsets.to_numpy())
            flat = lists.flatten().to_numpy()
            begin = np.cumsum(sizes) - sizes
            for dims in np.unique(sizes):
                pick = np.nonzero(sizes == dims)[0]
                x = flat[begin[pick][:, None] + np.arange(dims)]
                x = x / np.abs(x).max(axis=1, keepdims=True)
                x /= np.linalg.norm(x, axis=1, keepdims=True)
                k = bucket_keys(x, tables, width_of, width, seed)
                for t in range(tables):
                    yield pa.RecordBatch.from_arrays(
                        [lab.take(pa.array(pick)), pa.array(np.full(len(pick), dims, np.int32)), pa.array(np.full(len(pick), t, np.int32)), pa.array(k[:, t].view(np.int64)), pa.array(ids[pick])],
                        ["label", "dims", "t", "bucket", "rep"],
                    )

    places = materialise(classes.select("label", "v", "rep").mapInArrow(hashed, "label string, dims int, t int, bucket bigint, rep bigint"), "vector-buckets")
    bucket = ["label", "dims", "t", "bucket"]
    shared = places.groupBy(*bucket).agg(F.count("*").alias("n")).where("n > 1")
    # a row's block comes from a hash, the number of blocks from the bucket's size
    placed = places.join(shared, bucket).withColumn("blocks", F.ceil(F.col("n") / F.lit(BLOCK)).cast("int")).withColumn("own", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    met = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("t", "rep", F.xxhash64(*bucket, F.least("own", "other"), F.greatest("own", "other")).alias("g"), F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1).alias("side"), "label", "dims")
    # where two blocks meet, rows of block i come with side 0 and those of block j with side 1
    shipped = met.join(classes.select("rep", "label", F.size("v").alias("dims"), "v", "copies"), ["rep", "label", "dims"]).select("g", "side", "t", "rep", "copies", "v")
    work = shipped.repartition(partitions(spark), "g").sortWithinPartitions("g", "rep")

    def check(batches):
        def settle(part):
            out = []
            g = part.column("g").to_numpy()
            sizes = np.diff(part.column("v").combine_chunks().offsets.to_numpy()) if part.num_rows else np.zeros(0, int)
            for dims in np.unique(sizes):
                pick = np.nonzero(sizes == dims)[0]
                sub = part.take(pa.array(pick))
                x = sub.column("v").combine_chunks().flatten().to_numpy().reshape(len(pick), dims)
                x = x / np.abs(x).max(axis=1, keepdims=True)
                x /= np.linalg.norm(x, axis=1, keepdims=True)
                keys = bucket_keys(x, tables, width_of, width, seed)
                ids = sub.column("rep").to_numpy()
                links, least = _meet(g[pick], sub.column("side").to_numpy(), ids, sub.column("copies").to_numpy(), x, keys, sub.column("t").to_numpy(), cosine)
                some = links > 0
                out.append(pa.RecordBatch.from_arrays([pa.array(ids[some]), pa.array(links[some]), pa.array(least[some])], ["rep", "links", "least"]))
            return out

        held = []
        for b in batches:
            held.append(b)
            if sum(x.num_rows for x in held) < 20_000:
                continue
            all_ = pa.Table.from_batches(held)
            g = all_.column("g").to_numpy()
            cut = int(np.searchsorted(g, g[-1]))  # the last group may go on
            if cut:
                yield from settle(all_.slice(0, cut))
                held = all_.slice(cut).to_batches()
        if held:
            yield from settle(pa.Table.from_batches(held))

    found = materialise(work.mapInArrow(check, "rep bigint, links bigint, least bigint"), "vector-links")
    n_links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    parts = components(found.where("rep <> least").select(F.col("rep").alias("a"), F.col("least").alias("b")), "vector-components")
    joined = (
        classes.select("label", "v", "rep", "copies").join(n_links, "rep", "left").join(parts, F.col("rep") == F.col("node"), "left")
        .select("label", "v", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    )
    good = rows.where("ok").withColumn("v", F.transform("v", lambda c: c + F.lit(0.0))).join(joined, ["label", "v"]).select("id", "n_links", "component_id")
    lone = rows.where("not ok").select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    out = good.unionByName(lone)
    return out.select(F.col("id").alias(key), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))
