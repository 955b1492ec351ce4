"""Mixing sources to target weights by systematic sampling.

Every source gets a number of words as its target; each document of it is expected target / size-of-source times.
These expected copies are summed along the source, one random offset is added, and a document is emitted once for
each whole number that its stretch crosses. As all documents of a source are expected equally often, the prefix sum is
their rank times that number; the rank comes from two levels (rank in a bucket, buckets before it), so no task ever
holds a source. Documents lie in order of size bin, then hash, which keeps the words taken close to the target.

Defined results: null or blank text has size 0 and target rules still apply (it may be taken, adding no words); a null
source is a source of its own, last in order; an empty table gives an empty result; repeated rows are documents of
their own; a null id counts as the empty text in the order. Columns of the caller's may have any names.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, partitions

#: Fixed values of the contract: weights repeat along the sources; share of all words taken; most copies of a source.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _fraction(text: Column) -> Column:
    """A number in (0, 1) from md5, alike in every SQL engine."""
    return (F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") + F.lit(0.5)) / F.lit(4294967296.0)


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """(source, source_size) -> adds weight, target. One row a source; water-filling in closed form.

    Weighted shares stop at `most` times a source's size. In order of that cap per weight, the sources before the
    first one that stays below its cap are full; what is left is dealt to the rest by weight.
    """
    w = F.element_at(F.array(*[F.lit(int(x)) for x in weights]), (F.pmod(F.col("_m_k"), F.lit(len(weights))) + 1).cast("int"))
    # the binary form orders by code point; one row for each source, so this window is as small as their list
    ranked = sizes.withColumn("_m_k", F.row_number().over(Window.orderBy(F.col("source").isNull(), F.col("source").cast("binary"))) - 1).withColumn("weight", w)
    by_cap = Window.orderBy((F.lit(most) * F.col("source_size") / F.col("weight")).asc(), F.col("_m_k").asc())
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy(F.lit(1))
    level = ranked.withColumns({
        "_m_total": F.lit(share) * F.sum("source_size").over(everything),
        "_m_full": F.coalesce(F.sum(F.lit(most) * F.col("source_size")).over(before), F.lit(0)),
        "_m_rest": F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)),
    }).withColumn("_m_level", (F.col("_m_total") - F.col("_m_full")) / F.col("_m_rest"))
    open_ = F.when(F.col("_m_level") * F.col("weight") <= F.lit(most) * F.col("source_size"), F.struct(F.lit(most) * F.col("source_size") / F.col("weight"), F.col("_m_k"), F.col("_m_level")))
    water = F.min(open_).over(everything).getField("_m_level")
    cap = (F.lit(most) * F.col("source_size")).cast("double")
    return level.withColumn("target", F.least(cap, F.coalesce(water * F.col("weight"), cap))).select("source", "source_size", "weight", "target")


def mix(docs: DataFrame, text: str = "text", source: str = "source", key: str = "doc_id", weights=WEIGHTS, share: float = SHARE, most: int = MOST, columns: list[str] | None = None) -> DataFrame:
    """(row, size, source_size, target, copies), one row a row of docs; `row` holds its columns (or the named ones), so no
    name of theirs can clash.

    Deterministic: a rerun takes the same documents. The text takes part in the shuffle only if it is asked for.
    """
    names = docs.columns if columns is None else columns
    kinds = dict(docs.dtypes)
    # rows that agree in id and size are told apart by the rest of what they hold
    told = [F.col(f"`{c}`") for c in names if "map<" not in kinds[c] and "variant" not in kinds[c]]
    work = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), word_count(F.col(text)).alias("size"), F.md5(F.coalesce(F.col(key).cast("string"), F.lit(""))).alias("hash"), F.xxhash64(*told).alias("tie"),
        # a null source gets a key of its own, so that grouping, window and join share one partitioning
        F.coalesce(F.concat(F.lit("="), F.col(source)), F.lit("")).alias("origin"),
    )
    # buckets are named by as many digits of the hash as the cluster has use for: more of them leave the order as it is
    digits = max(2, math.ceil(math.log(8 * partitions(docs.sparkSession), 16)))
    work = work.withColumns({"bin": F.floor(F.log2(F.col("size") + F.lit(1)) * 8).cast("int"), "part": F.substring("hash", 1, digits)})
    place = ["origin", "bin", "part"]
    counts = work.groupBy(*place).agg(F.count("*").alias("n"), F.sum("size").alias("words"))
    bins = counts.groupBy("origin", "bin").agg(F.sum("n").alias("n"), F.sum("words").alias("words"))
    named = lambda df: df.withColumn("source", F.when(F.col("origin") != "", F.expr("substring(origin, 2)")))
    goal = targets(named(bins.groupBy("origin").agg(F.sum("words").alias("source_size"))), weights, share, most).select(
        F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit("")).alias("origin"), "source_size", "target"
    )
    # rows ahead of a bucket: those of smaller bins (a few hundred a source) and those of its bin's smaller parts
    before = lambda w: F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    of_bin = bins.select("origin", "bin", before(Window.partitionBy("origin").orderBy("bin")).alias("ahead")).join(goal, "origin")
    of_part = counts.select(*place, before(Window.partitionBy("origin", "bin").orderBy("part")).alias("inside"))
    starts = of_part.join(of_bin, ["origin", "bin"]).select(*place, (F.col("ahead") + F.col("inside")).alias("ahead"), "source_size", "target")
    in_bucket = Window.partitionBy(*place).orderBy("hash", "size", "tie")
    placed = work.withColumn("nth", F.row_number().over(in_bucket)).join(starts, place)
    times = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    offset = _fraction(F.concat(F.lit("offset:"), F.when(F.col("origin") != "", F.expr("substring(origin, 2)")).otherwise(F.lit("null source"))))
    rank = F.col("ahead") + F.col("nth")
    copies = F.floor(offset + rank * times) - F.floor(offset + (rank - 1) * times)
    return placed.select("row", "size", "source_size", "target", F.least(copies, F.lit(most)).cast("long").alias("copies"))


def emit(mixed: DataFrame) -> DataFrame:
    """Each row as often as it is taken, with its own columns. Of rows that agree in id and size but differ otherwise a
    rerun takes the same ones; rows alike in all columns are interchangeable."""
    return mixed.where("copies > 0").select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select("row.*")
