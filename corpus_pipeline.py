"""A corpus pipeline of four stages over `documents`: toxicity, near duplicates, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the next
stage's docs. Stages that keep documents return the columns of their input; the last returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathsieve.llm import minhash_dedup, mixing, packing, tokens, toxicity
from pathsieve.llm.common import materialise, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score below 0.7; the lexicon is learnt from the labelled ones among them that are not held out.

    Null and empty texts have the base score, so they stay unless nearly all labels are toxic; equal texts share their
    fate; repeated rows and null ids are judged each; without labels of both kinds nothing (or, with toxic ones alone,
    everything) is rejected; an empty table stays empty; further columns pass through.
    """
    model = toxicity.fit(toxicity.training_sample(docs.select("doc_id", "text"), table(spark, sf_dir, "labels")))
    return toxicity.keep_clean(docs, model)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: that with the smallest id.

    All empty and null texts are one group; rows that repeat an id with an equal text are one; rows without an id stay
    (equal ones once); an empty table stays empty; further columns pass through.
    """
    return minhash_dedup.keep_first(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target takes them: never, once or twice.

    A null source is a source of its own; texts without words add nothing to a target but may be taken; ties in id and
    size are broken by content, so a rerun takes the same rows; an empty table stays empty; further columns pass through.
    """
    return mixing.emit(mixing.mix(docs))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 2,048 tokens: (doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset).

    Copies that mixing took twice are packed twice, as are repeated rows; null and empty texts are the end id alone; a
    null id keeps its null; an empty table gives no piece.
    """
    return packing.pack(docs.select("doc_id", "text"), tokens.word_bpe())


STAGES = [("toxicity", drop_toxic), ("near duplicates", drop_near_duplicates), ("mixing", mix_sources), ("packing", pack_sequences)]

#: Scores, signatures and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
