"""A corpus cleaned in five stages; each takes (spark, docs, sf_dir) and all but the last return the columns of documents.

Rows that repeat an id stay or go together as near duplicates and have verdicts of their own elsewhere; rows with a
null id are never near duplicates of others. Null and empty texts are never toxic, repeated or contaminated by
themselves and pass through all stages; texts are processed whole, however long; of equal rows, each is treated alike.
Empty tables give empty results, and other columns pass through unchanged.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foresweep.llm import common, line_chunks, ngram_join, phrase_index, piece_codec, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the compression-distance classifier rejects."""
    return toxicity.rejected(docs, toxicity.train(docs, common.table(spark, sf_dir, "labels")))


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that repeat stay at their first place; documents that lose all of their words go."""
    out = line_chunks.dedup_lines(docs)
    lost = (F.col("removed_words") > 0) & ~F.col("text").rlike(r"[^\x20\x09-\x0D]")
    n = F.when(F.col("removed_lines") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    return out.where(~F.coalesce(lost, F.lit(False))).withColumn("n_chars", n).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document (the smallest id) of each group linked by a Jaccard similarity of 0.8 on five-word shingles."""
    groups = ngram_join.similar_documents(docs, 5, 80)
    return docs.join(groups.where("doc_id <> component_id").select("doc_id").distinct(), "doc_id", "left_anti").select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without documents of which a twentieth or more of the words stand in benchmark passages; that hangs on the text
    alone, by whose hash the verdicts come back, so that rows without an id, or with one that repeats, have their own."""
    key = F.xxhash64(F.coalesce("text", F.lit("")))
    found = phrase_index.decontaminate(docs.select(key.alias("doc_id"), "text"), common.table(spark, sf_dir, "benchmark"))
    bad = found.where("contaminated").select(F.col("doc_id").alias("_hash")).distinct()
    return docs.join(bad, key == bad["_hash"], "left_anti").select(*docs.columns)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every remaining text, and whether they decode to it."""
    return piece_codec.encode(docs, piece_codec.model_path())


def _small(stage):
    """The stage over small Arrow batches, its last plan included, which the caller runs."""

    def f(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        common.small_batches(spark)
        return stage(spark, docs, sf_dir)

    f.__name__, f.__doc__ = stage.__name__, stage.__doc__
    return f


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_passages),
    ("ngram_join", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("piece_codec", encode_pieces),
]
STAGES = [(name, _small(stage)) for name, stage in STAGES]

#: The classifier and the tokenizer can't be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        after = stage(spark, docs, sf_dir)
        if i == len(STAGES) - 1:
            return after
        after = common.saved(after, name)
        common.dropped(*([docs] if i else []))
        docs = after
