"""The corpus pipeline: five stages over documents, each on all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anchorann.llm import language_id, minhash_dedup, mixing, packing, quality
from anchorann.llm.common import load, materialise, word_count
from anchorann.llm.queries import KEEP_QUALITY, quality_weights, vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: A text this far from every language is rejected.
KEEP_LANGUAGE = 0.1


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in one of the languages learned from the labelled ones; undetermined ones go."""
    profiles = language_id.learn(docs, "doc_id", "text", "lang")
    told = language_id.predict(docs, profiles, keep=COLUMNS)
    return told.where((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= KEEP_LANGUAGE)).select(*COLUMNS)


def good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose posterior of good quality is not low."""
    rated = quality.classify(docs.select("doc_id", "text", "source", "lang"), load(spark, sf_dir, "labels"))
    return keep_ids(docs, rated.where(F.col("posterior") >= KEEP_QUALITY))


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: five-word shingles, similarity 0.8."""
    return keep_ids(docs, minhash_dedup.near_duplicates(docs, words=5, percent=80).where("kept"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as the mix takes it."""
    slim = docs.select("doc_id", "source", word_count(F.col("text")).alias("mix_size"))
    copies = mixing.mix(quality_weights(spark, sf_dir, slim), weight_col="mix_weight", size_col="mix_size")
    # rows of one id share their copies, so that repeated rows don't multiply
    copies = copies.groupBy(F.col("doc_id").alias("m_id")).agg(F.round(F.avg("copies")).cast("long").alias("copies")).where("copies > 0")
    taken = docs.join(copies, F.col("doc_id").eqNullSafe(F.col("m_id")))
    return taken.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).select(*COLUMNS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents and their places in sequences of 1024 tokens."""
    return packing.pack(docs, vocabulary("byte_bpe_50k.json"), spaced=True, end_id=2, size=1024)


def keep_ids(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """The documents whose ids are in kept; documents without an id stay if one such is kept."""
    return docs.join(kept.select(F.col("doc_id").alias("k_id")).distinct(), F.col("doc_id").eqNullSafe(F.col("k_id")), "left_semi").select(*COLUMNS)


STAGES = [
    ("language ID", language),
    ("quality classifier", good),
    ("MinHash near-dedup", distinct),
    ("source mixing", mixed),
    ("best-fit packing", packed),
]

#: SQL can't express the tokenizer, the regression or the n-gram ranks.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialise(docs, "pipeline-" + name.replace(" ", "-"))
    return docs
