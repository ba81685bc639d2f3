"""Queries of the operators of this subpackage, one for each, over whole tables; SQL twins where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann_additive, embedding_dedup, language_id, license_scan, minhash_dedup, mixing, packing, quality, sharding, sst, twins
from .common import load, scratch_path, word_count


#: Posterior probability of good quality from which a document is kept.
KEEP_QUALITY = 0.2


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(load(spark, sf_dir, "documents"))


def op2_hamming_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash_dedup.near_duplicates(load(spark, sf_dir, "documents"), words=2, percent=80)


def op3_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(load(spark, sf_dir, "embeddings"), cosine=0.98)


def held_out() -> Column:
    """The fifth of ids that classifiers don't learn from."""
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0


def op5_rank_order_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    profiles = language_id.learn(docs.where(~held_out()), "doc_id", "text", "lang")
    return language_id.predict(docs, profiles).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def op7_site_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"), train_on=~held_out())
    return out.withColumn("held_out", held_out()).withColumn("keep", F.col("posterior") >= KEEP_QUALITY)


def vocabulary(name: str) -> str:
    """Place of a public tokenizer's file."""
    from anchorann import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op4_swap_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return packing.pack(docs, vocabulary("byte_bpe_50k.json"), spaced=True, end_id=2, size=1024)


def op6_minimax_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.shard(load(spark, sf_dir, "documents"), shards=8, columns=["doc_id"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op8_additive_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "embeddings")
    return ann_additive.search(rows, rows.where(F.col("vec_id") % 20 == 0), k=20)


def op9_token_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "sst")
    manifest = sst.write(load(spark, sf_dir, "documents"), path, vocabulary("word_bpe_49k.json"), spaced=False, end_id=1)
    return sst.read(manifest, path)


def quality_weights(spark: SparkSession, sf_dir: str, docs: DataFrame) -> DataFrame:
    """docs with mix_weight: 2 for documents labelled good, 1/2 for bad ones, 1 for the rest."""
    labels = load(spark, sf_dir, "labels").groupBy(F.col("doc_id").alias("l_id")).agg(F.max("quality").alias("l_quality"))
    weight = F.when(F.col("l_quality") == 1, 2.0).when(F.col("l_quality") == 0, 0.5).otherwise(1.0)
    return docs.join(labels, F.col("doc_id") == F.col("l_id"), "left").withColumn("mix_weight", weight).drop("l_id", "l_quality")


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    slim = docs.select("doc_id", "source", word_count(F.col("text")).alias("mix_size"))
    mixed = mixing.mix(quality_weights(spark, sf_dir, slim), weight_col="mix_weight", size_col="mix_size")
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_license_scan, op2_hamming_dedup, op3_embedding_dedup, op4_swap_packing, op5_rank_order_language, op6_minimax_sharding, op7_site_quality, op8_additive_search, op9_token_tables, op10_source_mixing)}


def oracle_sql() -> dict[str, str]:
    """The other queries need hashes, tokenizers or fitted models that SQL lacks; tests hold them against brute force."""
    return {
        "op1_license_scan": twins.license_scan(license_scan.LICENSES),
        "op2_hamming_dedup": twins.NEAR_DUPLICATES,
        "op3_embedding_dedup": twins.EMBEDDINGS,
        "op8_additive_search": twins.NEAREST,
        "op10_source_mixing": twins.MIX,
    }
