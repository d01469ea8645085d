"""Queries over the given tables, one per operator, under the names the entry module registers."""

from __future__ import annotations

from pyspark.sql import functions as F

from dyadfactor.llm import bpe, embeddings, licenses, packing, perplexity, pii, quality_rules, simhash, spans, toxicity
from dyadfactor.llm.common import table


def vocabulary_path() -> str:
    from dyadfactor._tokenizer_assets import path

    return path("byte_bpe_50k.json")


def pii_digest(found):
    """The contract's columns from the spans of ``pii.find``."""
    kinds = pii.KINDS
    base = pii._joined(kinds)
    return found.select(
        F.col("id").alias("doc_id"),
        *[F.size(k).cast("long").alias(f"n_{k}") for k in kinds],
        F.sha2(base.cast("binary"), 256).alias("base_sha256"),
        pii._joined([*pii.KIND_NAMES, "context"]).alias("spans"),
        F.size("secret").cast("long").alias("n_secret"),
        F.size("context").cast("long").alias("n_context"),
        sum((F.size(k) for k in (*pii.KIND_NAMES, "context")), F.lit(0)).cast("long").alias("n_spans"),
    )


def op1_pii(spark, sf_dir):
    return pii_digest(pii.find(table(spark, sf_dir, "documents")))


def op2_toxicity(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = toxicity.fit(docs, labels.where(toxicity.in_training()))
    scored = toxicity.score(docs, model).withColumnRenamed("id", "doc_id")
    return scored.select("doc_id", (~toxicity.in_training()).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op3_bpe(spark, sf_dir, path=None):
    return bpe.digests(table(spark, sf_dir, "documents"), path or vocabulary_path()).withColumnRenamed("id", "doc_id")


def op4_licenses(spark, sf_dir):
    return licenses.scan(table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op5_quality_rules(spark, sf_dir):
    return quality_rules.judge(table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op6_simhash(spark, sf_dir):
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(
        F.col("id").alias("doc_id"),
        F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"),
        F.col("component").alias("component_id"),
    )


def op7_quality_classifier(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return perplexity.classify(docs, labels).withColumnRenamed("id", "doc_id")


def op8_embedding_dedup(spark, sf_dir):
    found = embeddings.near_duplicates(table(spark, sf_dir, "embeddings"))
    return found.withColumnsRenamed({"id": "vec_id", "component": "component_id"})


def op9_best_fit_packing(spark, sf_dir):
    """Lengths in words; counting tokens (``vocabulary``) is beyond this query's budget, the pipeline does it."""
    return packing.pack_documents(table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op10_substring_dedup(spark, sf_dir):
    found = spans.remove_repeated_spans(table(spark, sf_dir, "documents"), keep_text=False)
    return found.select(F.col("id").alias("doc_id"), "n_words", "n_removed", F.col("kept").alias("kept_sha256"))


def queries():
    every = (
        op1_pii, op2_toxicity, op3_bpe, op4_licenses, op5_quality_rules,
        op6_simhash, op7_quality_classifier, op8_embedding_dedup, op9_best_fit_packing, op10_substring_dedup,
    )
    return {f.__name__: f for f in every}


def oracle_sql():
    return {}
