"""Queries of this subpackage, by name, and SQL where SQL can say the same."""

from __future__ import annotations

from distagg import _tokenizer_assets
from pyspark.sql import functions as F

from distagg.llm import langid, lines, mixing, packing, pii, search, shingles, suffixes, toxicity, vectors
from distagg.sources.tables import table


def op1_line_dedup(spark, sf_dir):
    rows, removed = lines.dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return rows.withColumnRenamed(removed, "removed_lines")


def op2_embedding_near_dedup(spark, sf_dir):
    return vectors.near_duplicates(table(spark, sf_dir, "embeddings"))


def op3_pii(spark, sf_dir):
    return pii.find(table(spark, sf_dir, "documents"))


def op4_best_fit_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op5_suffix_dedup(spark, sf_dir):
    return suffixes.repeated_passages(table(spark, sf_dir, "documents"))


def op6_mix_sources(spark, sf_dir):
    return mixing.mix(table(spark, sf_dir, "documents"))


def op7_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return langid.identify(docs, langid.train(docs))


def op8_exact_top_k(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings")
    return search.top_k(rows, rows.where(F.col("vec_id") % 50 == 0))


def op9_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op10_ngram_jaccard_join(spark, sf_dir):
    return shingles.near_duplicates(table(spark, sf_dir, "documents"), n=4, percent=85)


def queries() -> dict:
    return {name: q for name, q in globals().items() if name.startswith("op")}


def oracle_sql() -> dict:
    return {
        "op1_line_dedup": lines.ORACLE, "op2_embedding_near_dedup": vectors.ORACLE, "op5_suffix_dedup": suffixes.ORACLE,
        "op6_mix_sources": mixing.ORACLE, "op8_exact_top_k": search.ORACLE, "op10_ngram_jaccard_join": shingles.ORACLE,
    }
