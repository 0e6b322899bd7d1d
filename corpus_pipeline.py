"""A cleaning pipeline over documents, stage by stage.

Toxic documents go, repeated line chunks are cut, one document of each group of
near copies stays, the sources are mixed to their weights, and what is left is
packed into sequences of token ids.
"""

from __future__ import annotations

from distagg import _tokenizer_assets
from pyspark.sql import functions as F

from distagg.llm import lines, mixing, packing, shingles, toxicity
from distagg.sources.scratch import materialise
from distagg.sources.tables import table

TOKENIZER = "word_bpe_49k.json"


def drop_toxic(spark, docs, sf_dir):
    """Documents under the toxicity limit; learnt from labels of learnable rows."""
    return toxicity.without_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def dedup_lines(spark, docs, sf_dir):
    """Documents without repeated multi-line chunks; ``n_chars`` follows the text."""
    rows, removed = lines.dedup_lines(docs)
    counted = F.when(F.col(removed) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return rows.withColumn("n_chars", counted).drop(removed)


def one_of_each_group(spark, docs, sf_dir):
    """The smallest document of each group at five words and 0.8."""
    return shingles.one_of_each(docs, n=5, percent=80)


def mix_sources(spark, docs, sf_dir):
    """Documents as often as the mix takes them."""
    return mixing.mixed_documents(docs)


def pack_sequences(spark, docs, sf_dir):
    """Pieces of documents with their place in sequences."""
    return packing.pack(docs, _tokenizer_assets.path(TOKENIZER))


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", dedup_lines),
    ("n-gram Jaccard join", one_of_each_group),
    ("mixing sources to target weights", mix_sources),
    ("best-fit packing", pack_sequences),
]
ORACLE_SQL = None


def run(spark, sf_dir):
    """All stages in order, each over what the one before it wrote."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), "stage")
    return STAGES[-1][1](spark, docs, sf_dir)
