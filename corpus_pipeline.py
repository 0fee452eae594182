"""Corpus pipeline: five stages over documents, each written as Parquet and read again."""

from __future__ import annotations

import _tokenizer_assets

from dyngraph.llm import line_dedup, mixing, near_copies, packing, toxicity
from dyngraph.plans.durable import materialise


def reject_toxic(spark, docs, sf_dir):
    """Documents that the ordinal model grades as toxic go."""
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.reject_toxic(docs, model)


def drop_lines(spark, docs, sf_dir):
    """Recurring line templates go; every document stays."""
    return line_dedup.drop_recurring_lines(docs).select(*docs.columns)


def keep_one_of_copies(spark, docs, sf_dir):
    """One document of each group of near duplicates (five words, similarity 0.8) stays."""
    return near_copies.keep_one(docs)


def mix_sources(spark, docs, sf_dir):
    """Sources are brought to their target weights; a document is taken 0 to 3 times."""
    return mixing.mixed_documents(docs)


def pack_sequences(spark, docs, sf_dir):
    """Pieces of all documents of the mix and their places in sequences of 2,048 tokens."""
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("toxicity", reject_toxic), ("line_dedup", drop_lines), ("near_dedup", keep_one_of_copies),
          ("mixing", mix_sources), ("packing", pack_sequences)]

ORACLE_SQL = None


def run(spark, sf_dir):
    """All stages over documents; the rows of the last one."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
