"""Queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

import _tokenizer_assets
from pyspark.sql import functions as F

from dyngraph.llm import gif, line_dedup, minhash, mixing, packing, rans, secrets, simhash, toxicity, warc

WORD_VOCABULARY = "word_bpe_49k.json"
BYTE_VOCABULARY = "byte_bpe_50k.json"


def _documents(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_simhash(spark, sf_dir):
    return simhash.near_duplicates(_documents(spark, sf_dir))


def op2_line_templates(spark, sf_dir):
    return line_dedup.drop_recurring_lines(_documents(spark, sf_dir)).select("doc_id", "n_lines", "n_dropped", F.md5("text").alias("text_md5"))


def op3_toxicity(spark, sf_dir):
    docs = _documents(spark, sf_dir)
    return toxicity.score_ids(docs, toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def op4_vector_best_fit(spark, sf_dir):
    """Two further limits of the operator are left open: as few sequences as possible are asked for."""
    return packing.pack(_documents(spark, sf_dir), _tokenizer_assets.path(WORD_VOCABULARY)).select(
        "doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op5_one_permutation_minhash(spark, sf_dir):
    return minhash.edited_fingerprints(_documents(spark, sf_dir))


def op6_pivotal_mix(spark, sf_dir):
    return mixing.mix(_documents(spark, sf_dir))


def op7_rans_ids(spark, sf_dir):
    return rans.round_trip(_documents(spark, sf_dir), _tokenizer_assets.path(BYTE_VOCABULARY))


def op8_secret_forest(spark, sf_dir):
    return secrets.scan(_documents(spark, sf_dir))


def op9_gif_media(spark, sf_dir):
    return gif.media_columns(_documents(spark, sf_dir))


def op10_warc_chunks(spark, sf_dir):
    return warc.round_trip(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries():
    own = [op1_simhash, op2_line_templates, op3_toxicity, op4_vector_best_fit, op5_one_permutation_minhash, op6_pivotal_mix,
           op7_rans_ids, op8_secret_forest, op9_gif_media, op10_warc_chunks, pipeline]
    return {f.__name__: f for f in own}


def oracle_sql():
    return {"op2_line_templates": line_dedup.ORACLE + line_dedup.ORACLE_ROWS, "op10_warc_chunks": warc.ORACLE}
