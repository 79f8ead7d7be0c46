"""The queries of the training-data operators."""

from __future__ import annotations

from tuplesieve.llm import embeddings, hnsw, licenses, mixing, packing, pii, secrets, simhash, substrings, toxicity
from tuplesieve.llm.common import table


def op1_substring_dedup(spark, sf_dir):
    return substrings.digest(table(spark, sf_dir, "documents"))


def op2_nearest_vectors(spark, sf_dir):
    return hnsw.digest(table(spark, sf_dir, "embeddings"))


def op3_secret_scan(spark, sf_dir):
    return secrets.digest(table(spark, sf_dir, "documents"))


def op4_mix_sources(spark, sf_dir):
    return mixing.digest(table(spark, sf_dir, "documents"))


def op9_simhash_neardup(spark, sf_dir):
    return simhash.digest(table(spark, sf_dir, "documents"))


def op5_toxicity(spark, sf_dir):
    return toxicity.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_pack_sequences(spark, sf_dir):
    return packing.digest(table(spark, sf_dir, "documents"))


def op7_embedding_neardup(spark, sf_dir):
    return embeddings.digest(table(spark, sf_dir, "embeddings"))


def op8_license_scan(spark, sf_dir):
    return licenses.digest(table(spark, sf_dir, "documents"))


def op10_pii(spark, sf_dir):
    return pii.digest(table(spark, sf_dir, "documents"), pii.default_field())


def queries():
    return {k: f for k, f in globals().items() if k.startswith("op")}


def oracle_sql():
    return {"op1_substring_dedup": substrings.ORACLE, "op7_embedding_neardup": embeddings.ORACLE, "op4_mix_sources": mixing.ORACLE}
