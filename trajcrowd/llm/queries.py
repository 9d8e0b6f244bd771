"""The registered queries of the ten operators, with SQL where DuckDB can express them."""

from __future__ import annotations

from trajcrowd.llm import decontamination, embedding_duplicates, language_model, near_duplicates, packing, personal_data, secrets, sharding, tokens, toxicity
from trajcrowd.llm.common import table


def op3_best_fit_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents"), tokens.path("byte_bpe_50k.json"), tokens.path("byte_bpe_50k.tiktoken"))


def op8_token_counts(spark, sf_dir):
    return tokens.count_tokens(table(spark, sf_dir, "documents"), tokens.path("byte_bpe_50k.json"))


def queries():
    return {
        "op1_decontamination": decontamination.op1_decontamination,
        "op2_toxicity": toxicity.op2_toxicity,
        "op3_best_fit_packing": op3_best_fit_packing,
        "op4_language_model": language_model.op4_language_model,
        "op5_secret_scan": secrets.op5_secret_scan,
        "op6_label_propagation_shards": sharding.op6_label_propagation_shards,
        "op7_minhash_near_duplicates": near_duplicates.op7_minhash_near_duplicates,
        "op8_token_counts": op8_token_counts,
        "op9_personal_data": personal_data.op9_personal_data,
        "op10_embedding_near_duplicates": embedding_duplicates.op10_embedding_near_duplicates,
    }


def oracle_sql():
    return {}
