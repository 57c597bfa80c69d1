"""The thin contract queries of the corpus operators, with their SQL where SQL can express them."""

from __future__ import annotations

from deid_engine.session import load


def op1_best_fit_packing(spark, sf_dir):
    from deid_engine.llm.packing import pack_documents

    return pack_documents(load(spark, sf_dir, "documents"), "word_bpe_49k.json")


def op2_language_id(spark, sf_dir):
    from deid_engine.llm.langid import identify

    return identify(load(spark, sf_dir, "documents"))


def op3_pii_boosting(spark, sf_dir):
    from deid_engine.llm.pii import detection_digest

    return detection_digest(load(spark, sf_dir, "documents"))


def op4_chat_formatting(spark, sf_dir):
    from deid_engine.llm.chat import conversation_query

    return conversation_query(load(spark, sf_dir, "conversations"))


def op5_substring_recompression(spark, sf_dir):
    from deid_engine.llm.substring_dedup import remove_repeats

    return remove_repeats(load(spark, sf_dir, "documents"), keep_text=False)


def op6_suffix_array_dedup(spark, sf_dir):
    from deid_engine.llm.suffix_dedup import remove_repeats

    return remove_repeats(load(spark, sf_dir, "documents"), keep_bytes=False)


def op7_order_minhash(spark, sf_dir):
    from deid_engine.llm.order_minhash import edited_fingerprints

    return edited_fingerprints(load(spark, sf_dir, "documents"))


def op8_ngram_jaccard_join(spark, sf_dir):
    from deid_engine.llm.jaccard import similarity_join

    return similarity_join(load(spark, sf_dir, "documents"))


def op9_benchmark_decontamination(spark, sf_dir):
    from deid_engine.llm.decontaminate import contamination_digest

    return contamination_digest(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op10_token_counts(spark, sf_dir):
    from deid_engine.llm.token_counts import count_tokens

    return count_tokens(load(spark, sf_dir, "documents"), "byte_bpe_50k.json")


def queries() -> dict:
    return {f.__name__: f for f in (op1_best_fit_packing, op2_language_id, op3_pii_boosting, op4_chat_formatting, op5_substring_recompression, op6_suffix_array_dedup, op7_order_minhash, op8_ngram_jaccard_join, op9_benchmark_decontamination, op10_token_counts)}


def oracle_sql() -> dict:
    from deid_engine.llm import chat, decontaminate

    return {"op4_chat_formatting": chat.SQL, "op9_benchmark_decontamination": decontaminate.SQL}
