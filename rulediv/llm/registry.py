"""Queries of the corpus operators with production parameters, and their SQL where SQL can say it."""

from __future__ import annotations

from rulediv.llm.shared import documents


def _tokenizer(name: str) -> str:
    from rulediv import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_media_columns(spark, sf_dir):
    from rulediv.llm.media import media_columns

    return media_columns(documents(spark, sf_dir))


def op5_token_counts(spark, sf_dir):
    from rulediv.llm.token_counts import count_tokens

    return count_tokens(documents(spark, sf_dir), _tokenizer("piece_bpe_32k.model"))


def op6_packing(spark, sf_dir):
    from rulediv.llm.packing import pack

    return pack(documents(spark, sf_dir), _tokenizer("word_bpe_49k.json"))


def op2_suffix_dedup(spark, sf_dir):
    from rulediv.llm.repeats import dedup_repeats

    return dedup_repeats(documents(spark, sf_dir))


def op3_toxicity(spark, sf_dir):
    from rulediv.llm.toxicity import score_toxicity

    return score_toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op10_language_id(spark, sf_dir):
    from rulediv.llm.language import predict_language

    return predict_language(documents(spark, sf_dir))


def op7_mixing(spark, sf_dir):
    from rulediv.llm.mixing import mix

    return mix(documents(spark, sf_dir))


def op8_quality(spark, sf_dir):
    from rulediv.llm.quality import classify_quality

    return classify_quality(documents(spark, sf_dir))


def op9_fingerprints(spark, sf_dir):
    from rulediv.llm.fingerprints import fingerprint_documents

    return fingerprint_documents(documents(spark, sf_dir))


def op4_near_duplicates(spark, sf_dir):
    from rulediv.llm.minhash import near_duplicates

    return near_duplicates(documents(spark, sf_dir))


def queries():
    import corpus_pipeline

    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)} | {"pipeline": corpus_pipeline.run}


def oracle_sql():
    from rulediv.llm import minhash, mixing, repeats

    return {"op2_suffix_dedup": repeats.REPEATS_SQL, "op4_near_duplicates": minhash.NEAR_SQL, "op7_mixing": mixing.MIX_SQL}
