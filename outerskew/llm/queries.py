"""Registered queries of the training-data operators, and their DuckDB SQL where SQL can say it."""

from __future__ import annotations

from outerskew import _tokenizer_assets

from outerskew.llm import langid, licenses, media, merges, mixing, passages, simhash, tokencount, tokenfiles, vectors
from outerskew.llm.common import table

PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
BYTE_BPE = _tokenizer_assets.path("byte_bpe_50k.json")


def op1_token_counts(spark, sf_dir):
    return tokencount.count_tokens(table(spark, sf_dir, "documents"), PIECES)


def op2_simhash_classes(spark, sf_dir):
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op3_merge_dropout(spark, sf_dir):
    return merges.encode(table(spark, sf_dir, "documents"), PIECES, rate=0.1, seed=1, keep_ids=False)


def op4_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return langid.identify(docs, langid.fit(docs))


def op5_embedding_classes(spark, sf_dir):
    return vectors.near_duplicates(table(spark, sf_dir, "embeddings"))


def op6_media_columns(spark, sf_dir):
    return media.media_digests(table(spark, sf_dir, "documents"))


def op7_source_mix(spark, sf_dir):
    return mixing.mix(table(spark, sf_dir, "documents"))


def op8_token_files(spark, sf_dir):
    return tokenfiles.token_file_digests(table(spark, sf_dir, "documents"), BYTE_BPE)


def op9_license_scan(spark, sf_dir):
    return licenses.scan(table(spark, sf_dir, "documents"))


def op10_repeated_passages(spark, sf_dir):
    return passages.repeated(table(spark, sf_dir, "documents"))


def queries() -> dict:
    found = (op1_token_counts, op2_simhash_classes, op3_merge_dropout, op4_language_id, op5_embedding_classes, op6_media_columns, op7_source_mix, op8_token_files, op9_license_scan, op10_repeated_passages)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op7_source_mix": mixing.MIX_SQL, "op9_license_scan": licenses.scan_sql()}
