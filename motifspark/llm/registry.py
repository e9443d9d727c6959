"""The training-data operators' queries with production parameters, and their SQL."""

from __future__ import annotations

import uuid

from motifspark import _tokenizer_assets

from .common import shared_dir, table


def op1_near_duplicates(spark, sf_dir):
    from .neardup import classes

    return classes(table(spark, sf_dir, "documents"))


def op2_token_counts(spark, sf_dir):
    from .pieces import token_counts

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op3_quality(spark, sf_dir):
    from .quality import score_documents

    return score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op4_fingerprints(spark, sf_dir):
    from .fingerprints import fingerprints

    return fingerprints(table(spark, sf_dir, "documents"))


def op5_substring_dedup(spark, sf_dir):
    from .repeats import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"))


def op6_sharding(spark, sf_dir):
    from .sharding import shard_documents

    return shard_documents(table(spark, sf_dir, "documents"), shards=8, vnodes=64, law="rows")


def op7_transport_streams(spark, sf_dir):
    from .media import media_features

    return media_features(table(spark, sf_dir, "documents"))


def op8_token_ids(spark, sf_dir):
    from .tokenids import token_ids

    out = f"{shared_dir(spark)}/token-ids-{uuid.uuid4().hex}"
    return token_ids(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), out)


def op9_sentencepiece(spark, sf_dir):
    from .pieces import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op10_mixing(spark, sf_dir):
    from .mixing import mix_plan

    return mix_plan(table(spark, sf_dir, "documents"), max_passes=2.0)


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_near_duplicates, op2_token_counts, op3_quality, op4_fingerprints, op5_substring_dedup, op6_sharding, op7_transport_streams, op8_token_ids, op9_sentencepiece, op10_mixing, pipeline)}


def queries():
    return dict(QUERIES)


def oracle_sql():
    from .repeats import REMOVED_SQL

    return {"op5_substring_dedup": REMOVED_SQL}
