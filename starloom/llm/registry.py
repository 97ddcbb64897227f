"""Queries of the training-data operators and of the pipeline, and their SQL."""

from __future__ import annotations

from . import chat, decontaminate, language_id, packing, pii, sharding, simhash, toxicity, url_filter, vector_dedup

MODULES = (pii, language_id, url_filter, vector_dedup, simhash, sharding, chat, decontaminate, toxicity, packing)


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {k: f for m in MODULES for k, f in m.QUERIES.items()} | {"pipeline": pipeline}


def oracle_sql() -> dict[str, str]:
    return {k: s for m in MODULES for k, s in m.SQL.items()}
