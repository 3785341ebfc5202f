"""Queries and SQL of this subpackage, gathered from its modules."""

from __future__ import annotations

from importlib import import_module

#: Modules of the operators, in the order of their numbers.
MODULES = ["mixing", "embedding_dedup", "toxicity", "language_id", "token_counts", "repair_store", "transducer", "ngram_join", "surrogates", "avi_media"]


def _gather(name: str) -> dict:
    found: dict = {}
    for module in MODULES:
        found |= getattr(import_module(f"{__package__}.{module}"), name)
    return found


def _pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return _gather("QUERIES") | {"pipeline": _pipeline}


def oracle_sql() -> dict:
    return _gather("ORACLE_SQL")
