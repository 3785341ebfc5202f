"""A corpus from raw documents to token ids: five stages, each over all that the one before kept.

1. Documents that the toxicity machine rejects go.
2. Of each group of near copies one document stays.
3. Personal data are replaced by surrogates.
4. Sources are mixed to their target weights; a document may come several times.
5. Texts are encoded and decoded; ids and decoded bytes are digested.

Stages 1 to 4 return the columns of ``documents``; rows that a stage doesn't
concern pass unchanged.  The stages take null and empty texts, repeated rows and
empty tables as their operators' modules define.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.llm import mixing, ngram_join, surrogates, toxicity, transducer
from cooccur.llm.language_id import fold_of
from cooccur.plans.scratch import materialize
from cooccur.sources.tables import load_table


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from labelled documents of four folds in five, scores all."""
    learn = fold_of(F.col("doc_id"), 5) != 0
    machine = toxicity.train(docs.where(learn), load_table(spark, sf_dir, "labels").where(learn))
    return toxicity.clean(docs, machine)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.one_of_each(docs)


def replace_private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    columns = docs.columns
    out = surrogates.replace(docs)
    return out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)).select(*columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from cooccur import _tokenizer_assets

    ranks = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    # small tables: workers that earlier stages have used share the executor's memory
    return transducer.round_trip(docs, ranks, _tokenizer_assets.PATTERN, room=0.5)


STAGES = [
    ("toxicity", reject_toxic),
    ("ngram_join", drop_near_copies),
    ("pii", replace_private),
    ("mixing", mix_sources),
    ("bpe_codec", encode_tokens),
]

#: SQL can't express stages 1, 3 and 5; tests/llm compares the stages with plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
