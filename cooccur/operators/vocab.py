"""Vocabulary: integer codes by falling frequency, encoding, selection."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cooccur.functions.textprep import positions

#: Terms up to which a vocabulary may be broadcast.
BROADCAST_TERMS = 2_000_000


def build(tokens: DataFrame) -> DataFrame:
    """``(term, term_id, freq)``: ids from 0 by falling frequency, then term.

    Ids need a total order.  Ranks are made within ranges of the ordered vocabulary
    and shifted by the sizes of the ranges before, so no task holds all terms.
    """
    freq = tokens.select(F.explode_outer("tokens").alias("term")).where("term IS NOT NULL").groupBy("term").agg(F.count(F.lit(1)).alias("freq"))
    ordered = freq.repartitionByRange(F.desc("freq"), "term").select("term", "freq", F.spark_partition_id().alias("part"))
    from cooccur.plans.scratch import materialize

    ordered = materialize(ordered, "vocabulary")
    sizes = ordered.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("skip"))  # one row a partition
    rank = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("freq"), "term"))
    return ordered.withColumn("place", rank).join(F.broadcast(before), "part").select("term", (F.col("place") - 1 + F.col("skip")).alias("term_id"), "freq")


def encode(tokens: DataFrame, vocabulary: DataFrame, strategy: str = "auto") -> DataFrame:
    """``(doc_id, ids)`` in token order; terms outside the vocabulary are left out.

    The vocabulary is broadcast if a count shows it small enough, else merged by a
    shuffle; the token arrays are rebuilt by position.
    """
    if strategy not in ("auto", "broadcast", "merge", "shuffle_hash"):
        raise ValueError(f"unknown strategy {strategy!r}")
    if strategy == "auto":
        strategy = "broadcast" if vocabulary.count() <= BROADCAST_TERMS else "merge"
    codes = vocabulary.select("term", "term_id").hint(strategy)
    rows = positions(tokens).join(codes, "term").groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pos", "term_id"))).alias("z"))
    return rows.select("doc_id", F.transform("z", lambda x: x["term_id"]).alias("ids"))


def decode(encoded: DataFrame, vocabulary: DataFrame) -> DataFrame:
    rows = encoded.select("doc_id", F.posexplode("ids").alias("pos", "term_id")).join(vocabulary.select("term", "term_id"), "term_id")
    rows = rows.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pos", "term"))).alias("z"))
    return rows.select("doc_id", F.transform("z", lambda x: x["term"]).alias("tokens"))


def select(vocabulary: DataFrame, min_freq: int = 1, max_share: float = 1.0, top: int | None = None) -> DataFrame:
    """Feature selection: frequent enough, not above a share of all tokens, among the ``top`` first."""
    total = vocabulary.agg(F.sum("freq").alias("total"))
    rows = vocabulary.join(F.broadcast(total)).where((F.col("freq") >= min_freq) & (F.col("freq") <= max_share * F.col("total"))).drop("total")
    return rows if top is None else rows.where(F.col("term_id") < top)


def coverage(vocabulary: DataFrame, bands: int = 20) -> DataFrame:
    """Share of all tokens that the most frequent terms cover, by bands of doubling rank."""
    band = F.floor(F.log2(F.col("term_id") + 1)).cast("int")
    rows = vocabulary.groupBy(band.alias("band")).agg(F.count(F.lit(1)).alias("terms"), F.sum("freq").alias("freq"))
    run = Window.orderBy("band").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # one row a band
    whole = Window.partitionBy()
    return rows.select("band", "terms", "freq", (F.sum("freq").over(run) / F.sum("freq").over(whole)).alias("covered"))
