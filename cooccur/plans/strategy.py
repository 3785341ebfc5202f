"""Choosing how to key the intermediate data, from one scan of statistics.

Modelled bytes decide.  A task's merging leaves the same cells for either key; pairs
repeat the row word with each, stripes name it once a row.  Merged stripes have at
most as many entries as there are cells, which the sketch of distinct terms bounds
from above, and at most as many rows as terms.  They move fewer bytes than pairs
wherever a row has more than one neighbour; merging never sends more.  Measured times
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec
from cooccur.operators import pairs, stripes
from cooccur.plans import measures

#: Bytes of a shuffle partition aimed at.
PARTITION_BYTES = 200 << 20

# Settings that plans rely on; all are defaults of the engine or tuning of a session's own queries.
SETTINGS = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.requireAllClusterKeysForDistribution": "false",
    "spark.sql.session.timeZone": "UTC",
}


def pin(spark: SparkSession) -> None:
    """Set what may be set in a running session."""
    for key, value in SETTINGS.items():
        spark.conf.set(key, value)


def estimate(tokens: DataFrame, spec: NeighbourSpec) -> dict[str, int]:
    """Pair and stripe emissions (exact) and distinct terms (sketch) of a collection, by one aggregate."""
    rows = tokens.select(F.size("tokens").cast("long").alias("n"), F.posexplode_outer("tokens").alias("pos", "term"))
    first = F.coalesce(F.col("pos"), F.lit(0)) == 0
    n = F.greatest(F.col("n"), F.lit(0))
    out = rows.agg(
        F.coalesce(F.sum(F.when(first, measures._emitted(n, spec))), F.lit(0)).alias("pairs"),
        F.coalesce(F.sum(F.when(first, measures._with_neighbour(n, spec))), F.lit(0)).alias("stripes"),
        F.approx_count_distinct("term", 0.02).alias("terms"),
    )
    return out.first().asDict()


def choose(facts: dict[str, int], spec: NeighbourSpec) -> str:
    """``buffered`` stripes, or ``pairs`` where these move fewer bytes: where rows have one neighbour each."""
    as_pairs = measures.model_bytes(facts["pairs"])
    cells = min(facts["pairs"], facts["terms"] ** 2)
    as_stripes = measures.model_bytes(min(facts["terms"], facts["stripes"]) if cells < facts["pairs"] else facts["stripes"], cells)
    return "buffered" if as_stripes < as_pairs else "pairs"


def partitions_for(facts: dict[str, int]) -> int:
    return max(1, math.ceil(measures.model_bytes(facts["pairs"]) / PARTITION_BYTES))


def count(tokens: DataFrame, spec: NeighbourSpec, strategy: str = "auto") -> DataFrame:
    """Cells by the strategy named, or by the one that the statistics choose; rows of very frequent words are dealt over tasks."""
    if strategy == "auto":
        strategy = choose(estimate(tokens, spec), spec)
    if strategy == "pairs":
        return pairs.count(tokens, spec)
    if strategy in ("stripes", "buffered"):
        return stripes.count(tokens, spec, combine="buffer" if strategy == "buffered" else "off", hot=stripes.hot_words(tokens))
    if strategy == "blocked":
        return stripes.count_blocked(tokens, spec, 64).groupBy("w", "u").agg(F.sum("c").alias("c"))
    raise ValueError(f"unknown strategy {strategy!r}")
