"""Baselines: the matrix in one memory, and relational brute force."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec
from cooccur.operators import blocks


def in_memory_matrix(tokens: DataFrame, spec: NeighbourSpec, max_cells: int = 2_000_000) -> Counter:
    """The whole matrix in the driver's memory, for small collections only; refuses beyond ``max_cells``."""
    cells: Counter = Counter()
    for row in tokens.select("tokens").toLocalIterator():
        words = row["tokens"] or []
        for i, w in enumerate(words):
            for j in range(max(0, i - spec.before), min(len(words), i + spec.after + 1)):
                if j != i:
                    cells[w, words[j]] += 1
        if len(cells) > max_cells:
            raise MemoryError(f"more than {max_cells} cells: use pairs or stripes")
    return cells


def self_join(positions: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """Cells by an equi-join on the document with a band on the position."""
    a = positions.select("doc_id", F.col("pos").alias("i"), F.col("term").alias("w"))
    b = positions.select("doc_id", F.col("pos").alias("j"), F.col("term").alias("u"))
    step = F.col("j") - F.col("i")
    rows = a.join(b, "doc_id").where((step != 0) & step.between(-spec.before, spec.after))
    return rows.groupBy("w", "u").agg(F.count(F.lit(1)).alias("c"))


def offset_join(positions: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """The same as an equi-join on document and position, after a row for each offset; positions and cells are exchanged in compressed blocks."""
    return blocks.joined(positions, spec)


def lead_form(positions: DataFrame, m: int) -> DataFrame:
    """The symmetric window by lead functions: each pair of positions once, then both orders."""
    order = Window.partitionBy("doc_id").orderBy("pos")
    ahead = F.array(*[F.lead("term", k).over(order) for k in range(1, m + 1)])
    pairs = positions.select(F.col("term").alias("w"), ahead.alias("ahead")).select("w", F.explode("ahead").alias("u")).where("u IS NOT NULL")
    both = pairs.union(pairs.select(F.col("u").alias("w"), F.col("w").alias("u")))
    return both.groupBy("w", "u").agg(F.count(F.lit(1)).alias("c"))
