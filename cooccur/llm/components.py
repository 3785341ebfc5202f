"""Connected components of links between 64-bit vertices, by contraction of whole graphs.

Tasks first replace their links by spanning ones.  While more are left than a task
may hold, every vertex points to its smallest neighbour if that is smaller, the
pointers are shortened until they reach roots, and links between roots form the
next, smaller graph; the rest is one task's work.  Tables of a round are written to
the scratch folder, so a lost executor costs a stage and plans stay short.
Aggregates combine before the shuffle, and joins are between stored tables, which
lets the planner split a vertex with very many links.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur.plans.scratch import discard, materialize

#: Links that a task merges at a time before they are shuffled; as many end in one task.
LOCAL = 1_000_000


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (vertex, smallest vertex of its component) that span the same components as the links given."""
    ids, where = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = where[: len(a)], where[len(a) :]
    root = np.arange(len(ids))
    while True:
        low, high = np.minimum(root[x], root[y]), np.maximum(root[x], root[y])
        if (low == high).all():
            break
        np.minimum.at(root, high, low)
        while (root != root[root]).any():
            root = root[root]
    moved = root != np.arange(len(ids))
    return ids[moved], ids[root[moved]]


def _local(batches):
    held: list[pa.RecordBatch] = []

    def flush():
        a, b = (np.concatenate([x.column(i).to_numpy() for x in held]) for i in range(2))
        held.clear()
        v, r = forest(a, b)
        return pa.RecordBatch.from_arrays([pa.array(r, pa.int64()), pa.array(v, pa.int64())], names=["a", "b"])

    for batch in batches:
        held.append(batch)
        if sum(x.num_rows for x in held) >= LOCAL:
            yield flush()
    if held:
        yield flush()


def components(links: DataFrame) -> DataFrame:
    """``links(a, b)`` of non-null 64-bit vertices to ``(v, root)``: root is the smallest vertex of v's component.

    Holds every vertex of a link between two different vertices.
    """
    links = links.where(F.col("a") != F.col("b")).select("a", "b").mapInArrow(_local, "a long, b long")
    links = materialize(links, "cc-links")
    known: DataFrame | None = None
    while links.count() > LOCAL:
        both = links.select(F.col("a").alias("v"), F.col("b").alias("u")).union(links.select("b", "a"))
        step = materialize(both.groupBy("v").agg(F.min("u").alias("u")).select("v", F.least("v", "u").alias("root")), "cc-step")
        step = _shorten(step)
        known = step if known is None else _moved(known, step)
        ends = links
        for end in ("a", "b"):
            ends = ends.join(step.select(F.col("v").alias(end), F.col("root").alias(f"{end}_root")), end)
        ends = ends.where("a_root <> b_root").select(F.least("a_root", "b_root").alias("a"), F.greatest("a_root", "b_root").alias("b"))
        closed, links = links, materialize(ends.distinct().mapInArrow(_local, "a long, b long"), "cc-links")
        discard(closed)
    # each row is a vertex and the smallest of its component, but for that one itself
    last = materialize(links.repartition(1).mapInArrow(_local, "a long, b long"), "cc-last")
    step = last.select(F.col("b").alias("v"), F.col("a").alias("root")).union(last.select("a", "a").distinct())
    return step if known is None else _moved(known, step)


def _moved(known: DataFrame, step: DataFrame) -> DataFrame:
    """Known pointers led on by a round's pointers between roots."""
    to = step.select(F.col("v").alias("root"), F.col("root").alias("next"))
    return materialize(known.join(to, "root", "left").select("v", F.coalesce("next", "root").alias("root")), "cc-known")


def _shorten(step: DataFrame) -> DataFrame:
    """Pointers to roots: each round doubles the length that a pointer spans."""
    while True:
        to = step.select(F.col("v").alias("root"), F.col("root").alias("next"))
        step = materialize(step.join(to, "root").select("v", F.col("next").alias("root"), (F.col("next") < F.col("root")).alias("moved")), "cc-step")
        if not step.where("moved").limit(1).count():
            return step.select("v", "root")
        step = step.select("v", "root")
