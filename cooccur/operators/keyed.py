"""The generic two-stage skeleton: keyed partials from each record, a grouping, results from each key."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def run(
    df: DataFrame,
    mapper: Column,
    reducer: Callable[[Column], Column] | Callable,
    combine: str = "partial",
    partitions: int | None = None,
    schema: str | None = None,
) -> DataFrame:
    """Map, group, reduce.

    ``mapper`` is a column of ``array<struct<key, value>>``.  A declarative reducer
    gets the value column and returns an aggregate: combined before the shuffle
    with ``"partial"``, exchanged raw with ``"off"``.  With ``schema`` the reducer is
    a pandas function over a group; such a reducer has no combiner.
    """
    if combine not in ("partial", "off"):
        raise ValueError("combine is 'partial' or 'off'")
    rows = df.select(F.inline_outer(mapper)).where(F.col("key").isNotNull())
    if schema is not None:
        return rows.groupBy("key").applyInPandas(reducer, schema)
    if combine == "off":
        rows = rows.repartition(partitions, "key") if partitions else rows.repartition("key")
    return rows.groupBy("key").agg(reducer(F.col("value")).alias("value"))
