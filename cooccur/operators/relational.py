"""Joint events of relational tables, and the joins and windows that they need."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def basket_pairs(items: DataFrame, basket: str, item: str) -> DataFrame:
    """Unordered pairs of distinct items of a basket: ``(a, b, c)``, c = number of baskets with both."""
    rows = items.select(F.col(basket).alias("k"), F.col(item).alias("x")).where("k IS NOT NULL AND x IS NOT NULL").distinct()
    pairs = rows.select("k", F.col("x").alias("a")).join(rows.select("k", F.col("x").alias("b")), "k").where("a < b")
    return pairs.groupBy("a", "b").agg(F.count(F.lit(1)).alias("c"))


def transitions(events: DataFrame, key: str, order: list[str], value: str, after: int = 1) -> DataFrame:
    """``(a, b, c)``: a value and each of the next ``after`` values of the same key."""
    w = Window.partitionBy(key).orderBy(*order)
    ahead = F.array(*[F.lead(value, k).over(w) for k in range(1, after + 1)])
    rows = events.select(F.col(value).alias("a"), ahead.alias("ahead")).select("a", F.explode("ahead").alias("b")).where("b IS NOT NULL")
    return rows.groupBy("a", "b").agg(F.count(F.lit(1)).alias("c"))


def asof(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """Each left row with the latest right value of its key at or before its time: a union and one window, no range join."""
    a = left.withColumns({"_side": F.lit(1), "_value": F.lit(None).cast(right.schema[value].dataType)}).select(key, ts, "_side", "_value", F.struct(*left.columns).alias("_row"))
    b = right.select(key, ts, F.lit(0).alias("_side"), F.col(value).alias("_value"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"))
    w = Window.partitionBy(key).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = a.union(b).withColumn("_last", F.last("_value", ignorenulls=True).over(w)).where("_side = 1")
    return out.select("_row.*", F.col("_last").alias(f"asof_{value}"))


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of one key whose right time lies within ``seconds`` after the left time.

    Times are cut into cells of that length, so the join is an equi-join on key and
    cell, with each right row in two cells, and a hot key is spread over its cells.
    """
    cell = F.floor(F.unix_timestamp(ts) / seconds)
    a = left.select(F.struct(*left.columns).alias("l"), F.col(key).alias("k"), cell.alias("cell"))
    b = right.select(F.struct(*right.columns).alias("r"), F.col(key).alias("k"), F.explode(F.array(cell, cell - 1)).alias("cell"))
    gap = F.unix_micros(F.col(f"r.{ts}").cast("timestamp")) - F.unix_micros(F.col(f"l.{ts}").cast("timestamp"))
    return a.join(b, ["k", "cell"]).where((gap >= 0) & (gap <= seconds * 1_000_000)).select("l", "r")


def events_within(events: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Events with the number of the key's events in the last ``seconds``, themselves included."""
    w = Window.partitionBy(key).orderBy(F.unix_timestamp(ts)).rangeBetween(-seconds, 0)
    return events.withColumn("recent", F.count(F.lit(1)).over(w))


def corpus_cube(docs: DataFrame) -> DataFrame:
    """Documents and characters by language and source, each alone, and in all."""
    return docs.cube("lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"), F.grouping_id().cast("int").alias("level"))


def joint(df: DataFrame, a: Column, b: Column) -> DataFrame:
    return df.groupBy(a.alias("a"), b.alias("b")).agg(F.count(F.lit(1)).alias("c"))


def bands(by: str, value: str, key: str, n: int = 4) -> list[Column]:
    """Within each group: the band of n of equal size, the relative rank, the share at or below, and the second key in order."""
    w = Window.partitionBy(by).orderBy(value, key)
    return [F.ntile(n).over(w).alias("band"), F.round(F.percent_rank().over(w), 9).alias("rank"), F.round(F.cume_dist().over(w), 9).alias("share"), F.nth_value(key, 2).over(w).alias("second")]
