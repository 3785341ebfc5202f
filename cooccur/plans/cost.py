"""Money as a measure: instances, transfer, storage, and the choice between sending again and keeping."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The published price card, in dollars.
PRICES = {"instance_hour": "0.10", "gb_in": "0.10", "gb_out": "0.17", "gb_month": "0.15"}


def price_card(spark: SparkSession) -> DataFrame:
    rows = [(k, v) for k, v in PRICES.items()]
    return spark.createDataFrame(rows, "item string, usd string").select("item", F.col("usd").cast("decimal(12,4)").alias("usd"))


def hours(seconds: Column, accounting: str = "fractional") -> Column:
    if accounting not in ("fractional", "whole_hour"):
        raise ValueError("accounting is 'fractional' or 'whole_hour'")
    h = seconds.cast("double") / 3600
    return F.ceil(h).cast("double") if accounting == "whole_hour" else h


def instance_cost(runs: DataFrame, accounting: str = "fractional", masters: int = 1, usd: str = PRICES["instance_hour"]) -> DataFrame:
    """``runs(workers, seconds)`` with ``usd``."""
    return runs.withColumn("usd", F.round((F.col("workers") + masters) * float(usd) * hours(F.col("seconds"), accounting), 6))


def price_runs(runs: DataFrame, prices: DataFrame, masters: int = 1) -> DataFrame:
    """The same from a table of prices, of which there is one row for an instance-hour."""
    price = prices.where("item = 'instance_hour'").select(F.col("usd").cast("double").alias("price"))
    return runs.join(F.broadcast(price)).withColumn("usd", F.round((F.col("workers") + masters) * F.col("price") * hours(F.col("seconds")), 6)).drop("price")


def transfer_cost(gb_in: float, gb_out: float = 0.0) -> float:
    return gb_in * float(PRICES["gb_in"]) + gb_out * float(PRICES["gb_out"])


def storage_cost(gb: float, months: float) -> float:
    return gb * months * float(PRICES["gb_month"])


def data_cost(sizes: DataFrame) -> DataFrame:
    """``sizes`` with ``bytes``: dollars of sending them in, of sending them out, and of a month of keeping them."""
    gb = F.col("bytes") / 1e9
    return sizes.select("*", *[F.round(gb * float(PRICES[k]), 9).alias(name) for k, name in (("gb_in", "in_usd"), ("gb_out", "out_usd"), ("gb_month", "month_usd"))])


def placement(jobs: DataFrame) -> DataFrame:
    """``jobs(gb, runs, months)``: dollars of sending data for every run or keeping them, and the cheaper way."""
    up, month = float(PRICES["gb_in"]), float(PRICES["gb_month"])
    send, keep = F.col("gb") * F.col("runs") * up, F.col("gb") * (F.lit(up) + F.col("months") * month)
    return jobs.select("gb", "runs", "months", F.round(send, 6).alias("send_usd"), F.round(keep, 6).alias("keep_usd"), F.when(send > keep, "keep").otherwise("send").alias("choice"))


def bill(items: DataFrame) -> DataFrame:
    """``items(component, item, usd)`` summed by component and in all."""
    return items.rollup("component", "item").agg(F.round(F.sum("usd"), 6).alias("usd"), F.grouping_id().cast("int").alias("level"))


def price_tiers(runs: DataFrame, tiers: DataFrame) -> DataFrame:
    """Runs by the price tier that their hours fall in: a range join with a table of a few tiers."""
    h = F.col("seconds") / 3600
    return runs.join(F.broadcast(tiers), (h >= F.col("from_hour")) & (h < F.col("to_hour"))).select(*runs.columns, "tier")
