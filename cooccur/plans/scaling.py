"""Linear fits and speed-up of runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def linear_fit(runs: DataFrame, x: str, y: str, by: str | None = None) -> DataFrame:
    """Slope, intercept and R² of ``y`` on ``x``."""
    a, b = F.col(y).cast("double"), F.col(x).cast("double")
    parts = [F.regr_slope(a, b).alias("slope"), F.regr_intercept(a, b).alias("intercept"), F.regr_r2(a, b).alias("r2")]
    return runs.groupBy(by).agg(*parts) if by else runs.agg(*parts)


def speedup(runs: DataFrame, workers: str = "workers", seconds: str = "seconds") -> DataFrame:
    """Relative size, speed-up and efficiency against the smallest cluster."""
    base = runs.agg(F.min_by(F.struct(workers, seconds), workers).alias("base"))  # one row
    size, fast = F.col(workers) / F.col(f"base.{workers}"), F.col(f"base.{seconds}") / F.col(seconds)
    return runs.join(F.broadcast(base)).select(workers, seconds, size.alias("size"), fast.alias("speedup"), (fast / size).alias("efficiency"))
