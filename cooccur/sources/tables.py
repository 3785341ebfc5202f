"""Table scans: Parquet first, other formats for corpora kept elsewhere."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = (
    "region nation customer supplier part orders lineitem events documents "
    "embeddings pages benchmark labels conversations"
).split()


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; columns and predicates are pushed into the scan."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def read_text(spark: SparkSession, path: str, unit: str = "file") -> DataFrame:
    """Text files as ``(source_file, text)``: one row a file or one row a line."""
    if unit not in ("file", "line"):
        raise ValueError("unit must be 'file' or 'line'")
    rows = spark.read.text(path, wholetext=unit == "file")
    return rows.select(F.col("_metadata.file_path").alias("source_file"), F.col("value").alias("text"))


def read_corpus(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """A corpus in CSV, JSON, ORC or Parquet under an explicit schema."""
    if fmt not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"unknown corpus format {fmt!r}")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def subcorpus(df: DataFrame, lang: str | None = None, source: str | None = None) -> DataFrame:
    """Documents of one language and/or one source."""
    for name, value in (("lang", lang), ("source", source)):
        if value is not None:
            df = df.where(F.col(name) == value)
    return df


def fraction(df: DataFrame, key: str | Column, pct: int) -> DataFrame:
    """A reproducible share: keys whose remainder by 100 is below ``pct``."""
    if not 0 <= pct <= 100:
        raise ValueError("pct must lie in 0..100")
    key = F.col(key) if isinstance(key, str) else key
    return df.where(F.pmod(key, F.lit(100)) < pct)


def sample(df: DataFrame, share: float, seed: int, by: str | None = None, strata: dict | None = None) -> DataFrame:
    """A random share, or one by stratum with ``strata`` = value to share."""
    if by is None:
        return df.sample(False, share, seed)
    return df.sampleBy(by, strata or {}, seed)


def spread(df: DataFrame, per_core: int = 2) -> DataFrame:
    """Deal rows over all cores if the scan has fewer partitions than cores.

    A table kept in one Parquet row group is read by one task whatever the split
    size.  Tables of at least as many partitions as cores are left alone, so that
    no large text is shuffled; so are plans with a shuffle of their own, whose
    partitions aren't known before they run.
    """
    cores = df.sparkSession.sparkContext.defaultParallelism
    execution = df._jdf.queryExecution()
    if "AdaptiveSparkPlan" in execution.executedPlan().toString():
        return df
    parts = execution.toRdd().getNumPartitions()
    return df if parts >= cores else df.repartition(cores * per_core)
