"""SQL names for tables, functions and the table function."""

from __future__ import annotations

from pyspark.sql import SparkSession

from cooccur.functions.udfs import NeighbourPairs
from cooccur.sources.tables import TABLES, load_table

FUNCTIONS = {
    "cooc_pmi": ("c DOUBLE, cw DOUBLE, cu DOUBLE, n DOUBLE", "DOUBLE", "log2(c * n / (cw * cu))"),
    "cooc_dice": ("c DOUBLE, cw DOUBLE, cu DOUBLE", "DOUBLE", "2 * c / (cw + cu)"),
    "cooc_tokens": ("s STRING", "ARRAY<STRING>", r"regexp_extract_all(lower(s), '[\\p{L}\\p{N}]+', 0)"),
}


def register_all(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load_table(spark, sf_dir, name).createOrReplaceTempView(name)
    for name, (parameters, result, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")
    spark.udtf.register("neighbour_pairs", NeighbourPairs)
