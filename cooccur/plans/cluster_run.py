"""One run for the sweep of cluster sizes: cells of all documents by merged stripes, seconds on standard output.

Arguments: the master; the folder of the tables, by default the large sample.
"""

from __future__ import annotations

import os
import sys

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))))


def main(master: str, folder: str = "/root/testdata/sf0.1") -> float:
    from pyspark.sql import SparkSession

    from cooccur.functions.context import NeighbourSpec
    from cooccur.functions.textprep import token_table
    from cooccur.operators import stripes
    from cooccur.plans import measures
    from cooccur.sources.tables import load_table

    spark = SparkSession.builder.master(master).appName("cluster run").config("spark.ui.enabled", "false").config("spark.driver.memory", "6g").config("spark.sql.shuffle.partitions", "32").getOrCreate()
    # the same partitions whatever the number of cores
    tokens = token_table(load_table(spark, folder, "documents").select("doc_id", "text").repartition(32))
    make = lambda: stripes.count(tokens, NeighbourSpec.window(2), combine="buffer")
    measures.timed(make, 1)
    return measures.timed(make, 3)


if __name__ == "__main__":
    print(main(*sys.argv[1:]))
