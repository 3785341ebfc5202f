"""The experiment workloads as one script: seconds by share, by window and by cores, with fits and prices, as Markdown.

Reads the tables in ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; seconds are medians of
``$BENCH_RUNS`` runs after one that isn't counted.
"""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec
from cooccur.functions.textprep import token_table
from cooccur.plans import cluster_run, experiments, measures, scaling
from cooccur.sources.tables import load_table


def show(title: str, df: DataFrame) -> None:
    print(f"\n{title}\n\n| {' | '.join(df.columns)} |\n|{'---|' * len(df.columns)}")
    for row in df.collect():
        print("| " + " | ".join(f"{v:.4g}" if isinstance(v, float) else str(v) for v in row) + " |", flush=True)


def main() -> None:
    folder, cores = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), int(os.environ.get("BENCH_CPUS", os.cpu_count() or 1))
    times = int(os.environ.get("BENCH_RUNS", 3))
    sizes = [n for n in (1, 2, 4, 8) if n <= cores]
    seconds = experiments.cluster_sweep(cluster_run.__file__, sizes)
    spark = (
        SparkSession.builder.master(f"local[{cores}]").appName("experiments").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", str(2 * cores)).config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    docs = load_table(spark, folder, "documents").select("doc_id", "text")
    runs = scaling.speedup(spark.createDataFrame(seconds, "workers int, seconds double"))
    show("Merged stripes by cores", experiments.priced(runs, None).orderBy("workers"))
    shares = spark.createDataFrame(experiments.timings(docs, pcts=(25, 50, 75, 100), runs=times).collect())
    show("Seconds by share", experiments.priced(shares))
    show("Line through seconds by emissions", scaling.linear_fit(shares, "emissions", "seconds", "algo"))
    whole = shares.where("pct = 100")
    base = whole.where("algo = 'stripes_buffered'").select(F.col("seconds").alias("base"))
    show("Seconds over those of merged stripes", whole.join(F.broadcast(base)).select("algo", (F.col("seconds") / F.col("base")).alias("ratio")))
    windows = spark.createDataFrame(experiments.timings(docs, ("stripes_buffered",), windows=(2, 3, 4, 5, 6), runs=times).collect())
    show("Seconds by window", windows)
    show("Line through seconds by window", scaling.linear_fit(windows, "m", "seconds", "algo"))
    tokens, spec = token_table(docs.repartition(2 * cores)), NeighbourSpec.window(2)
    sent = [(k, *measures.shuffled(spark, lambda k=k: experiments.METHODS[k](tokens, spec).write.format("noop").mode("overwrite").save())) for k in experiments.METHODS]
    plain = measures.shuffled(spark, lambda: tokens.write.format("noop").mode("overwrite").save())
    show("Exchanged records and bytes, compressed", spark.createDataFrame([(k, r - plain[0], b - plain[1]) for k, r, b in sent], "algo string, records long, bytes long"))
    show("Modelled records and bytes", experiments.intermediate_data(token_table(docs), spec, 8))


if __name__ == "__main__":
    main()
