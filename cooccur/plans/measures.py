"""Cost measures: intermediate records, modelled and measured bytes, matrix and corpus statistics, times."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec, emit


def _emitted(length: Column, spec: NeighbourSpec) -> Column:
    total = F.lit(0).cast("long")
    for k in [*range(1, spec.before + 1), *range(1, spec.after + 1)]:
        total = total + F.greatest(length - k, F.lit(0))
    return total


def pair_emissions(tokens: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """Records of pairs before combining, in closed form from the lengths: one scan, nothing emitted."""
    return tokens.agg(F.coalesce(F.sum(_emitted(F.size("tokens").cast("long"), spec)), F.lit(0)).alias("records"))


def stripe_emissions(tokens: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """Records of stripes before combining: positions that have a neighbour."""
    return tokens.agg(F.coalesce(F.sum(_with_neighbour(F.size("tokens").cast("long"), spec)), F.lit(0)).alias("records"))


def _with_neighbour(n: Column, spec: NeighbourSpec) -> Column:
    """Positions of a text of n tokens that have a neighbour."""
    return F.when(n >= 2, n).otherwise(0) if spec.before and spec.after else F.greatest(n - 1, F.lit(0))


def _split(splits: int) -> Column:
    return F.pmod("doc_id", F.lit(splits)).alias("split")


def combined_pairs(tokens: DataFrame, spec: NeighbourSpec, splits: int) -> DataFrame:
    """Pair records after a combiner that sees one split of the documents each."""
    rows = tokens.select(_split(splits), "tokens")
    from cooccur.functions.context import neighbours

    rows = rows.select("split", F.inline_outer(neighbours(F.col("tokens"), spec))).select("split", "w", F.explode_outer("n").alias("u"))
    return rows.where("w IS NOT NULL AND u IS NOT NULL").select("split", "w", "u").distinct().agg(F.count(F.lit(1)).alias("records"))


def combined_stripes(tokens: DataFrame, spec: NeighbourSpec, splits: int) -> DataFrame:
    from cooccur.functions.context import neighbours

    rows = tokens.select(_split(splits), F.inline_outer(neighbours(F.col("tokens"), spec)).alias("w", "n"))
    return rows.where("w IS NOT NULL AND size(n) > 0").select("split", "w").distinct().agg(F.count(F.lit(1)).alias("records"))


def model_bytes(records: int, entries: int | None = None, code: int = 4, count: int = 4, overhead: int = 4) -> int:
    """Modelled bytes of intermediate data: pairs, or stripes with their ``entries``."""
    if entries is None:
        return records * (2 * code + count)
    return records * (code + overhead) + entries * (code + count)


def ratio(a: float, b: float) -> float:
    return a / b


def relative_error(estimate: float, true: float) -> float:
    return abs(estimate - true) / true if true else float(estimate != 0)


def matrix_stats(cells: DataFrame) -> DataFrame:
    """Rows, cells, density, total, and the largest and mean row."""
    rows = cells.groupBy("w").agg(F.count(F.lit(1)).alias("n"), F.sum("c").alias("c"))
    return rows.agg(
        F.count(F.lit(1)).alias("row_words"), F.sum("n").alias("cells"), F.sum("c").alias("total"), F.max("n").alias("largest_row"),
        F.avg("n").alias("mean_row"), (F.sum("n") / (F.count(F.lit(1)).cast("double") * F.count(F.lit(1)))).alias("density"),
    )


def corpus_stats(docs: DataFrame, tokens: DataFrame) -> DataFrame:
    """Documents, bytes, tokens and distinct tokens."""
    a = docs.agg(F.count(F.lit(1)).alias("documents"), F.sum(F.octet_length("text")).alias("bytes"))
    b = tokens.agg(F.sum(F.size("tokens").cast("long")).alias("tokens"))
    c = tokens.select(F.explode_outer("tokens").alias("t")).where("t IS NOT NULL").agg(F.countDistinct("t").alias("terms"))
    return a.join(F.broadcast(b)).join(F.broadcast(c))  # one row each


def vocabulary_size(tokens: DataFrame, approx: bool = False, error: float = 0.02) -> DataFrame:
    words = tokens.select(F.explode_outer("tokens").alias("t"))
    return words.agg((F.approx_count_distinct("t", error) if approx else F.countDistinct("t")).alias("terms"))


def sketch_counts(tokens: DataFrame, words: list[str], eps: float = 0.0005, confidence: float = 0.99, seed: int = 42) -> dict[str, int]:
    """Approximate frequencies by a count-min sketch, which merges like the exact sums do."""
    rows = tokens.select(F.explode_outer("tokens").alias("t")).where("t IS NOT NULL")
    data = rows.agg(F.count_min_sketch("t", F.lit(eps), F.lit(confidence), F.lit(seed)).alias("s")).first()["s"]
    jvm = tokens.sparkSession.sparkContext._jvm
    sketch = jvm.org.apache.spark.util.sketch.CountMinSketch.readFrom(bytes(data))
    return {w: sketch.estimateCount(w) for w in words}


def row_quantiles(cells: DataFrame, shares: tuple[float, ...] = (0.5, 0.9, 0.99)) -> DataFrame:
    """Approximate quantiles of the entries of a row, and the word of the longest."""
    rows = cells.groupBy("w").agg(F.count(F.lit(1)).alias("n"))
    return rows.agg(F.percentile_approx("n", list(shares), 10_000).alias("quantiles"), F.max_by("w", "n").alias("longest"), F.stddev("n").alias("stddev"))


def code_lines(*functions: Callable) -> dict[str, int]:
    """Lines of code of each method, blank lines and the docstring left out: reported, not judged."""
    import ast
    import inspect
    import textwrap

    out = {}
    for fn in functions:
        node = ast.parse(textwrap.dedent(inspect.getsource(fn))).body[0]
        body = node.body[1:] if ast.get_docstring(node) else node.body
        out[fn.__name__] = len({x.lineno for part in body for x in ast.walk(part) if hasattr(x, "lineno")}) + 1
    return out


def timed(make: Callable[[], DataFrame], runs: int = 3) -> float:
    """Median seconds of writing a query's rows to the no-op sink."""
    seconds = []
    for _ in range(runs):
        start = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        seconds.append(time.perf_counter() - start)
    return statistics.median(seconds)


def shuffled(spark: SparkSession, act: Callable[[], object]) -> tuple[int, int]:
    """Shuffle records and bytes that an action writes, from the in-process status store."""
    store = spark.sparkContext._jsc.sc().statusStore()

    def seen() -> dict[int, tuple[int, int]]:
        stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)
        return {stages.apply(i).stageId(): (stages.apply(i).shuffleWriteRecords(), stages.apply(i).shuffleWriteBytes()) for i in range(stages.size())}

    before = seen()
    act()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    after = {k: v for k, v in seen().items() if k not in before}
    return sum(v[0] for v in after.values()), sum(v[1] for v in after.values())


def emitted_records(tokens: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """The emission counted row by row: the check of the closed form."""
    return emit(tokens, spec).agg(F.count(F.lit(1)).alias("records"))
