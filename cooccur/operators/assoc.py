"""Statistics that the matrix feeds: association scores, nearest rows, context vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec, occurrences


def _margins(cells: DataFrame) -> DataFrame:
    """Cells with row total, column total and grand total."""
    left = cells.groupBy("w").agg(F.sum("c").alias("cw"))
    right = cells.groupBy("u").agg(F.sum("c").alias("cu"))
    whole = cells.agg(F.sum("c").alias("n"))  # one row
    return cells.join(left, "w").join(right, "u").join(F.broadcast(whole))


def pmi(cells: DataFrame, positive: bool = False) -> DataFrame:
    """Pointwise mutual information in bits."""
    score = F.log2(F.col("c") * F.col("n") / (F.col("cw").cast("double") * F.col("cu")))
    return _margins(cells).select("w", "u", "c", (F.greatest(score, F.lit(0.0)) if positive else score).alias("pmi"))


def dice(cells: DataFrame) -> DataFrame:
    return _margins(cells).select("w", "u", (F.lit(2.0) * F.col("c") / (F.col("cw") + F.col("cu"))).alias("dice"))


def log_likelihood(cells: DataFrame) -> DataFrame:
    """Log-likelihood ratio of the two-by-two table of each cell."""
    rows = _margins(cells).withColumns({"k12": F.col("cw") - F.col("c"), "k21": F.col("cu") - F.col("c")})
    rows = rows.withColumn("k22", F.col("n") - F.col("c") - F.col("k12") - F.col("k21"))

    def part(k: str, row, column):
        expected = row.cast("double") * column / F.col("n")
        return F.when(F.col(k) > 0, F.col(k) * F.log(F.col(k) / expected)).otherwise(0.0)

    n, cw, cu = F.col("n"), F.col("cw"), F.col("cu")
    score = 2 * (part("c", cw, cu) + part("k12", cw, n - cu) + part("k21", n - cw, cu) + part("k22", n - cw, n - cu))
    return rows.select("w", "u", score.alias("llr"))


def topk(cells: DataFrame, k: int) -> DataFrame:
    """The k largest cells of each row, ties by word: the planner turns the rank filter into a group limit."""
    order = Window.partitionBy("w").orderBy(F.desc("c"), "u")
    return cells.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def global_topk(cells: DataFrame, k: int) -> DataFrame:
    return cells.orderBy(F.desc("c"), "w", "u").limit(k)


def nearest_rows(cells: DataFrame, k: int, block: int = 1000) -> DataFrame:
    """The k nearest rows of each row by cosine over all columns.

    The products of a column of more than ``block`` rows are dealt over pairs of
    blocks of its rows.
    """
    degree = cells.groupBy("u").agg(F.count(F.lit(1)).alias("degree"))
    held = cells.join(degree.select("u", F.ceil(F.col("degree") / block).cast("int").alias("blocks")), "u")
    norm = cells.groupBy("w").agg(F.sqrt(F.sum(F.col("c").cast("double") * F.col("c"))).alias("norm"))
    own, every = F.pmod(F.xxhash64("w"), F.col("blocks")).cast("int"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    a = held.select("u", "w", "c", own.alias("p"), every.alias("q"))
    b = held.select("u", F.col("w").alias("v"), F.col("c").alias("d"), every.alias("p"), own.alias("q"))
    dots = a.join(b, ["u", "p", "q"]).where("w <> v").groupBy("w", "v").agg(F.sum(F.col("c").cast("double") * F.col("d")).alias("dot"))
    scored = dots.join(norm, "w").join(norm.select(F.col("w").alias("v"), F.col("norm").alias("norm_v")), "v")
    scored = scored.select("w", "v", F.round(F.col("dot") / (F.col("norm") * F.col("norm_v")), 9).alias("cosine"))
    order = Window.partitionBy("w").orderBy(F.desc("cosine"), "v")
    return scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def cosine_topk(cells: DataFrame, k: int, most_degree: int | None = None, block: int = 1000) -> tuple[DataFrame, DataFrame]:
    """``nearest_rows`` and the columns left out: none unless the caller asks for vectors without columns of more than ``most_degree`` rows.

    Registered queries take all columns.
    """
    degree = cells.groupBy("u").agg(F.count(F.lit(1)).alias("degree"))
    wide = degree.where("false" if most_degree is None else F.col("degree") > most_degree)
    kept = cells if most_degree is None else cells.join(wide, "u", "left_anti")
    return nearest_rows(kept, k, block), wide


def context_vectors(tokens: DataFrame, cells: DataFrame, features: list[str], spec: NeighbourSpec) -> DataFrame:
    """A vector an occurrence: the sum of its neighbours' rows on the feature words; ``(w, features array)``."""
    place = F.create_map(*[F.lit(x) for i, f in enumerate(features) for x in (f, i)])
    wide = cells.where(F.col("u").isin(features)).groupBy("w").agg(F.map_from_entries(F.collect_list(F.struct(F.element_at(place, F.col("u")), F.col("c")))).alias("row"))
    near = occurrences(tokens, spec).where(F.size("n") > 0).withColumn("id", F.monotonically_increasing_id())
    rows = near.select("id", F.col("w").alias("word"), F.explode("n").alias("w")).join(wide, "w", "left").groupBy("id", "word")
    sums = [F.sum(F.coalesce(F.element_at("row", F.lit(i)), F.lit(0))).cast("double") for i in range(len(features))]
    return rows.agg(F.array(*sums).alias("features")).select(F.col("word").alias("w"), "features")


def sense_clusters(vectors: DataFrame, k: int, seed: int = 17) -> DataFrame:
    """Occurrences of words in k clusters of context vectors."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = vectors.withColumn("vector", array_to_vector("features"))
    model = KMeans(k=k, seed=seed, featuresCol="vector", predictionCol="sense").fit(rows)
    return model.transform(rows).select("w", "features", "sense")
