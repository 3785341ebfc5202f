"""Conditional probabilities from counts, and smoothed scores."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def marginals(cells: DataFrame) -> DataFrame:
    return cells.groupBy("w").agg(F.sum("c").alias("c"))


def mle_from_cells(cells: DataFrame) -> DataFrame:
    """``(w, u, p)``: each count over its row's total, by a sum and a join, which the planner can split where a row is long."""
    return cells.join(marginals(cells).withColumnRenamed("c", "total"), "w").select("w", "u", (F.col("c") / F.col("total")).alias("p"))


def mle_from_stripes(row_form: DataFrame, long_cells: DataFrame | None = None) -> DataFrame:
    """The same from rows with their marginal: no further exchange; rows kept as ``long_cells`` take the way of cells."""
    share = F.transform_values("h", lambda u, c: c / F.col("c"))
    out = row_form.select("w", F.explode(share).alias("u", "p"))
    return out if long_cells is None else out.union(mle_from_cells(long_cells))


def mle(df: DataFrame, a: Column, b: Column, weight: Column | None = None) -> DataFrame:
    """``(a, b, c, p)`` of any two discrete columns; rows with a null on either side are left out."""
    rows = df.select(a.alias("a"), b.alias("b"), (F.lit(1) if weight is None else weight).alias("x")).where("a IS NOT NULL AND b IS NOT NULL")
    counts = rows.groupBy("a", "b").agg(F.sum("x").alias("c"))
    return counts.select("a", "b", "c", (F.col("c") / F.sum("c").over(Window.partitionBy("a"))).alias("p"))


def ngrams(tokens: DataFrame, n: int) -> DataFrame:
    """``(g array, c)``: counts of n-grams."""
    column = F.col("tokens")
    grams = F.when(F.size(column) >= n, F.transform(F.sequence(F.lit(1), F.size(column) - (n - 1)), lambda i: F.slice(column, i, n)))
    return tokens.select(F.explode_outer(grams).alias("g")).where("g IS NOT NULL").groupBy("g").agg(F.count(F.lit(1)).alias("c"))


def backoff_trigrams(wanted: DataFrame, tokens: DataFrame, alpha: float = 0.4) -> DataFrame:
    """Back-off scores of trigrams ``(a, w, u)``: relative frequency if seen, else ``alpha`` times the score of the bigram."""
    three = ngrams(tokens, 3).select(F.get("g", F.lit(0)).alias("a"), F.get("g", F.lit(1)).alias("w"), F.get("g", F.lit(2)).alias("u"), "c")
    history = three.groupBy("a", "w").agg(F.sum("c").alias("h"))
    two = backoff_scores(wanted.select("w", "u").distinct(), bigrams(tokens), unigrams(tokens), alpha)
    rows = wanted.join(three, ["a", "w", "u"], "left").join(history, ["a", "w"], "left").join(two, ["w", "u"])
    return rows.select("a", "w", "u", F.when(F.col("c").isNotNull(), F.col("c") / F.col("h")).otherwise(alpha * F.col("score")).alias("score"))


def unigrams(tokens: DataFrame) -> DataFrame:
    return tokens.select(F.explode_outer("tokens").alias("u")).where("u IS NOT NULL").groupBy("u").agg(F.count(F.lit(1)).alias("c"))


def bigrams(tokens: DataFrame) -> DataFrame:
    """``(w, u, c)``: the cells of the directed window of one word to the right."""
    from cooccur.functions.context import NeighbourSpec
    from cooccur.operators.pairs import count

    return count(tokens, NeighbourSpec(0, 1))


def backoff_scores(queries: DataFrame, pairs: DataFrame, singles: DataFrame, alpha: float = 0.4) -> DataFrame:
    """Back-off scores of query pairs ``(w, u)``: relative frequency if seen, else ``alpha`` times the word's share."""
    total = singles.agg(F.sum("c").alias("total"))
    history = pairs.groupBy("w").agg(F.sum("c").alias("h"))
    rows = queries.join(pairs, ["w", "u"], "left").join(history, "w", "left").join(singles.select("u", F.col("c").alias("n")), "u", "left")
    rows = rows.join(F.broadcast(total))  # one row
    lower = F.lit(alpha) * F.coalesce("n", F.lit(0)) / F.col("total")
    return rows.select("w", "u", F.when(F.col("c").isNotNull(), F.col("c") / F.col("h")).otherwise(lower).alias("score"))


def additive(cells: DataFrame, k: float, words: int) -> DataFrame:
    """Additive smoothing of the cells that occur, over a vocabulary of ``words``."""
    total = F.sum("c").over(Window.partitionBy("w"))
    return cells.select("w", "u", ((F.col("c") + k) / (total + k * words)).alias("p"))


def interpolated(pairs: DataFrame, discount: float = 0.75) -> DataFrame:
    """Absolute discounting with continuation probabilities, for the bigrams that occur."""
    row = Window.partitionBy("w")
    left = pairs.groupBy("u").agg(F.count(F.lit(1)).alias("contexts"))
    kinds = pairs.agg(F.count(F.lit(1)).alias("kinds"))
    rows = pairs.select("w", "u", "c", F.sum("c").over(row).alias("h"), F.count(F.lit(1)).over(row).alias("types"))
    rows = rows.join(left, "u").join(F.broadcast(kinds))  # one row
    p = F.greatest(F.col("c") - discount, F.lit(0.0)) / F.col("h") + discount * F.col("types") / F.col("h") * F.col("contexts") / F.col("kinds")
    return rows.select("w", "u", p.alias("p"))
