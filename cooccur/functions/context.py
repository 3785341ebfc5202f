"""Which tokens are neighbours: windows, directed windows and natural units."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class NeighbourSpec:
    """Tokens at most ``before`` places to the left and ``after`` to the right are neighbours."""

    before: int = 2
    after: int = 2

    def __post_init__(self) -> None:
        if min(self.before, self.after) < 0 or self.before + self.after == 0:
            raise ValueError("a window needs a place on one side at least")

    @classmethod
    def window(cls, m: int) -> NeighbourSpec:
        return cls(m, m)

    @property
    def offsets(self) -> list[int]:
        return [k for k in range(-self.before, self.after + 1) if k]


def neighbours(tokens: Column, spec: NeighbourSpec) -> Column:
    """Per position ``struct(w, n)``: the token and its neighbours.  ``get`` is constant time and null beyond the ends."""
    return F.transform(
        tokens,
        lambda w, i: F.struct(w.alias("w"), F.filter(F.array(*[F.get(tokens, i + k) for k in spec.offsets]), lambda u: u.isNotNull()).alias("n")),
    )


def occurrences(tokens: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """``(w, n)`` for every position.

    The outer generator keeps the planner from inferring a filter that would
    evaluate the tokenising expression again inside the lambda.
    """
    return tokens.select(F.inline_outer(neighbours(F.col("tokens"), spec))).where(F.col("w").isNotNull())


def emit(tokens: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """``(w, u)`` for every neighbour of every position."""
    return occurrences(tokens, spec).select("w", F.explode_outer("n").alias("u")).where(F.col("u").isNotNull())


def emit_offsets(tokens: DataFrame, m: int) -> DataFrame:
    """``(w, u, k)``: the emission with its distance, both directions."""
    column = F.col("tokens")
    near = F.transform(
        column, lambda w, i: F.struct(w.alias("w"), F.array(*[F.struct(F.lit(abs(k)).alias("k"), F.get(column, i + k).alias("u")) for k in NeighbourSpec.window(m).offsets]).alias("n"))
    )
    rows = tokens.select(F.inline_outer(near)).where(F.col("w").isNotNull())
    return rows.select("w", F.inline_outer("n")).where(F.col("u").isNotNull()).select("w", "u", "k")


def unit_cells(units: DataFrame, mode: str = "occurrence") -> DataFrame:
    """Cells of natural units: all ordered pairs of positions, or units that hold both words (``presence``).

    A unit's tokens are counted first, so a unit costs the square of its distinct
    words, not of its length.
    """
    if mode not in ("occurrence", "presence"):
        raise ValueError("mode must be 'occurrence' or 'presence'")
    column = F.col("tokens")
    bag = F.transform(F.array_distinct(column), lambda t: F.struct(t.alias("w"), F.size(F.filter(column, lambda x: x == t)).cast("long").alias("f")))
    if mode == "presence":
        bag = F.transform(F.array_distinct(column), lambda t: F.struct(t.alias("w"), F.lit(1).cast("long").alias("f")))
    rows = units.select(bag.alias("bag")).select(F.explode_outer("bag").alias("a"), "bag").select("a", F.explode_outer("bag").alias("b"))
    same = F.col("a.w") == F.col("b.w")
    if mode == "presence":
        rows = rows.where(~same)
        weight = F.lit(1).cast("long")
    else:
        weight = F.col("a.f") * (F.col("b.f") - F.when(same, 1).otherwise(0))
    rows = rows.select(F.col("a.w").alias("w"), F.col("b.w").alias("u"), weight.alias("c")).where(F.col("c") > 0)
    return rows.groupBy("w", "u").agg(F.sum("c").alias("c"))


def categorise(tokens: Column, mapping: dict[str, str] | None = None) -> Column:
    """Coarser categories in place of words: a mapping, or the first letter."""
    if mapping is None:
        return F.transform(tokens, lambda t: F.substring(t, 1, 1))
    table = F.create_map(*[F.lit(x) for pair in mapping.items() for x in pair])
    return F.transform(tokens, lambda t: F.coalesce(F.element_at(table, t), t))
