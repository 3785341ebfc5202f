"""Cell counting keyed by matrix cell."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec, emit, emit_offsets
from cooccur.operators import blocks


def count(tokens: DataFrame, spec: NeighbourSpec, shape: str = "full", combine: str = "partial", partitions: int | None = None) -> DataFrame:
    """Cells ``(w, u, c)``.

    ``combine="partial"`` sums on the map side before the one exchange; ``"off"``
    exchanges every emission by its key and sums after; ``"blocks"`` sums in a task's
    buffer and exchanges compressed blocks of cells, by the cell.  ``shape="upper"`` emits
    each unordered pair of positions once under the sorted key: half the records.
    """
    if combine not in ("partial", "off", "blocks") or shape not in ("full", "upper"):
        raise ValueError("combine is 'partial', 'off' or 'blocks', shape is 'full' or 'upper'")
    if combine == "blocks":
        if shape == "upper" or partitions:
            raise ValueError("blocks are of the full matrix, in the session's partitions")
        return blocks.cells(tokens, blocks.window(spec), "cell")
    if shape == "upper":
        if spec.before != spec.after:
            raise ValueError("the upper half stands for the whole only in a symmetric window")
        rows = emit(tokens, NeighbourSpec(0, spec.after)).select(F.least("w", "u").alias("w"), F.greatest("w", "u").alias("u"))
    else:
        rows = emit(tokens, spec)
    if combine == "off":
        rows = rows.repartition(partitions, "w", "u") if partitions else rows.repartition("w", "u")
    return rows.groupBy("w", "u").agg(F.count(F.lit(1)).alias("c"))


def mirror(upper: DataFrame) -> DataFrame:
    """The full matrix from its upper half: a diagonal cell counts both orders."""
    off = upper.where("w <> u")
    return off.union(off.select(F.col("u").alias("w"), F.col("w").alias("u"), "c")).union(upper.where("w = u").select("w", "u", (F.col("c") * 2).alias("c")))


def count_by_offset(tokens: DataFrame, m: int) -> DataFrame:
    """``(w, u, k, c)``: counts at each distance, in one pass for all windows up to ``m``."""
    return emit_offsets(tokens, m).groupBy("w", "u", "k").agg(F.count(F.lit(1)).alias("c"))


def windows_from_offsets(offsets: DataFrame) -> DataFrame:
    """Cells of the window of every distance that occurs: ``(w, u, m, c)`` by running sums."""
    upto = Window.partitionBy("w", "u").orderBy("k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return offsets.select("w", "u", F.col("k").alias("m"), F.sum("c").over(upto).alias("c"))


def prune(cells: DataFrame, least: int) -> DataFrame:
    return cells.where(F.col("c") >= least)
