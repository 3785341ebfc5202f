"""Cell counting keyed by matrix row.

Stripes that are merged within a task are made from integer codes of the task's own
words in array operations; only rows of words leave it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec, occurrences

#: Entries that a task of the buffering combiner holds before it sends its stripes on; tokens that are counted at a time.
BUFFER, PART = 4_000_000, 1 << 20
#: Least occurrences of a word whose row is dealt over tasks, least share of all tokens as 1 in so many, and blocks of its row.
HOT_COUNT, HOT_SHARE, HOT_BLOCKS = 1_000_000, 4096, 64
_CODE = 22


def stripe(neighbours: Column) -> Column:
    """Distinct neighbours with their multiplicity."""
    return F.transform(F.array_distinct(neighbours), lambda u: F.struct(u.alias("u"), F.size(F.filter(neighbours, lambda x: x == u)).cast("long").alias("c")))


def _schema(tokens: DataFrame) -> str:
    """Stripes of the tokens' kind: words, or integer codes of a packed corpus."""
    kind = tokens.schema["tokens"].dataType.elementType.simpleString()
    return f"w {kind}, h array<struct<u:{kind},c:bigint>>"


def local(tokens: DataFrame, spec: NeighbourSpec, per: str = "occurrence", budget: int = BUFFER) -> DataFrame:
    """``(w, h)``: a stripe a position that has a neighbour, one a distinct word of a document, or of what a task's buffer holds."""
    if per == "occurrence":
        rows = occurrences(tokens, spec).where(F.size("n") > 0)
        return rows.select("w", stripe(F.col("n")).alias("h"))
    if per == "document":
        return tokens.select("tokens").mapInArrow(lambda batches: _by_document(batches, spec), _schema(tokens))
    if per != "task":
        raise ValueError("stripes are kept per 'occurrence', per 'document' or per 'task'")
    return tokens.select("tokens").mapInArrow(lambda batches: _by_task(batches, spec, budget), _schema(tokens))


def _parts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, pa.Array]]:
    """Codes of the tokens of a few documents (null: -1), which document each is in, and the words of the codes."""
    for batch in batches:
        column = batch.column(0)
        lengths = column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        start = held = 0
        for i, n in enumerate(lengths.tolist()):
            held += n
            if held >= PART or i == len(lengths) - 1:
                words = column.slice(start, i + 1 - start).flatten().dictionary_encode()
                if len(words):
                    yield words.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64), np.repeat(np.arange(i + 1 - start), lengths[start : i + 1]), words.dictionary
                start, held = i + 1, 0


def _met(codes: np.ndarray, docs: np.ndarray, spec: NeighbourSpec) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Documents, words and neighbours that meet at each distance; null tokens meet nothing."""
    n = len(codes)
    for k in spec.offsets:
        at, to = (slice(0, max(n - k, 0)), slice(min(k, n), n)) if k > 0 else (slice(min(-k, n), n), slice(0, max(n + k, 0)))
        same = (docs[at] == docs[to]) & (codes[at] >= 0) & (codes[to] >= 0)
        yield docs[at][same], codes[at][same], codes[to][same]


def _stripes(keys: np.ndarray, counts: np.ndarray, bits: int, words: pa.Array) -> pa.RecordBatch:
    """Stripes of ascending keys: those of one value above ``bits`` are a row, its word the next ``bits``, the neighbour the last."""
    row = keys >> bits
    first = np.flatnonzero(np.diff(row, prepend=-1))
    low = (1 << bits) - 1
    cells = pa.StructArray.from_arrays([words.take(pa.array(keys & low)), pa.array(counts)], names=["u", "c"])
    lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(keys)), pa.int32()), cells)
    return pa.RecordBatch.from_arrays([words.take(pa.array(row[first] & low)), lists], names=["w", "h"])


def _by_document(batches: Iterator[pa.RecordBatch], spec: NeighbourSpec) -> Iterator[pa.RecordBatch]:
    for codes, docs, words in _parts(batches):
        if len(words) >= 1 << _CODE or docs[-1] >= 1 << (63 - 2 * _CODE):
            raise ValueError("a batch holds too many documents or words; lower spark.sql.execution.arrow.maxRecordsPerBatch")
        keys = [(d << 2 * _CODE) | (w << _CODE) | u for d, w, u in _met(codes, docs, spec)]
        keys, counts = np.unique(np.concatenate(keys), return_counts=True)
        if len(keys):
            yield _stripes(keys, counts, _CODE, words)


def _by_task(batches: Iterator[pa.RecordBatch], spec: NeighbourSpec, budget: int) -> Iterator[pa.RecordBatch]:
    place: dict = {}
    kind = pa.string()
    keys, counts, fresh = np.zeros(0, np.int64), np.zeros(0, np.int64), 0
    waiting: list[tuple[np.ndarray, np.ndarray]] = []

    def merged() -> tuple[np.ndarray, np.ndarray]:
        k, n = (np.concatenate(c) for c in zip((keys, counts), *waiting, strict=True))
        order = np.argsort(k, kind="stable")
        k, n = k[order], n[order]
        first = np.flatnonzero(np.diff(k, prepend=-1))
        return k[first], np.add.reduceat(n, first) if len(first) else n

    for codes, docs, words in _parts(batches):
        kind = words.type
        own = np.array([*(place.setdefault(w, len(place)) for w in words.to_pylist()), -1], np.int64)[codes]
        k, n = np.unique(np.concatenate([(w << 32) | u for _, w, u in _met(own, docs, spec)]), return_counts=True)
        waiting.append((k, n))
        fresh += len(k)
        if fresh >= budget:
            keys, counts = merged()
            waiting, fresh = [], 0
            if len(keys) >= budget // 2:
                yield _stripes(keys, counts, 32, pa.array(place, kind))
                place, keys, counts = {}, keys[:0], counts[:0]
    keys, counts = merged()
    if len(keys):
        yield _stripes(keys, counts, 32, pa.array(place, kind))


def buffered(stripes: DataFrame, budget: int = BUFFER) -> DataFrame:
    """A task's stripes, however made, merged in a bounded buffer; any time of flushing gives the same sums."""

    def flush(held: list[pa.Table]) -> pa.RecordBatch:
        cells = pa.concat_tables(held).group_by(["w", "u"]).aggregate([("c", "sum")]).sort_by("w").combine_chunks()
        w, u, c = (cells.column(k).combine_chunks() for k in ("w", "u", "c_sum"))
        code = w.dictionary_encode().indices.to_numpy()
        first = np.flatnonzero(np.diff(code, prepend=-1))
        lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(code)), pa.int32()), pa.StructArray.from_arrays([u, c], names=["u", "c"]))
        return pa.RecordBatch.from_arrays([w.take(pa.array(first)), lists], names=["w", "h"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []
        entries = 0
        for batch in batches:
            h = batch.column(1)
            u, c = h.flatten().flatten()
            times = h.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
            held.append(pa.table({"w": batch.column(0).take(pa.array(np.repeat(np.arange(batch.num_rows), times))), "u": u, "c": c}))
            entries += len(u)
            if entries >= budget:
                yield flush(held)
                held, entries = [], 0
        if entries:
            yield flush(held)

    return stripes.mapInArrow(run, stripes.schema)


def hot_words(tokens: DataFrame) -> list[str]:
    """Words so frequent that their rows are dealt over tasks: by their definition no more than ``HOT_SHARE``."""
    freq = tokens.select(F.explode_outer("tokens").alias("w")).where("w IS NOT NULL").groupBy("w").agg(F.count(F.lit(1)).alias("n"))
    often = freq.where(F.col("n") >= HOT_COUNT)
    total = tokens.agg(F.sum(F.size("tokens").cast("long"))).first()[0] or 0
    return [r["w"] for r in often.where(F.col("n") * HOT_SHARE >= total).collect()]


def merge(stripes: DataFrame, partitions: int | None = None, hot: list[str] | None = None) -> DataFrame:
    """Element-wise sums as cells, with one exchange, on the row word; the sum spills instead of holding a row in memory.

    The rows of ``hot`` words are cut into blocks by a hash of the column word, and
    exchanged by word and block.
    """
    if not hot:
        rows = stripes.repartition(partitions, "w") if partitions else stripes.repartition("w")
        return rows.select("w", F.inline_outer("h")).groupBy("w", "u").agg(F.sum("c").alias("c"))
    block = lambda x: F.pmod(F.xxhash64(x["u"]), F.lit(HOT_BLOCKS)).cast("int")
    cut = F.transform(F.sequence(F.lit(0), F.lit(HOT_BLOCKS - 1)), lambda b: F.struct(b.alias("block"), F.filter("h", lambda x: block(x) == b).alias("h")))
    parts = F.when(F.col("w").isin(hot), F.filter(cut, lambda p: F.size(p["h"]) > 0)).otherwise(F.array(F.struct(F.lit(0).alias("block"), F.col("h"))))
    rows = stripes.select("w", F.inline_outer(parts))
    rows = rows.repartition(partitions, "w", "block") if partitions else rows.repartition("w", "block")
    return rows.select("w", "block", F.inline_outer("h")).groupBy("w", "block", "u").agg(F.sum("c").alias("c")).select("w", "u", "c")


def count(tokens: DataFrame, spec: NeighbourSpec, combine: str = "off", per: str = "occurrence", partitions: int | None = None, hot: list[str] | None = None) -> DataFrame:
    """Cells by way of stripes; ``combine="buffer"`` merges within tasks first, ``"blocks"`` also exchanges a task's stripes in compressed blocks."""
    if combine not in ("off", "buffer", "blocks"):
        raise ValueError("combine is 'off', 'buffer' or 'blocks'")
    if combine == "blocks":
        from cooccur.operators import blocks

        if per != "occurrence" or partitions or hot:
            raise ValueError("blocks are made by task, in the session's partitions")
        return blocks.cells(tokens, blocks.window(spec))
    return merge(local(tokens, spec, "task" if combine == "buffer" else per), partitions, hot)


def count_blocked(tokens: DataFrame, spec: NeighbourSpec, blocks: int) -> DataFrame:
    """Cells by stripes whose rows are all cut into blocks by a hash of the column word; merged within tasks, one exchange."""
    from cooccur.operators import blocks as packed

    return packed.cells(tokens, packed.window(spec), "block", "blocks", blocks)


def rows(cells: DataFrame, most: int | None = None) -> DataFrame:
    """Row form ``(w, entries, c, h map)`` with the marginal beside it; of rows of at most ``most`` entries, the others are never built."""
    if most is not None:
        cells = cells.join(_lengths(cells).where(F.col("entries") <= most).select("w"), "w", "left_semi")
    h = F.map_from_entries(F.collect_list(F.struct("u", "c")))
    return cells.groupBy("w").agg(F.count(F.lit(1)).alias("entries"), F.sum("c").alias("c"), h.alias("h"))


def long_cells(cells: DataFrame, most: int) -> DataFrame:
    """The cells of the rows that ``rows`` leaves out."""
    return cells.join(_lengths(cells).where(F.col("entries") > most).select("w"), "w", "left_semi")


def _lengths(cells: DataFrame) -> DataFrame:
    return cells.groupBy("w").agg(F.count(F.lit(1)).alias("entries"))


def to_cells(row_form: DataFrame) -> DataFrame:
    return row_form.select("w", F.explode("h").alias("u", "c"))


def add(a: DataFrame, b: DataFrame) -> DataFrame:
    """The matrix of two disjoint collections."""
    return a.unionByName(b).groupBy("w", "u").agg(F.sum("c").alias("c"))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cells in which two matrices differ."""
    left, right = a.select("w", "u", F.col("c").alias("a")), b.select("w", "u", F.col("c").alias("b"))
    both = left.join(right, ["w", "u"], "full").select("w", "u", F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b"))
    return both.where("a <> b")


def same(a: DataFrame, b: DataFrame) -> bool:
    return not diff(a, b).limit(1).count()


def dense(cells: DataFrame, words: list[str]) -> DataFrame:
    """A dense square of the matrix for a short list of words."""
    part = cells.where(F.col("w").isin(words) & F.col("u").isin(words))
    return part.groupBy("w").pivot("u", words).agg(F.sum("c")).na.fill(0)
