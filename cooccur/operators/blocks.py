"""Cells summed within tasks as integer codes, and exchanged as compressed blocks of many cells.

A task codes its words, merges coded cells in arrays of bounded length, and sends each
bucket of cells as one row: the bucket's words once, and codes and values beside them.
Buckets are hashes of the row word, of the cell, or of the row word and the column
word's block.  A bucket's rows meet in one task and are merged there, one bucket after
another; cells become rows of words only then.
"""

from __future__ import annotations

import math
import struct
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec
from cooccur.operators.stripes import BUFFER, _met, _parts

#: Buckets a shuffle partition; rows of a batch that leaves a task; pairs of a unit's words that are made at a time.
PER, ROWS, PAIRS = 2, 1 << 16, 1 << 21
#: Pairs of a pass over two groups' units, as a multiple of the budget: most are repeated.
PASS = 4
_LOW = (1 << 32) - 1
_MIX = np.uint64(0x9E3779B97F4A7C15)

Emitted = Iterator[tuple[np.ndarray, np.ndarray | None]]
Emit = Callable[[np.ndarray, np.ndarray], Emitted]


def window(spec: NeighbourSpec) -> Emit:
    """A cell for each neighbour of each position; no values: each counts once."""

    def emit(codes: np.ndarray, docs: np.ndarray) -> Emitted:
        for _, w, u in _met(codes, docs, spec):
            yield (w << 32) | u, None

    return emit


def offsets(spec: NeighbourSpec) -> Emit:
    """An equi-join on document and position: each row meets the rows at each offset from it; of a symmetric window, one order stands for both."""

    def emit(codes: np.ndarray, places: np.ndarray) -> Emitted:
        for k in [k for k in spec.offsets if k > 0 or spec.before != spec.after]:
            low, high = (np.searchsorted(places, places + k, side) for side in ("left", "right"))
            times = high - low
            a = np.repeat(np.arange(len(codes)), times)
            w, u = codes[a], codes[low[a] + np.arange(len(a)) - np.repeat(np.cumsum(times) - times, times)]
            if spec.before == spec.after:
                w, u = np.minimum(w, u), np.maximum(w, u)
            yield (w << 32) | u, None

    return emit


def distances(m: int) -> Emit:
    """A cell for each neighbour with the distance as the value."""

    def emit(codes: np.ndarray, docs: np.ndarray) -> Emitted:
        for k in range(1, m + 1):
            same = (docs[k:] == docs[:-k]) & (codes[k:] >= 0) & (codes[:-k] >= 0)
            a, b = codes[:-k][same], codes[k:][same]
            near = np.full(len(a), k, np.int64)
            yield (a << 32) | b, near
            yield (b << 32) | a, near

    return emit


def units(presence: bool) -> Emit:
    """A cell for all ordered pairs of a unit's words: different words once a unit, or every pair of positions."""

    def emit(codes: np.ndarray, docs: np.ndarray) -> Emitted:
        real = codes >= 0
        bag, freq = np.unique((docs[real] << 32) | codes[real], return_counts=True)
        unit, word = bag >> 32, bag & _LOW
        first = np.flatnonzero(np.diff(unit, prepend=-1))
        size = np.diff(np.append(first, len(bag)))
        start, times = np.repeat(first, size), np.repeat(size, size)
        ends = np.cumsum(times)
        at = 0
        while at < len(bag):
            to = max(int(np.searchsorted(ends, (ends[at - 1] if at else 0) + PAIRS, "right")), at + 1)
            n = times[at:to]
            a = np.repeat(np.arange(at, to), n)
            b = start[a] + np.arange(len(a)) - np.repeat(np.cumsum(n) - n, n)
            value = None if presence else freq[a] * (freq[b] - (a == b))
            keep = a != b if presence else value > 0
            yield (word[a[keep]] << 32) | word[b[keep]], None if presence else value[keep]
            at = to

    emit.presence = presence
    return emit


def _reduced(held: list[tuple[np.ndarray, np.ndarray]], least: bool) -> tuple[np.ndarray, np.ndarray]:
    keys, values = (np.concatenate(c) for c in zip(*held, strict=True))
    order = np.argsort(keys, kind="stable")
    keys, values = keys[order], values[order]
    first = np.flatnonzero(np.diff(keys, prepend=-1))
    return keys[first], (np.minimum if least else np.add).reduceat(values, first) if len(first) else values


class _Buffer:
    """Coded cells and their words; merged whenever ``budget`` entries wait."""

    def __init__(self, least: bool, budget: int) -> None:
        self.least, self.budget = least, budget
        self.clear()

    def clear(self) -> None:
        self.place: dict = {}
        self.held: list[tuple[np.ndarray, np.ndarray]] = []
        self.fresh = 0

    def own(self, words: list) -> np.ndarray:
        """Codes of words; the last is of no word."""
        return np.array([*(self.place.setdefault(w, len(self.place)) for w in words), -1], np.int64)

    def put(self, keys: np.ndarray, values: np.ndarray) -> int:
        """Add cells; entries after the last merging, 0 if there was none."""
        self.held.append((keys, values))
        self.fresh += len(keys)
        if self.fresh < self.budget:
            return 0
        self.held, self.fresh = [_reduced(self.held, self.least)], 0
        return len(self.held[0][0])

    def merged(self) -> tuple[np.ndarray, np.ndarray]:
        return _reduced(self.held, self.least) if self.held else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _send(parts: Iterator[tuple[np.ndarray, np.ndarray, pa.Array]], emit: Emit, route: str, blocks: int, buckets: int, least: bool, budget: int) -> Iterator[pa.RecordBatch]:
    buffer, kind = _Buffer(least, budget), pa.string()
    for codes, docs, words in parts:
        kind = words.type
        own = buffer.own(words.to_pylist())[codes]
        full = False
        for keys, values in emit(own, docs):
            if values is None:
                keys, values = np.unique(keys, return_counts=True)
            full = buffer.put(keys, values) >= budget // 2 or full
        if full:
            yield from _blocks(*buffer.merged(), pa.array(buffer.place, kind), route, blocks, buckets)
            buffer.clear()
    yield from _blocks(*buffer.merged(), pa.array(buffer.place, kind), route, blocks, buckets)


def _hashes(words: pa.Array) -> np.ndarray:
    return np.fromiter((zlib.crc32(str(w).encode("utf-8", "surrogatepass")) for w in words.to_pylist()), np.uint64, len(words))


def _blocks(keys: np.ndarray, values: np.ndarray, words: pa.Array, route: str, blocks: int, buckets: int) -> Iterator[pa.RecordBatch]:
    if not len(keys):
        return
    # words in order: near ones share their beginnings, and steps between codes are short
    ascending = pc.array_sort_indices(words)
    rank = np.empty(len(words), np.int64)
    rank[ascending.to_numpy()] = np.arange(len(words))
    words, keys = words.take(ascending), (rank[keys >> 32] << 32) | rank[keys & _LOW]
    order = np.argsort(keys)
    keys, values = keys[order], values[order]
    w, u, h = (keys >> 32).astype(np.int32), (keys & _LOW).astype(np.int32), _hashes(words)
    del keys, order
    to = (h[w] + h[u] if route == "both" else h[w]) * _MIX
    if route in ("cell", "block"):
        to = (to ^ (h[u] if route == "cell" else h[u] % np.uint64(blocks)) * np.uint64(0xC2B2AE3D27D4EB4F)) * _MIX
    to = ((to >> np.uint64(33)) % np.uint64(buckets)).astype(np.int32)
    order = np.argsort(to, kind="stable")
    first = np.flatnonzero(np.diff(to[order], prepend=-1))
    for at, end in zip(first.tolist(), [*first[1:].tolist(), len(w)], strict=True):
        own = order[at:end]
        used, codes = np.unique(np.concatenate([w[own], u[own]]), return_inverse=True)
        data = _packed(words.take(pa.array(used)), codes[: len(own)], codes[len(own) :], values[own])
        yield pa.RecordBatch.from_arrays([pa.array([to[own[0]]], pa.int32()), pa.array([data], pa.binary())], names=["bucket", "data"])


def _plane(numbers: np.ndarray) -> bytes:
    """Numbers by their first bytes, second bytes and so on, so that bytes that are zero lie together."""
    return np.ascontiguousarray(numbers.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _packed(words: pa.Array, w: np.ndarray, u: np.ndarray, values: np.ndarray) -> bytes:
    # rows, and words in a row, are in order: both as steps
    rows = np.diff(w, prepend=0)
    steps = np.where(np.diff(w, prepend=-1) > 0, u, np.diff(u, prepend=0))
    text, numbers = _stream(pa.RecordBatch.from_arrays([words], names=["t"])), _plane(rows) + _plane(steps) + _plane(values)
    zipped = pa.Codec("zstd", 3).compress(text, asbytes=True)
    return struct.pack("<QQQ", len(text), len(zipped), len(w)) + zipped + pa.Codec("zstd", 3).compress(numbers, asbytes=True)


def _words(data: bytes) -> tuple[pa.Array, int, bytes]:
    """Words of a block, its number of cells, and its cells still compressed."""
    text, zipped, n = struct.unpack_from("<QQQ", data)
    plain = pa.Codec("zstd").decompress(data[24 : 24 + zipped], text, asbytes=True)
    return pa.ipc.open_stream(plain).read_all().column(0).combine_chunks(), n, data[24 + zipped :]


def _numbers(data: bytes, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    planes = np.frombuffer(pa.Codec("zstd").decompress(data, 24 * n, asbytes=True), np.uint8).reshape(3, 8, n)
    rows, steps, values = (np.ascontiguousarray(p.T).view("<i8").reshape(-1) for p in planes)
    w, u = np.cumsum(rows), np.cumsum(steps)
    first = np.flatnonzero(np.diff(w, prepend=-1))
    return w, u - np.repeat(u[first] - steps[first], np.diff(np.append(first, n))), values


def _receive(batches: Iterator[pa.RecordBatch], result: str, blocks: int, least: bool, budget: int, both: bool = False) -> Iterator[pa.RecordBatch]:
    at, held, buffer, kind = None, [], _Buffer(least, budget), pa.string()
    for batch in batches:
        for bucket, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if bucket != at:
                yield from _bucket(buffer, held, kind, result, blocks, both)
                at, held = bucket, []
                buffer.clear()
            words, n, zipped = _words(data.as_py())
            kind = words.type
            held.append((buffer.own(words.to_pylist()), n, zipped))
    yield from _bucket(buffer, held, kind, result, blocks, both)


def _bucket(buffer: _Buffer, held: list, kind: pa.DataType, result: str, blocks: int, both: bool) -> Iterator[pa.RecordBatch]:
    """A bucket's cells, by a hash of the row word so many at a time that about the budget is in memory."""
    passes = max(1, -(-sum(n for _, n, _ in held) * (1 + both) // buffer.budget))
    words = pa.array(buffer.place, kind)
    hashes = _hashes(words)
    part = hashes % np.uint64(passes)
    for k in range(passes):
        buffer.held, buffer.fresh = [], 0
        for own, n, zipped in held:
            w, u, values = _numbers(zipped, n)
            w, u = own[w], own[u]
            for a, b in ((w, u), (u, w)) if both else ((w, u),):
                mine = part[a] == k
                buffer.put((a[mine] << 32) | b[mine], values[mine])
        yield from _result(*buffer.merged(), words, hashes, result, blocks)


def _result(keys: np.ndarray, values: np.ndarray, words: pa.Array, hashes: np.ndarray, result: str, blocks: int) -> Iterator[pa.RecordBatch]:
    if not len(keys):
        return
    if result == "values":
        values, times = np.unique(values, return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(times.astype(np.int64))], names=["value", "cells"])
        return
    if result == "rows":
        w = keys >> 32
        first = np.flatnonzero(np.diff(w, prepend=-1))
        counts = np.diff(np.append(first, len(w))).astype(np.int64)
        yield pa.RecordBatch.from_arrays([words.take(pa.array(w[first])), pa.array(counts), pa.array(np.add.reduceat(values, first))], names=["w", "cells", "c"])
        return
    for start in range(0, len(keys), ROWS):
        w, u = keys[start : start + ROWS] >> 32, keys[start : start + ROWS] & _LOW
        columns, names = [words.take(pa.array(w)), words.take(pa.array(u)), pa.array(values[start : start + ROWS])], ["w", "u", "c"]
        if result == "blocks":
            columns.insert(1, pa.array((hashes[u] % np.uint64(blocks)).astype(np.int32)))
            names.insert(1, "block")
        yield pa.RecordBatch.from_arrays(columns, names=names)


def _shelved(batches: Iterator[pa.RecordBatch], buckets: int) -> Iterator[pa.RecordBatch]:
    """Positions as compressed blocks, a row for each bucket of documents and each few batches."""
    held: list[pa.RecordBatch] = []
    rows = 0

    def flush() -> Iterator[pa.RecordBatch]:
        bucket, doc, pos, term = (pa.concat_arrays([b.column(i) for b in held]) for i in range(4))
        bucket = bucket.to_numpy()
        order = np.argsort(bucket.astype(np.uint16) if buckets <= 1 << 16 else bucket, kind="stable")
        first = np.flatnonzero(np.diff(bucket[order], prepend=-1))
        for at, end in zip(first.tolist(), [*first[1:].tolist(), len(order)], strict=True):
            own = pa.array(order[at:end])
            docs, terms, steps = doc.take(own).dictionary_encode(), term.take(own).dictionary_encode(), np.diff(pos.take(own).to_numpy(), prepend=np.int32(0))
            text = b"".join(_stream(pa.RecordBatch.from_arrays([x.dictionary], names=["t"])) for x in (docs, terms))
            numbers = _plane(np.diff(docs.indices.to_numpy(), prepend=0).astype(np.int64)) + _plane(steps.astype(np.int64)) + _plane(terms.indices.to_numpy())
            zipped = pa.Codec("zstd", 3).compress(text, asbytes=True)
            data = struct.pack("<QQQ", len(text), len(zipped), end - at) + zipped + pa.Codec("zstd", 3).compress(numbers, asbytes=True)
            yield pa.RecordBatch.from_arrays([pa.array([bucket[order[at]]], pa.int32()), pa.array([data], pa.binary())], names=["bucket", "data"])

    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= BUFFER:
            yield from flush()
            held, rows = [], 0
    if rows:
        yield from flush()


def _stream(batch: pa.RecordBatch) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _unshelved(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, pa.Array]]:
    """A bucket's codes of terms in the order of document and position, these as one number, and the terms of the codes."""
    at, held = None, []

    def joined() -> tuple[np.ndarray, np.ndarray, pa.Array]:
        ids, terms, kind, places, codes = {}, {}, pa.string(), [], []
        for data in held:
            text, zipped, n = struct.unpack_from("<QQQ", data)
            plain = pa.BufferReader(pa.Codec("zstd").decompress(data[24 : 24 + zipped], text, asbytes=True))
            docs, words = (pa.ipc.open_stream(plain).read_all().column(0).combine_chunks() for _ in range(2))
            planes = np.frombuffer(pa.Codec("zstd").decompress(data[24 + zipped :], 24 * n, asbytes=True), np.uint8).reshape(3, 8, n)
            doc, pos, term = (np.ascontiguousarray(p.T).view("<i8").reshape(-1) for p in planes)
            kind = words.type
            own = [np.array([to.setdefault(x, len(to)) for x in some.to_pylist()], np.int64) for to, some in ((ids, docs), (terms, words))]
            places.append((own[0][np.cumsum(doc)] << 32) + np.cumsum(pos))
            codes.append(own[1][term])
        place = np.concatenate(places)
        order = np.argsort(place, kind="stable")
        return np.concatenate(codes)[order], place[order], pa.array(terms, kind)

    for batch in batches:
        for bucket, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if bucket != at and held:
                yield joined()
                held = []
            at = bucket
            held.append(data.as_py())
    if held:
        yield joined()


def joined(positions: DataFrame, spec: NeighbourSpec, budget: int = BUFFER) -> DataFrame:
    """Cells ``(w, u, c)`` of an equi-join of ``(doc_id, pos, term)`` with itself on the document and each offset of the position.

    Positions meet by document in compressed blocks, a row for each offset is made and
    joined within a task, and what it gives is summed there before the second exchange.
    """
    word, both = positions.schema["term"].dataType.simpleString(), spec.before == spec.after
    buckets = PER * int(positions.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = positions.where("doc_id IS NOT NULL AND pos IS NOT NULL AND term IS NOT NULL")
    rows = rows.select(F.pmod(F.xxhash64("doc_id"), F.lit(buckets)).cast("int").alias("bucket"), "doc_id", F.col("pos").cast("int").alias("pos"), "term")
    met = rows.mapInArrow(lambda b: _shelved(b, buckets), "bucket int, data binary").repartition("bucket").sortWithinPartitions("bucket")
    sent = met.mapInArrow(lambda b: _send(_unshelved(b), offsets(spec), "both" if both else "cell", 1, buckets, False, budget), "bucket int, data binary")
    met = sent.repartition("bucket").sortWithinPartitions("bucket")
    return met.mapInArrow(lambda b: _receive(b, "cells", 1, False, budget, both), f"w {word}, u {word}, c long")


def _grouped(parts: Iterator[tuple[np.ndarray, np.ndarray, pa.Array]], groups: int, budget: int) -> Iterator[pa.RecordBatch]:
    """Units' different words in compressed blocks, a row for each two groups of words and each ``budget`` words of units."""
    buffer, kind, lines = _Buffer(False, budget), pa.string(), 0
    for codes, docs, words in parts:
        kind = words.type
        own = buffer.own(words.to_pylist())[codes]
        real = own >= 0
        bag = np.unique(((docs[real] + lines) << 32) | own[real])
        buffer.held.append((bag, bag))
        buffer.fresh += len(bag)
        lines += int(docs[-1]) + 1
        if buffer.fresh >= budget:
            yield from _by_groups(np.concatenate([b for b, _ in buffer.held]), pa.array(buffer.place, kind), groups)
            buffer.clear()
            lines = 0
    if buffer.held:
        yield from _by_groups(np.concatenate([b for b, _ in buffer.held]), pa.array(buffer.place, kind), groups)


def _by_groups(bag: np.ndarray, words: pa.Array, groups: int) -> Iterator[pa.RecordBatch]:
    line, code = bag >> 32, bag & _LOW
    # frequent words have small codes, whose second bytes are zero
    often = np.argsort(-np.bincount(code, minlength=len(words)), kind="stable")
    rank = np.empty(len(words), np.int64)
    rank[often] = np.arange(len(words))
    words, code = words.take(pa.array(often)), rank[code]
    order = np.lexsort((code, line))
    line, code = line[order], code[order]
    group = _group(_hashes(words), groups)[code]
    size = np.bincount(line * groups + group, minlength=(int(line[-1]) + 1) * groups if len(line) else 0).reshape(-1, groups)
    for i in range(groups):
        for j in range(i, groups):
            pairs = size[:, i] * (size[:, i] - 1) // 2 if i == j else size[:, i] * size[:, j]
            own = np.flatnonzero(((group == i) | (group == j)) & (pairs > 0)[line])
            if len(own):
                used, codes = np.unique(code[own], return_inverse=True)
                dense = np.cumsum(pairs > 0)[line[own]] - 1
                data = _packed(words.take(pa.array(used)), dense, codes, np.zeros(len(own), np.int64))
                columns = [pa.array([i * groups + j], pa.int32()), pa.array([int(pairs.sum())], pa.int64()), pa.array([data], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["bucket", "pairs", "data"])


def _group(hashes: np.ndarray, groups: int) -> np.ndarray:
    return (((hashes * _MIX) >> np.uint64(33)) % np.uint64(groups)).astype(np.int64)


def _paired(batches: Iterator[pa.RecordBatch], groups: int, budget: int) -> Iterator[pa.RecordBatch]:
    """Rows ``(w, cells, c)`` of each two groups of words, still to be summed by word."""
    at, held, pairs, buffer, kind = None, [], 0, _Buffer(False, budget), pa.string()
    for batch in batches:
        for bucket, many, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            if bucket != at:
                yield from _rows_of_groups(buffer, held, kind, at, groups, pairs)
                at, held, pairs = bucket, [], 0
                buffer.clear()
            words, n, zipped = _words(data.as_py())
            kind, pairs = words.type, pairs + many
            held.append((buffer.own(words.to_pylist()), n, zipped))
    yield from _rows_of_groups(buffer, held, kind, at, groups, pairs)


def _rows_of_groups(buffer: _Buffer, held: list, kind: pa.DataType, bucket: int | None, groups: int, pairs: int) -> Iterator[pa.RecordBatch]:
    """Each pair of different words of a unit is made once, in the pass of its first word, and counts for both."""
    if not held:
        return
    i, j = divmod(bucket, groups)
    words = pa.array(buffer.place, kind)
    hashes = _hashes(words)
    group, passes = _group(hashes, groups), max(1, -(-pairs // (PASS * buffer.budget)))
    part = hashes % np.uint64(passes)
    cells, counts = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
    for k in range(passes):
        buffer.held, buffer.fresh = [], 0
        for own, n, zipped in held:
            line, code, _ = _numbers(zipped, n)
            code = own[code]
            if i == j:
                order = np.lexsort((code, line))
                line, code = line[order], code[order]
            first = np.flatnonzero((group[code] == i) & (part[code] == k))
            other = np.arange(n) if i == j else np.flatnonzero(group[code] == j)
            low = first + 1 if i == j else np.searchsorted(line[other], line[first])
            times = np.searchsorted(line[other], line[first], "right") - low
            ends, at = np.cumsum(times), 0
            while at < len(first):
                to = max(int(np.searchsorted(ends, (ends[at - 1] if at else 0) + PAIRS, "right")), at + 1)
                t = times[at:to]
                b = other[np.repeat(low[at:to], t) + np.arange(t.sum()) - np.repeat(np.cumsum(t) - t, t)]
                buffer.put(*np.unique((np.repeat(code[first[at:to]], t) << 32) | code[b], return_counts=True))
                at = to
        keys, values = buffer.merged()
        for w in (keys >> 32, keys & _LOW):
            cells += np.bincount(w, minlength=len(words))
            np.add.at(counts, w, values)
    some = np.flatnonzero(cells)
    yield pa.RecordBatch.from_arrays([words.take(pa.array(some)), pa.array(cells[some]), pa.array(counts[some])], names=["w", "cells", "c"])


def cells(tokens: DataFrame, emit: Emit, route: str = "row", result: str = "cells", blocks: int = 1, least: bool = False, budget: int = BUFFER) -> DataFrame:
    """What ``emit`` makes of ``(tokens)``, summed by cell (``least``: the least value of each), with one exchange.

    ``route`` is what cells are exchanged by: ``"row"``, ``"cell"``, or ``"block"`` of so
    many blocks of each row.  ``result`` is ``"cells"`` ``(w, u, c)``, ``"blocks"`` ``(w,
    block, u, c)``, ``"rows"`` ``(w, cells, c)`` of route ``"row"``, or ``"values"``
    ``(value, cells)``, cells by their value, still to be summed.

    Route ``"unit"``, for rows of ``units(presence=True)``, exchanges the units' words by
    each two of ``blocks`` groups of words (more if there are many partitions) and makes
    the pairs after it: pairs of long units outnumber their words by far.
    """
    if route == "unit" and result == "rows" and getattr(emit, "presence", False):
        parts = int(tokens.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        word, groups = tokens.schema["tokens"].dataType.elementType.simpleString(), max(blocks, math.isqrt(parts // 3))
        sent = tokens.select("tokens").mapInArrow(lambda b: _grouped(_parts(b), groups, budget), "bucket int, pairs long, data binary")
        met = sent.repartition("bucket").sortWithinPartitions("bucket")
        rows = met.mapInArrow(lambda b: _paired(b, groups, budget), f"w {word}, cells long, c long")
        return rows.groupBy("w").agg(F.sum("cells").alias("cells"), F.sum("c").alias("c"))
    if route not in ("row", "cell", "block") or result not in ("cells", "blocks", "rows", "values") or (result == "rows" and route != "row"):
        raise ValueError("cells are exchanged by 'row', 'cell' or 'block'; whole rows come by 'row' only")
    word = tokens.schema["tokens"].dataType.elementType.simpleString()
    buckets = PER * int(tokens.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sent = tokens.select("tokens").mapInArrow(lambda b: _send(_parts(b), emit, route, blocks, buckets, least, budget), "bucket int, data binary")
    schema = {"cells": f"w {word}, u {word}, c long", "blocks": f"w {word}, block int, u {word}, c long", "rows": f"w {word}, cells long, c long", "values": "value long, cells long"}[result]
    met = sent.repartition("bucket").sortWithinPartitions("bucket")
    return met.mapInArrow(lambda b: _receive(b, result, blocks, least, budget), schema)
