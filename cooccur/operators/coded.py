"""Cells of corpora whose words are dense integer codes: the four ways of counting, in arrays and compressed blocks.

Codes are the same in all tasks, so blocks hold no words and keys are sorted as plain
numbers.  What each way exchanges is its own: merged or single cells by the cell, merged
or single stripes by the row.  In a symmetric window one order of a pair of words
stands for both, under the rarer word's row (codes rise as words get rarer), except for
single stripes, which hold all neighbours of their position.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.functions.context import NeighbourSpec
from cooccur.functions.textprep import TOKEN

#: Keys that a task sorts at a time; buckets a shuffle partition; rows of a batch that leaves a task.
HELD, PER, ROWS = 1 << 23, 2, 1 << 16
#: Bytes of text split at a time; codes of a stored block.
TEXT, BLOCK = 1 << 23, 1 << 18
#: What is exchanged: merged within the task or not, by cell or by row.
FORMS = ("pairs", "pairs_uncombined", "stripes", "stripes_buffered")
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _pack(*arrays: np.ndarray) -> bytes:
    """Arrays of numbers from 0 in the fewest bytes each, by their first bytes, second bytes and so on, compressed."""
    codec, out = pa.Codec("zstd", 1), [struct.pack("<B", len(arrays))]
    for a in arrays:
        size = next(s for s in (1, 2, 3, 4, 8) if int(a.max(initial=0)) < 1 << 8 * s)
        wide = a.astype("<u4" if size <= 4 else "<u8") if size > 1 else a.astype(np.uint8)
        step = wide.itemsize
        planes = np.concatenate([wide.view(np.uint8)[k::step] for k in range(size)])
        zipped = codec.compress(planes, asbytes=True)
        out += [struct.pack("<BQQ", size, len(a), len(zipped)), zipped]
    return b"".join(out)


def _unpack(data: bytes) -> list[np.ndarray]:
    at, out = 1, []
    for _ in range(data[0]):
        size, n, zipped = struct.unpack_from("<BQQ", data, at)
        at += 17
        planes = np.frombuffer(pa.Codec("zstd").decompress(data[at : at + zipped], size * n, asbytes=True), np.uint8).reshape(size, n)
        number = planes[0].astype(np.int64)
        for k in range(1, size):
            number |= planes[k].astype(np.int64) << 8 * k
        out.append(number)
        at += zipped
    return out


def _chunks(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Codes of whole documents and which document each is in, about ``most`` codes at a time."""
    held: list[tuple[np.ndarray, np.ndarray]] = []
    size = seen = 0

    def joined() -> tuple[np.ndarray, np.ndarray]:
        out = tuple(np.concatenate(x) for x in zip(*held, strict=True))
        held.clear()
        return out

    for batch in batches:
        column = batch.column(0)
        lengths = column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        codes, ends, at, start = column.flatten().to_numpy(zero_copy_only=False), np.cumsum(lengths), 0, 0
        while at < len(lengths):
            to = max(int(np.searchsorted(ends, start + most - size, "right")), at + 1)
            n = int(ends[to - 1]) - start
            held.append((codes[start : start + n].astype(np.int32), np.repeat(np.arange(seen, seen + to - at, dtype=np.int32), lengths[at:to])))
            size, seen, start, at = size + n, seen + to - at, start + n, to
            if size >= most or at < len(lengths):
                yield joined()
                size = seen = 0
    if size:
        yield joined()


def _keys(codes: np.ndarray, docs: np.ndarray, spec: NeighbourSpec, bits: int, buckets: int, by: int) -> np.ndarray:
    """Keys of all pairs in order, of row and column, under the bucket that the key without its last ``by`` bits has.

    A pair over the end of a document is put last, and left out.
    """
    both = spec.before == spec.after
    none = np.iinfo(np.int64).max
    keys, n = np.empty(len(codes) * (spec.after if both else spec.before + spec.after), np.int64), 0
    for k in range(1, min(max(spec.before, spec.after), len(codes) - 1) + 1):
        a, b = codes[:-k], codes[k:]
        apart = docs[k:] != docs[:-k]
        pairs = [(np.maximum(a, b), np.minimum(a, b))] if both else [(a, b)] * (k <= spec.after) + [(b, a)] * (k <= spec.before)
        for w, u in pairs:
            own = keys[n : n + len(w)]
            np.left_shift(w, bits, out=own, dtype=np.int64)
            own |= u
            for at in range(0, len(own) if buckets > 1 else 0, ROWS):
                few = own[at : at + ROWS]
                few |= _bucket(few >> by, buckets).astype(np.int64) << 2 * bits
            own[apart] = none
            n += len(w)
    keys = keys[:n]
    keys.sort()
    return keys[: np.searchsorted(keys, none)]


def _first(keys: np.ndarray) -> np.ndarray:
    """Places of ordered keys where another key begins."""
    new = np.empty(len(keys), bool)
    new[:1] = True
    np.not_equal(keys[1:], keys[:-1], out=new[1:])
    return np.flatnonzero(new)


def _steps(values: np.ndarray) -> np.ndarray:
    """Each value less the one before, the first as it is."""
    out = values.copy()
    out[1:] -= values[:-1]
    return out


def _bucket(values: np.ndarray, buckets: int) -> np.ndarray:
    return (values.astype(np.uint64) * _MIX >> np.uint64(33)) % np.uint64(buckets)


def _buckets(values: np.ndarray, buckets: int) -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    """Order by bucket, keeping that of the values, and each bucket with its first and last place."""
    to = _bucket(values, buckets).astype(np.uint16 if buckets <= 1 << 16 else np.int64)
    order = np.argsort(to, kind="stable")
    sizes = np.bincount(to, minlength=buckets)
    ends = np.cumsum(sizes)
    return order, [(b, int(ends[b] - sizes[b]), int(ends[b])) for b in np.flatnonzero(sizes).tolist()]


def _runs(row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Steps between ascending rows, and how often each comes."""
    first = _first(row)
    return _steps(row[first]), np.diff(np.append(first, len(row)))


def _block(bucket: int, data: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([data], pa.binary())], names=["bucket", "data"])


def _send_cells(batches: Iterator[pa.RecordBatch], spec: NeighbourSpec, form: str, bits: int, buckets: int, held: int) -> Iterator[pa.RecordBatch]:
    per = spec.after if spec.before == spec.after else spec.before + spec.after
    low = (1 << bits) - 1
    by = bits if form == "stripes_buffered" else 0
    fits = 2 * bits + buckets.bit_length() < 63  # else keys are put in buckets once they are sorted
    for chunk in _chunks(batches, max(1, held // per)):
        keys, counts = _keys(*chunk, spec, bits, buckets if fits else 1, by), None
        del chunk
        if form != "pairs_uncombined":
            first = _first(keys)
            counts = np.diff(first, append=len(keys)).astype(np.int32)
            keys = keys[first]
            del first
        if fits:
            ends = np.searchsorted(keys, np.arange(buckets + 1) << 2 * bits)
            places = [(k, int(ends[k]), int(ends[k + 1])) for k in np.flatnonzero(np.diff(ends)).tolist()]
        else:
            order, places = _buckets(keys >> by, buckets)
            keys = keys[order]
            counts = counts if counts is None else counts[order]
        for bucket, at, end in places:
            row, column = keys[at:end] >> bits & low, keys[at:end] & low
            steps, first = _steps(column), _first(row)
            steps[first] = column[first]
            yield _block(bucket, _pack(_steps(row[first]), np.diff(np.append(first, len(row))), steps, *([] if counts is None else [counts[at:end]])))


def _send_stripes(batches: Iterator[pa.RecordBatch], spec: NeighbourSpec, buckets: int, held: int) -> Iterator[pa.RecordBatch]:
    for codes, docs in _chunks(batches, max(1, held // len(spec.offsets))):
        codes, n, columns = codes.astype(np.int64), len(codes), []
        for k in spec.offsets:
            near = np.zeros(n, np.int64)
            at, to = (slice(0, max(n - k, 0)), slice(min(k, n), n)) if k > 0 else (slice(min(-k, n), n), slice(0, max(n + k, 0)))
            near[at] = np.where(docs[at] == docs[to], codes[to] + 1, 0)
            columns.append(near)
        real = np.flatnonzero(np.logical_or.reduce(columns))
        keys = (codes[real] << 32) | real
        keys.sort()
        order, places = _buckets(keys >> 32, buckets)
        keys = keys[order]
        for bucket, at, end in places:
            own = keys[at:end] & ((1 << 32) - 1)
            yield _block(bucket, _pack(*_runs(keys[at:end] >> 32), *(c[own] for c in columns)))


def _receive(batches: Iterator[pa.RecordBatch], both: bool, form: str, bits: int, held: int) -> Iterator[pa.RecordBatch]:
    counted = min(16, 63 - 2 * bits)  # bits for a count beside its key: sums are sorted and merged as one number each
    most = (1 << counted) - 1
    bucket, waiting, size = None, [], 0

    def put(keys: np.ndarray, counts: np.ndarray | None) -> None:
        nonlocal size
        if counts is not None and len(counts) and counts.max() > most:
            again = (counts - 1) // most
            keys = np.concatenate([(keys << counted) | (counts - again * most), np.repeat((keys << counted) | most, again)])
        else:
            keys = (keys << counted) | (1 if counts is None else counts)
        waiting.append(keys)
        size += len(keys)

    def merged() -> tuple[np.ndarray, np.ndarray]:
        keys = np.concatenate(waiting)
        waiting.clear()
        keys.sort()
        counts = keys & most
        keys >>= counted
        first = _first(keys)
        return keys[first], np.add.reduceat(counts, first)

    def result() -> Iterator[pa.RecordBatch]:
        keys, counts = merged()
        w, u = keys >> bits, keys & ((1 << bits) - 1)
        if both:
            counts[w == u] *= 2
        for start in range(0, len(keys), ROWS):
            a, b, c = (x[start : start + ROWS] for x in (w, u, counts))
            yield _cells(a, b, c)
            if both:
                other = a != b
                yield _cells(b[other], a[other], c[other])

    fresh = held
    for batch in batches:
        for to, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if to != bucket and size:
                yield from result()
                size, fresh = 0, held
            bucket = to
            steps, times, *rest = _unpack(data.as_py())
            row = np.repeat(np.cumsum(steps), times)
            if form == "stripes":
                for near in rest:
                    real = near > 0
                    put((row[real] << bits) | (near[real] - 1), None)
            else:
                first = np.cumsum(times) - times
                column = np.cumsum(rest[0])
                column -= np.repeat(column[first] - rest[0][first], times)
                put((row << bits) | column, rest[1] if len(rest) > 1 else None)
            if size >= fresh:
                pair = merged()
                size = 0
                put(*pair)
                fresh = size + held
    if size:
        yield from result()


def _cells(w: np.ndarray, u: np.ndarray, c: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(w.astype(np.int32)), pa.array(u.astype(np.int32)), pa.array(c)], names=["w", "u", "c"])


def cells(tokens: DataFrame, spec: NeighbourSpec, form: str, bits: int = 31, held: int = HELD, pct: int = 100) -> DataFrame:
    """Cells ``(w, u, c)`` of ``(tokens array<int>)``, codes below ``2 ** bits``, none null, by one of the ``FORMS``, with one exchange.

    Takes what ``store`` returns as well, and of that the documents drawn below ``pct``.
    """
    if form not in FORMS or not 0 < bits <= 31:
        raise ValueError(f"one of {FORMS} on codes of up to 31 bits")
    buckets = PER * int(tokens.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    both = spec.before == spec.after and form != "stripes"
    stored = "draw" in tokens.columns
    if not stored and pct != 100:
        raise ValueError("shares are of stored documents")
    read = tokens.select("draw", "lengths", "data") if stored else tokens.select("tokens")

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lists = _opened(batches, pct) if stored else batches
        return _send_stripes(lists, spec, buckets, held) if form == "stripes" else _send_cells(lists, spec, form, bits, buckets, held)

    sent = read.mapInArrow(send, "bucket int, data binary")
    met = sent.repartition("bucket").sortWithinPartitions("bucket")
    return met.mapInArrow(lambda b: _receive(b, both, form, bits, held // 2), "w int, u int, c long")


def _opened(batches: Iterator[pa.RecordBatch], pct: int) -> Iterator[pa.RecordBatch]:
    """Lists of codes of the stored documents that are drawn below ``pct``."""
    for batch in batches:
        for draw, lengths, data in zip(*batch.columns, strict=True):
            kept, n = draw.values.to_numpy() < pct, lengths.values.to_numpy()
            if not kept.any():
                continue
            codes = _unpack(data.as_py())[0].astype(np.int32)
            if not kept.all():
                codes, n = codes[np.repeat(kept, n)], n[kept]
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(n)), pa.int32()), pa.array(codes))], names=["tokens"])


def _token_points(spark: SparkSession) -> np.ndarray:
    """Code points from which on characters are of tokens or aren't, by turns, as Spark's own regular expressions tell."""
    points = spark.range(0x110000).where("id NOT BETWEEN 55296 AND 57343")  # surrogates are no characters
    char = F.decode(F.unhex(F.lpad(F.hex("id"), 8, "0")), "UTF-32")
    of = np.zeros(0x110002, np.int8)
    of[1 + points.where(char.rlike(TOKEN)).toArrow().column(0).to_numpy()] = 1
    return np.flatnonzero(np.diff(of))


def _tokens(data: np.ndarray, at: np.ndarray, known: np.ndarray) -> pa.ListArray:
    """Tokens of the UTF-8 texts in ``data``, which begin and end at ``at``: maximal runs of characters that are ``known``."""
    own = known[data & 0x7F] & (data < 0x80)
    lead = np.flatnonzero(data >= 0xC0)
    if len(lead):
        head = data[lead].astype(np.int64)
        more = 1 + (head >= 0xE0) + (head >= 0xF0)
        point = head & (0x3F >> more)
        for k in (1, 2, 3):
            has = more >= k
            point[has] = (point[has] << 6) | (data[lead[has] + k] & 0x3F)
        good = known[point]
        lead, more = lead[good], more[good]
        for k in range(4):
            own[lead[more >= k] + k] = True
    first = own.copy()
    first[1:] &= ~own[:-1]
    begin = at[:-1][at[:-1] < at[-1]]
    first[begin] = own[begin]
    sizes = np.searchsorted(np.flatnonzero(first), at)
    text, offsets = data[own], np.flatnonzero(first[own])
    words = pa.StringArray.from_buffers(len(offsets), pa.py_buffer(np.append(offsets, len(text)).astype(np.int32)), pa.py_buffer(text))
    return pa.ListArray.from_arrays(pa.array(sizes.astype(np.int32)), words)


def _split(batches: Iterator[pa.RecordBatch], points: np.ndarray, most: int) -> Iterator[pa.RecordBatch]:
    """Lists of tokens in place of texts, about ``most`` bytes of text at a time."""
    turns = np.zeros(0x110001, np.int8)
    turns[points] = 1
    known = np.cumsum(turns, dtype=np.int64) % 2 == 1
    for batch in batches:
        texts = batch.column(1).fill_null("").cast(pa.large_string())
        if not len(texts):
            continue
        ends = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
        data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)
        start = 0
        while start < len(texts):
            to = max(int(np.searchsorted(ends, ends[start] + most, "right")) - 1, start + 1)
            lists = _tokens(data[ends[start] : ends[to]], ends[start : to + 1] - ends[start], known)
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(start, to - start), lists], names=["doc_id", "tokens"])
            start = to


def _local(batches: Iterator[pa.RecordBatch], most: int, words_at: int) -> Iterator[pa.RecordBatch]:
    """Documents in codes of their part's own words, and those words with their frequencies; a part ends at so many tokens, or words summed over what is read at a time."""
    from pyspark import TaskContext

    part = TaskContext.get().partitionId() << 24
    held: list[tuple[pa.Array, np.ndarray, pa.DictionaryArray]] = []
    size = words = 0

    def flush() -> pa.RecordBatch:
        whole = pa.concat_arrays([coded.dictionary for _, _, coded in held]).dictionary_encode()
        own, freq, at = whole.indices.to_numpy(), np.zeros(len(whole.dictionary), np.int64), 0
        sink = pa.BufferOutputStream()
        schema = pa.schema([("doc_id", held[0][0].type), ("tokens", pa.list_(pa.int32()))])
        with pa.ipc.new_stream(sink, schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
            for ids, lengths, coded in held:
                codes = own[at : at + len(coded.dictionary)][coded.indices.to_numpy()]
                at += len(coded.dictionary)
                freq += np.bincount(codes, minlength=len(freq))
                tokens = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(lengths)), pa.int32()), pa.array(codes, pa.int32()))
                out.write_batch(pa.RecordBatch.from_arrays([ids, tokens], schema=schema))
        lists = [pa.ListArray.from_arrays(pa.array([0, len(freq)], pa.int32()), x) for x in (whole.dictionary, pa.array(freq))]
        return pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary()), *lists], names=["part", "data", "words", "freq"])

    for batch in batches:
        lengths = batch.column(1).value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        ends, start = np.cumsum(lengths), 0
        while start < len(lengths):
            to = max(int(np.searchsorted(ends, (ends[start - 1] if start else 0) + most - size, "right")), start + 1)
            coded = batch.column(1).slice(start, to - start).flatten().dictionary_encode()
            held.append((batch.column(0).slice(start, to - start), lengths[start:to], coded))
            size, words, start = size + len(coded), words + len(coded.dictionary), to
            if size >= most or start < len(lengths) or words >= words_at:
                yield flush()
                part, held, size, words = part + 1, [], 0, 0
    if held:
        yield flush()


def _dense(batches: Iterator[pa.RecordBatch], buckets: int) -> Iterator[pa.RecordBatch]:
    """For each part, its codes and the corpus's for words of a bucket: in a bucket by falling frequency, and buckets by turns."""
    held: list[pa.RecordBatch] = []

    def flush() -> pa.RecordBatch:
        table = pa.Table.from_batches(held).combine_chunks()
        word = table.column("word").chunk(0).dictionary_encode()
        code, part, local, freq = word.indices.to_numpy(), *(table.column(k).to_numpy() for k in ("part", "local", "freq"))
        total = np.zeros(len(word.dictionary), np.int64)
        np.add.at(total, code, freq)
        rank = np.empty(len(total), np.int64)
        rank[np.lexsort((word.dictionary.to_numpy(zero_copy_only=False), -total))] = np.arange(len(total))
        ids = rank[code] * buckets + table.column("bucket")[0].as_py()
        if ids.max() >= 1 << 31:
            raise ValueError("more words than codes of 31 bits")
        order = np.argsort(part, kind="stable")
        first = np.flatnonzero(np.diff(part[order], prepend=-1))
        at = pa.array(np.append(first, len(order)), pa.int32())
        lists = [pa.ListArray.from_arrays(at, pa.array(x[order].astype(np.int32))) for x in (local, ids)]
        return pa.RecordBatch.from_arrays([pa.array(part[order][first]), *lists], names=["part", "local", "ids"])

    for batch in batches:
        bucket = batch.column(0).to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(bucket)]
        for start, to in zip(cuts[:-1], cuts[1:], strict=True):
            if to == start:
                continue
            if held and held[0].column(0)[0].as_py() != int(bucket[start]):
                yield flush()
                held.clear()
            held.append(batch.slice(start, to - start))
    if held:
        yield flush()


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of draws, lengths and packed codes of whole documents, about ``BLOCK`` codes each."""
    for batch in batches:
        draw, column = batch.column(0).to_numpy(), batch.column(1)
        ends, codes = column.offsets.to_numpy().astype(np.int64), column.values.to_numpy()
        start = 0
        while start < len(draw):
            to = max(int(np.searchsorted(ends, ends[start] + BLOCK, "right")) - 1, start + 1)
            lists = [pa.ListArray.from_arrays(pa.array([0, to - start], pa.int32()), pa.array(x, pa.int32())) for x in (draw[start:to], np.diff(ends[start : to + 1]))]
            own = codes[ends[start] : ends[to]]
            yield pa.RecordBatch.from_arrays([*lists, pa.array([own.max(initial=0)], pa.int32()), pa.array([_pack(own)], pa.binary())], names=["draw", "lengths", "top", "data"])
            start = to


def _translated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    at, data, known = None, None, []

    def flush() -> Iterator[pa.RecordBatch]:
        ids = np.zeros(sum(len(x) for x, _ in known), np.int32)
        for local, own in known:
            ids[local] = own
        for batch in pa.ipc.open_stream(data):
            column = batch.column(1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(column.offsets, pa.array(ids[column.values.to_numpy()]))], names=["doc_id", "tokens"])

    for batch in batches:
        for row in range(batch.num_rows):
            part, blob, local, ids = (batch.column(i)[row] for i in range(4))
            if part.as_py() != at and at is not None:
                yield from flush()
                data, known = None, []
            at = part.as_py()
            if blob.is_valid:
                data = blob.as_py()
            else:
                known.append((local.values.to_numpy(), ids.values.to_numpy()))
    if at is not None:
        yield from flush()


def _known(parts: DataFrame) -> DataFrame:
    """Parts as ``_local`` makes them, each with rows of the codes that its words have in the corpus."""
    buckets = int(parts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    words = parts.select("part", F.posexplode(F.arrays_zip("words", "freq")).alias("local", "x")).select(F.pmod(F.xxhash64("x.words"), F.lit(buckets)).cast("int").alias("bucket"), "part", "local", F.col("x.words").alias("word"), F.col("x.freq").alias("freq"))
    known = words.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(lambda b: _dense(b, buckets), "part long, local array<int>, ids array<int>")
    rows = parts.select("part", "data").unionByName(known, allowMissingColumns=True)
    return rows.repartition("part").sortWithinPartitions("part")


_PARTS = "part long, data binary, words array<string>, freq array<long>"


def pack(tokens: DataFrame, part_tokens: int = 1 << 22, part_words: int = 1 << 19) -> tuple[DataFrame, int]:
    """``(doc_id, tokens array<int>)`` of a corpus in dense codes, written once to the scratch folder, and the bits of its codes.

    Each part of the documents is coded by its own words first; words of all parts meet
    by word and get their codes, which go back to the parts.  Nothing is gathered on
    the driver or broadcast, and documents are exchanged once, in codes.
    """
    from cooccur.plans.scratch import discard, materialize

    key = tokens.schema["doc_id"].dataType.simpleString()
    clean = F.filter(F.coalesce("tokens", F.array().cast("array<string>")), lambda t: t.isNotNull()) if tokens.schema["tokens"].dataType.containsNull else F.col("tokens")
    parts = materialize(tokens.select("doc_id", clean.alias("tokens")).mapInArrow(lambda b: _local(b, part_tokens, part_words), _PARTS), "parts")
    out = materialize(_known(parts).mapInArrow(_translated, f"doc_id {key}, tokens array<int>"), "codes", "zstd")
    discard(parts)
    top = out.agg(F.max(F.array_max("tokens"))).first()[0]
    return out, max(1, int(top or 0).bit_length())


def store(docs: DataFrame, part_tokens: int = 1 << 22, part_words: int = 1 << 20, text: int = TEXT) -> tuple[DataFrame, int]:
    """Blocks ``(draw array<int>, lengths array<int>, top int, data binary)`` of ``(doc_id, text)`` in dense codes, and the bits of the codes.

    The same as ``pack`` of ``token_table``, for corpora that are read many times: texts
    are split in arrays, blocks are packed and dealt evenly over files, and a document has
    its remainder by 100 for its number.  Documents without a number are in no share and left out.
    """
    from cooccur.plans.scratch import discard, materialize

    spark = docs.sparkSession
    points = _token_points(spark)
    lower = docs.select(F.pmod("doc_id", F.lit(100)).cast("int").alias("draw"), F.lower("text").alias("text")).where("draw IS NOT NULL")
    parts = materialize(lower.mapInArrow(lambda b: _local(_split(b, points, text), part_tokens, part_words), _PARTS), "parts")
    tokens = parts.agg(F.sum(F.aggregate("freq", F.lit(0).cast("long"), lambda a, x: a + x))).first()[0]
    cores = spark.sparkContext.defaultParallelism
    files = cores * max(2, -(-int(tokens or 0) // (cores * part_tokens)))
    blocks = _known(parts).mapInArrow(lambda b: _blocks(_translated(b)), "draw array<int>, lengths array<int>, top int, data binary")
    out = materialize(blocks.repartition(files), "blocks")
    discard(parts)
    top = out.agg(F.max("top")).first()[0]
    return out, max(1, int(top or 0).bit_length())
