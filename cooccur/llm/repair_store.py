"""Operator 6: token ids in files compressed by Re-Pair grammars, with random access.

Texts are encoded by the public tokenizers library, an end id closes each
document, and ids are written in ascending order of document ids.  A shard holds
about a million ids: frequent adjacent pairs are replaced by nonterminals, round
after round, until a round saves little; no pair spans the end of a document, so
each document is a run of whole symbols.

File format: Parquet, one row a shard, with columns of little-endian numbers:
``first`` (smallest document id), ``docs`` (document ids, signed 64-bit, and one
byte each for null), ``lengths`` (ids a document, 32-bit), ``starts`` (first symbol
a document, 32-bit), ``rules`` (left and right symbol of each nonterminal, 32-bit),
``expansions`` (ids of each nonterminal, 32-bit), ``symbols`` (16-bit), ``base``
(the first nonterminal), ``part`` and ``shard`` (order of the shards), ``ids`` (their number) and ``before`` (ids
of the part's earlier shards).  A document
is decoded alone by expanding its run of symbols.

Encoding by the library is kept by word: texts of only common characters are cut
at white space, where the library's own rules cut too, a batch at a time; only its
distinct words are looked up, those met before are not encoded again, and ids are
put in place by array operations.  Any other text goes to the library whole.

Defined cases: a null or empty text has the end id alone; whole texts are
encoded; null document ids come first; rows that repeat an id stand side by side
in order of their text's hash; an empty table gives an empty result; other
columns are not read.
"""

from __future__ import annotations

import itertools
import json
import os
import unicodedata
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.plans.scratch import materialize

from .common import broadcast_file, chunks, documents, small_batches, worker_state

#: End of a document; ids of a shard, about; least occurrences of a pair that is replaced; least share of symbols a round
#: saves; rounds at most; pairs of a round occur at least this fraction as often as its most frequent.
END, SHARD_IDS, LEAST_COUNT, LEAST_GAIN, MOST_ROUNDS, STEEP = 2, 1_000_000, 48, 0.02, 12, 32
#: Documents a partition of the ordered write, about; partitions at most; text bytes that are encoded at a time.
PARTITION_DOCS, MOST_PARTITIONS, ENCODE_BYTES = 8_000, 20_000, 8 << 20
_SYMBOLS = 1 << 16


def _gather(flat: np.ndarray, first: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Runs of ``flat`` end to end, given where they begin and their sizes."""
    stop = np.cumsum(sizes)
    return flat[np.repeat(first - stop + sizes, sizes) + np.arange(int(stop[-1]) if len(stop) else 0)]


class _Words:
    """Ids of words, end to end, and the place of each word's."""

    def __init__(self) -> None:
        self.place: dict[str, int] = {}
        self.flat, self.used = np.zeros(1 << 16, np.uint16), 0
        self.first, self.sizes = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64)

    def add(self, words: list[str], ids: np.ndarray, sizes: np.ndarray) -> None:
        """Words not held yet, each once."""
        n, stop = len(self.place), len(self.place) + len(words)
        while stop > len(self.sizes):
            self.first, self.sizes = (np.concatenate([x, np.zeros_like(x)]) for x in (self.first, self.sizes))
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.sizes[n:stop] = sizes
        self.first[n:stop] = self.used + np.cumsum(sizes) - sizes
        self.place.update(zip(words, range(n, stop), strict=True))
        self.used += len(ids)


class Encoder:
    """The library's encoding of whole texts, by words where that is the same."""

    def __init__(self, data: bytes, cache: int = 900_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_str(data.decode())
        # characters whose lower case depends on others, odd white space, and signs of special tokens
        self.odd = regex.compile(r"[^\u0000-\u001b -\u0084\u0086-ɏͰ-΢Τ-҂Ҋ-ԯ -⯿　-퟿]|[İǄ-ǌǱ-ǳ]|<\|")
        self.words, self.cache = _Words(), cache
        # pieces need neither the library's normaliser nor its splitting expression
        model = json.loads(data)
        self.pieces = regex.compile(model["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]).findall
        suffix = model["model"]["end_of_word_suffix"]
        self.ends = np.zeros(_SYMBOLS, bool)
        self.ends[[i for token, i in model["model"]["vocab"].items() if token.endswith(suffix)]] = True
        byte_level = model["pre_tokenizer"]["pretokenizers"][1]
        model |= {"normalizer": None, "added_tokens": [], "pre_tokenizer": {"type": "Sequence", "pretokenizers": [{"type": "WhitespaceSplit"}, byte_level]}}
        self.bare = Tokenizer.from_str(json.dumps(model))

    def _learn(self, words: pa.Array) -> None:
        """Ids of words not met yet, by their pieces: letters with at most one sign after them are cut here, others by the library's expression."""
        simple = pa.compute.match_substring_regex(words, r"^\p{L}+[.,;:!?]?$")
        plain, rest = words.filter(simple), words.filter(pa.compute.invert(simple)).to_pylist()
        spaced = pa.compute.replace_substring_regex(plain, r"([.,;:!?])$", r" \1")
        two = pa.compute.subtract(pa.compute.binary_length(spaced), pa.compute.binary_length(plain)).to_numpy()
        others = [self.pieces(w) for w in rest]
        pieces = np.concatenate([1 + two, np.fromiter(map(len, others), np.int64, len(rest))]).astype(np.int64)
        spaced = pa.concat_arrays([spaced, pa.array(map(" ".join, others), pa.string())])
        cuts = np.append(np.arange(0, len(spaced), 500), len(spaced))
        lines = pa.compute.binary_join(pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), spaced), " ").to_pylist()
        ids = np.concatenate([np.array(out.ids, np.uint16) for out in self.bare.encode_batch_fast(lines, add_special_tokens=False)])
        stops = np.concatenate([[0], np.flatnonzero(self.ends[ids]) + 1])  # of the pieces
        self.words.add(plain.to_pylist() + rest, ids, np.diff(stops[np.cumsum(pieces)], prepend=0))

    def _common(self, text: str) -> bool:
        if text.isascii():
            return not any(sign in text for sign in ("\x1c", "\x1d", "\x1e", "\x1f", "<|"))
        return unicodedata.is_normalized("NFC", text) and not self.odd.search(text)

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as 16-bit integers."""
        out = [b""] * len(texts)
        common = list(map(self._common, texts))
        for i, (text, usual) in enumerate(zip(texts, common, strict=True)):
            if not usual:
                out[i] = np.array(self.library.encode(text, add_special_tokens=False).ids, np.uint16).tobytes()
        at = np.flatnonzero(common)
        if not len(at):
            return out
        lists = pa.compute.utf8_split_whitespace(pa.compute.utf8_lower(pa.array([texts[i] for i in at], pa.string())))
        words = lists.flatten().dictionary_encode()
        if len(self.words.place) > self.cache:
            self.words = _Words()
        distinct = words.dictionary.to_pylist()
        find = lambda own: np.fromiter(map(self.words.place.get, own, itertools.repeat(-1)), np.int64, len(own))
        place = find(distinct)
        new = np.flatnonzero(place < 0)
        if len(new):
            self._learn(words.dictionary.take(pa.array(new)))
            place[new] = find([distinct[i] for i in new.tolist()])
        place = place[words.indices.to_numpy(zero_copy_only=False)]
        sizes = self.words.sizes[place]
        ids = _gather(self.words.flat, self.words.first[place], sizes).tobytes()
        ends = np.concatenate([[0], np.cumsum(sizes)])[lists.offsets.to_numpy()] * 2
        for i, a, b in zip(at.tolist(), ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            out[i] = ids[a:b]
        return out


def compress(symbols: np.ndarray, ends: np.ndarray, base: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Re-Pair: symbols, rules and the positions after each document, from ids and the positions after each document.

    A round replaces all pairs that occur often; of overlapping occurrences the more
    frequent pair wins, then the left one.
    """
    seq = symbols.astype(np.uint16)
    last = np.zeros(len(seq), bool)
    last[ends - 1] = True
    rules: list[np.ndarray] = []
    free = base
    for _ in range(MOST_ROUNDS):
        if len(seq) < 2 or free >= _SYMBOLS:
            break
        keys = seq[:-1].astype(np.uint32) << 16 | seq[1:]
        inside = keys[~last[:-1]]
        inside.sort()
        first = np.flatnonzero(np.concatenate([[True], inside[1:] != inside[:-1]])) if len(inside) else np.zeros(0, int)
        counts = np.diff(np.append(first, len(inside)))
        often = counts >= max(LEAST_COUNT, counts.max(initial=0) // STEEP)
        pairs, number = inside[first[often]], counts[often]
        if len(pairs) > _SYMBOLS - free:
            best = np.sort(np.argsort(-number, kind="stable")[: _SYMBOLS - free])
            pairs, number = pairs[best], number[best]
        if not len(pairs):
            break
        # a table by left and right symbol, numbered among those of the pairs, gives the pair at a place
        lefts, rights = (np.unique(x) for x in (pairs >> 16, pairs & 0xFFFF))
        left, right = np.zeros(_SYMBOLS, np.int32), np.zeros(_SYMBOLS, np.int32)
        left[lefts], right[rights] = np.arange(1, len(lefts) + 1), np.arange(1, len(rights) + 1)
        a, b = left[seq[:-1]], right[seq[1:]]
        at = np.flatnonzero((a > 0) & (b > 0) & ~last[:-1])
        table = np.full((len(lefts) + 1) * (len(rights) + 1), -1, np.int16 if len(pairs) < 1 << 15 else np.int32)
        table[left[pairs >> 16].astype(np.int64) * (len(rights) + 1) + right[pairs & 0xFFFF]] = np.arange(len(pairs))
        place = table[a[at].astype(np.int64) * (len(rights) + 1) + b[at]]
        hit = place >= 0
        at, place = at[hit], place[hit].astype(np.int64)
        n = number[place]
        near = np.concatenate([[False], at[1:] == at[:-1] + 1, [False]])
        before, after = np.concatenate([[0], n[:-1]]), np.concatenate([n[1:], [0]])
        take = (~near[:-1] | (n > before)) & (~near[1:] | (n >= after))
        at, place = at[take], place[take]
        used, again = np.unique(place, return_inverse=True)
        seq[at] = free + again
        last[at] = last[at + 1]
        keep = np.ones(len(seq), bool)
        keep[at + 1] = False
        saved = len(at) / len(seq)
        seq, last = seq[keep], last[keep]
        rules.append(np.stack([pairs[used] >> 16, pairs[used] & 0xFFFF], axis=1))
        free += len(used)
        if saved < LEAST_GAIN:
            break
    table = np.concatenate(rules).astype(np.uint32) if rules else np.zeros((0, 2), np.uint32)
    return seq, table, np.flatnonzero(last) + 1


def _expansions(rules: np.ndarray, base: int) -> list[list[int]]:
    """Ids of each nonterminal; rules use only symbols made before them."""
    out: list[list[int]] = []
    for a, b in rules.tolist():
        out.append((out[a - base] if a >= base else [a]) + (out[b - base] if b >= base else [b]))
    return out


def expand(symbols: np.ndarray, rules: np.ndarray, lengths: np.ndarray, base: int) -> np.ndarray:
    """Ids of a run of symbols; ``lengths`` are those of the nonterminals."""
    if not len(rules) or not (symbols >= base).any():
        return symbols.astype(np.uint32)
    flat = np.concatenate([np.arange(base), *map(np.array, _expansions(rules, base))]).astype(np.uint32)
    size = np.concatenate([np.ones(base, np.int64), lengths.astype(np.int64)])
    first = np.cumsum(size) - size
    n, start = size[symbols], first[symbols]
    at = np.cumsum(n) - n
    return flat[np.repeat(start - at, n) + np.arange(int(n.sum()))]


def pack(part: int, shard: int, ids: list, encoded: list[bytes], base: int, before: int = 0) -> dict:
    """The row of a shard."""
    end = np.array([END], np.uint16).tobytes()
    seq = np.frombuffer(end.join([*encoded, b""]), np.uint16)
    lengths = np.array([len(e) // 2 + 1 for e in encoded], np.uint32)
    symbols, rules, stops = compress(seq, np.cumsum(lengths.astype(np.int64)), base)
    known = [i for i in ids if i is not None]
    return {
        "part": part, "shard": shard, "first": min(known, default=None),
        "docs": np.array([i or 0 for i in ids], "<i8").tobytes() + bytes(i is None for i in ids),
        "lengths": lengths.tobytes(), "starts": np.concatenate([[0], stops[:-1]]).astype("<u4").tobytes(),
        "rules": rules.astype("<u4").tobytes(), "expansions": np.array([len(e) for e in _expansions(rules, base)], "<u4").tobytes(),
        "symbols": symbols.astype("<u2").tobytes(), "base": base, "ids": int(lengths.sum()), "before": before,
    }


_KINDS = {
    "part": pa.int32(), "shard": pa.int32(), "first": pa.int64(), "docs": pa.binary(), "lengths": pa.binary(), "starts": pa.binary(),
    "rules": pa.binary(), "expansions": pa.binary(), "symbols": pa.binary(), "base": pa.int32(), "ids": pa.int64(), "before": pa.int64(),
}
_SCHEMA = "part int, shard int, first long, docs binary, lengths binary, starts binary, rules binary, expansions binary, symbols binary, base int, ids long, before long"


class Shard:
    """A shard read back; documents decode alone or all at once."""

    def __init__(self, row: dict):
        n = len(row["lengths"]) // 4
        docs = row["docs"]
        null = np.frombuffer(docs, np.bool_, n, 8 * n)
        self.docs = [None if z else i for i, z in zip(np.frombuffer(docs, "<i8", n).tolist(), null.tolist(), strict=True)]
        self.lengths = np.frombuffer(row["lengths"], "<u4")
        self.starts = np.frombuffer(row["starts"], "<u4")
        self.rules = np.frombuffer(row["rules"], "<u4").reshape(-1, 2).astype(np.int64)
        self.expansions = np.frombuffer(row["expansions"], "<u4")
        self.symbols, self.base = np.frombuffer(row["symbols"], "<u2"), row["base"]

    def document(self, i: int) -> np.ndarray:
        stop = self.starts[i + 1] if i + 1 < len(self.starts) else len(self.symbols)
        return expand(self.symbols[self.starts[i] : stop], self.rules, self.expansions, self.base)

    def all(self) -> np.ndarray:
        return expand(self.symbols, self.rules, self.expansions, self.base)


def _encoder(data) -> Encoder:
    return worker_state(("encoder", hash(data.value)), lambda: Encoder(data.value))


def _place(cuts: list[int], value: Column) -> Column:
    """How many of the ascending cuts lie below a value, by halving."""
    table = F.array(*[F.lit(c) for c in cuts]).cast("array<long>")

    def halve(span: Column, _: Column) -> Column:
        middle = F.shiftright(span["low"] + span["high"], 1)
        below = F.coalesce((span["low"] < span["high"]) & (F.get(table, middle) < value), F.lit(False))
        return F.struct(F.when(below, middle + 1).otherwise(span["low"]).alias("low"), F.when(below | (span["low"] >= span["high"]), span["high"]).otherwise(middle).alias("high"))

    start = F.struct(F.lit(0).alias("low"), F.lit(len(cuts)).alias("high"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(len(cuts).bit_length())), start, halve)["low"]


def in_order(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(id, text, part)`` dealt by ranges of id and sorted within; ranges come from the ids alone, so texts are read once."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    parts = min(MOST_PARTITIONS, max(1, -(-docs.select(id_col).count() // PARTITION_DOCS)))
    bounds = rows.agg(F.percentile_approx("id", [i / parts for i in range(1, parts)] or [0.5], 10_000)).first()[0] or []
    cuts = sorted(set(bounds))
    rows = rows.withColumn("part", F.when(F.col("id").isNull(), 0).otherwise(_place(cuts, F.col("id"))).cast("int"))
    return rows.repartitionById(len(cuts) + 1, F.col("part")).sortWithinPartitions(F.col("id").asc_nulls_first(), F.xxhash64("text"), "text")


def write_shards(docs: DataFrame, vocabulary: str, path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode, compress and write all documents; returns the table of shards read back from its files.

    Without ``path`` the files go to the scratch folder.
    """
    data = broadcast_file(docs.sparkSession, vocabulary)

    def run(batches) -> Iterator[pa.RecordBatch]:
        encoder, ids, encoded, held, part, shard, done = _encoder(data), [], [], 0, None, 0, 0
        base = encoder.library.get_vocab_size()

        def flush() -> pa.RecordBatch:
            row = pack(part, shard, ids, encoded, base, done)
            return pa.RecordBatch.from_arrays([pa.array([row[k]], kind) for k, kind in _KINDS.items()], names=list(_KINDS))

        for batch in chunks(batches, limit=ENCODE_BYTES):
            coded = encoder.encode([t or "" for t in batch.column(1).to_pylist()])
            for i, own, p in zip(batch.column(0).to_pylist(), coded, batch.column(2).to_pylist(), strict=True):
                if ids and (p != part or held >= SHARD_IDS):
                    yield flush()
                    ids, encoded, held, shard, done = [], [], 0, shard + 1, done + held if p == part else 0
                part = p
                ids.append(i)
                encoded.append(own)
                held += len(own) // 2 + 1
        if ids:
            yield flush()

    table = in_order(small_batches(docs), id_col, text_col).select("id", "text", "part").mapInArrow(run, _SCHEMA)
    if path is None:
        return materialize(table, "repair-shards")
    table.write.parquet(path)
    return docs.sparkSession.read.schema(_SCHEMA).parquet(path)


def read_documents(shards: DataFrame) -> DataFrame:
    """``(doc_id, ids)`` of every document, ids as little-endian unsigned 32-bit integers."""

    def run(batches) -> Iterator[pa.RecordBatch]:
        for _, docs, ids, lengths in _decoded(batches):
            stops = np.cumsum(lengths)
            parts = [ids[b - n : b].astype("<u4").tobytes() for b, n in zip(stops.tolist(), lengths.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(parts, pa.binary())], names=["doc_id", "ids"])

    return shards.mapInArrow(run, "doc_id long, ids binary")


def _decoded(batches) -> Iterator[tuple[dict, list, np.ndarray, np.ndarray]]:
    for batch in batches:
        for i in range(batch.num_rows):
            row = batch.slice(i, 1).to_pylist()[0]
            shard = Shard(row)
            yield row, shard.docs, shard.all(), shard.lengths.astype(np.int64)


def digest(shards: DataFrame) -> DataFrame:
    """Per document, from the files: ``doc_id, start, n_tokens, ids_crc32``."""
    parts = shards.groupBy("part").agg(F.sum("ids").alias("ids")).collect()  # one row of at most MOST_PARTITIONS
    offsets, total = {}, 0
    for row in sorted(parts, key=lambda r: r["part"]):
        offsets[row["part"]] = total
        total += row["ids"]
    sent = shards.sparkSession.sparkContext.broadcast(offsets)

    def run(batches) -> Iterator[pa.RecordBatch]:
        for row, docs, ids, lengths in _decoded(batches):
            stops = np.cumsum(lengths)
            starts = stops - lengths
            flat = ids.astype("<u4")
            sums = [zlib.crc32(flat[a:b]) for a, b in zip(starts.tolist(), stops.tolist(), strict=True)]
            offset = sent.value[row["part"]] + row["before"]
            yield pa.RecordBatch.from_arrays(
                [pa.array(docs, pa.int64()), pa.array(starts + offset), pa.array(lengths), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"]
            )

    return shards.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op6_repair_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cooccur import _tokenizer_assets

    return digest(write_shards(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json")))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op6_repair_tokens": op6_repair_tokens}
ORACLE_SQL: dict[str, str] = {}
