"""Operator 5: token counts by heap-and-linked-list byte-pair merging.

A piece of text starts as one symbol a byte.  A heap holds the adjacent pairs
that merge, ordered by rank and then position; each pop that still holds joins
two neighbours of a linked list.  The number of tokens is the number of initial
symbols less the merges made; no identifier is emitted.

Defined cases: a null or empty text has 0 bytes and 0 tokens; whole texts are
read, of any length; the strings of special tokens count as one token each, as
the public library does by default; repeated rows each get their row; an empty
table gives an empty result; other columns of the input are not read.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Callable

import regex
from pyspark.sql import DataFrame, SparkSession

from .common import BoundedCache, broadcast_file, documents, map_texts, worker_state

_AT = (1 << 40) - 1


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of byte-level vocabularies: a byte that prints stands for itself, others follow from 256 on."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class PairMerger:
    """Counts the tokens of a piece under merge ranks: ``merges[left << 20 | right] = rank << 20 | joined``."""

    def __init__(self, start: list[int], merges: dict[int, int]):
        self.start, self.merges = start, merges

    def count(self, piece: bytes) -> int:
        merges = self.merges.get
        symbols = [self.start[b] for b in piece]
        n = count = len(symbols)
        heap = []
        for i in range(n - 1):
            m = merges(symbols[i] << 20 | symbols[i + 1])
            if m is not None:
                heap.append((m >> 20) << 40 | i)
        if not heap:
            return n
        heapq.heapify(heap)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        while heap:
            item = heapq.heappop(heap)
            i = item & _AT
            left, j = symbols[i], after[i]
            if left < 0 or j >= n:
                continue
            m = merges(left << 20 | symbols[j])
            if m is None or m >> 20 != item >> 40:
                continue
            symbols[i], symbols[j] = m & 0xFFFFF, -1
            count -= 1
            k = after[i] = after[j]
            h = before[i]
            if k < n:
                before[k] = i
                m2 = merges(symbols[i] << 20 | symbols[k])
                if m2 is not None:
                    heapq.heappush(heap, (m2 >> 20) << 40 | i)
            if h >= 0:
                m2 = merges(symbols[h] << 20 | symbols[i])
                if m2 is not None:
                    heapq.heappush(heap, (m2 >> 20) << 40 | h)
        return count


class TokenCounter:
    """Counts whole texts: special strings, then the pattern's pieces, then merges, kept by piece."""

    def __init__(self, data: bytes, pattern: str, cache: int = 700_000):
        model = json.loads(data)
        vocab, alphabet = model["model"]["vocab"], byte_alphabet()
        if len(vocab) >= 1 << 20:
            raise ValueError("vocabularies of up to 2**20 symbols are supported")
        start = [0] * 256
        for shown, byte in alphabet.items():
            start[byte] = vocab[shown]
        merges: dict[int, int] = {}
        for rank, pair in enumerate(model["model"]["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            merges.setdefault(vocab[a] << 20 | vocab[b], rank << 20 | vocab[a + b])
        odd = [t for t in model["added_tokens"] if t["single_word"] or t["lstrip"] or t["rstrip"] or t["normalized"]]
        if odd:
            raise ValueError("added tokens that strip, need whole words or normal forms aren't supported")
        special = sorted((t["content"] for t in model["added_tokens"]), key=len, reverse=True)
        self.special = regex.compile("|".join(map(regex.escape, special))) if special else None
        self.findall = regex.compile(pattern).findall
        merger = PairMerger(start, merges)
        self.pieces = BoundedCache(lambda piece: merger.count(piece.encode()), cache)

    def count(self, text: str) -> int:
        of = self.pieces.__getitem__
        if self.special is None or not self.special.search(text):
            return sum(map(of, self.findall(text)))
        parts = self.special.split(text)
        return len(parts) - 1 + sum(sum(map(of, self.findall(p))) for p in parts)


def count_tokens(
    docs: DataFrame, vocabulary: str, pattern: str, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """Per document: id, ``n_bytes``, ``n_tokens`` and ``over_limit`` (more than ``limit`` tokens).

    ``vocabulary`` is the path of a byte-level BPE file in the tokenizers library's
    JSON, ``pattern`` the expression that splits texts before merging.
    """
    data = broadcast_file(docs.sparkSession, vocabulary)

    def kernel(texts: list[str]) -> list:
        counter = _shared(data, pattern)
        counts = [counter.count(t) for t in texts]
        return [[len(t.encode()) for t in texts], counts, [n > limit for n in counts]]

    return map_texts(docs, "n_bytes long, n_tokens long, over_limit boolean", kernel, id_col, text_col)


def _shared(data, pattern: str) -> TokenCounter:
    """One counter a Python worker: its cache of pieces outlives a task."""
    return worker_state(("counter", hash((data.value, pattern))), lambda: TokenCounter(data.value, pattern))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cooccur import _tokenizer_assets

    return count_tokens(
        documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN
    )


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op5_token_counts": op5_token_counts}
ORACLE_SQL: dict[str, str] = {}
