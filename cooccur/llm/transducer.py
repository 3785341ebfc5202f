"""Operator 7: byte-level BPE encoding and decoding by a lazily determinised transducer.

The ranks are compiled into a transducer that reads a piece byte by byte.  At
each byte every start position whose bytes so far begin some token is a live
guess; a guess that completes a token is kept only where that token can stand
after the last token of its own prefix, which singles out one encoding of every
prefix.  A deterministic state is the tuple of live guesses with the tokens not
yet certain; tokens on which all guesses agree leave at once, so the lookahead
never exceeds the longest token.  States and arcs are built when first met and
kept in a bounded table.

Two tokens can be neighbours if merging their joined bytes gives just the two;
that test is exact, by ranks, and remembered for each pair in a bounded table.

Decoding looks ids up and feeds the bytes, in parts, to an incremental UTF-8
state machine that holds back at most three bytes between parts.

Defined cases: a null or empty text encodes to no ids and decodes to ''; texts
are encoded whole; repeated rows each get their row; an empty table gives an
empty result; other columns of the input are not read.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import BoundedCache, broadcast_file, documents, map_texts, worker_state

#: Pieces, arcs and tested pairs that a worker keeps, at most.
PIECES, ARCS, FITS = 400_000, 150_000, 400_000
#: Ids that are decoded at a time.
DECODE_PART = 1 << 14


def parse_ranks(data: bytes) -> dict[bytes, int]:
    """Token bytes to rank from lines of base64 and rank."""
    return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, data.splitlines())}


class Transducer:
    """Encodes pieces of bytes to ids of the given ranks, left to right."""

    def __init__(self, ranks: dict[bytes, int], room: float = 1):
        self.ranks, self.limit, self.most_fits = ranks, ARCS * room, FITS * room
        self.step: dict[int, int] = {}
        self.token_at = [-1]
        for token, rank in ranks.items():
            node = 0
            for byte in token:
                node = self.step.setdefault(node << 8 | byte, len(self.token_at))
                if node == len(self.token_at):
                    self.token_at.append(-1)
            self.token_at[node] = rank
        self.bytes_of = {rank: token for token, rank in ranks.items()}
        self.fits: dict[int, bool] = {}
        self.halves = BoundedCache(self._split, len(ranks) + 1)
        self._reset()

    def _reset(self) -> None:
        start = ((0, -1, ()),)
        self.states, self.number, self.arcs = [start], {start: 0}, {}

    def neighbours(self, left: int, right: int) -> bool:
        """Whether merging gives ``left`` and ``right`` when their bytes are joined; -1 on the left is the start.

        Merges at the border are undone from the last one made.  The two stay
        apart if no pair that then meets at the border has a rank that would have
        come before the merge just undone; among equal ranks the leftmost is first.
        """
        key = (left + 1) << 24 | right
        known = self.fits.get(key)
        if known is None:
            if len(self.fits) >= self.most_fits:
                self.fits.clear()
            known = self.fits[key] = self._whole(right) and (left < 0 or self._apart(left, right))
        return known

    def _whole(self, token: int) -> bool:
        return self.halves[token] is not None

    def _apart(self, a: int, b: int) -> bool:
        ranks, text, halves, bound = self.ranks.get, self.bytes_of, self.halves, 1 << 60
        while True:
            joined = ranks(text[a] + text[b])
            if joined is not None and joined < bound:
                return False
            ha, hb = halves[a], halves[b]
            if ha and (a > b or not hb):
                bound, a = a, ha[1]
            elif hb:
                bound, b = b + 1, hb[0]
            else:
                return True

    def _split(self, token: int) -> tuple[int, ...] | None:
        """The two tokens last joined into this one; () for a byte, None if merging never makes it."""
        text = self.bytes_of[token]
        if len(text) == 1:
            return ()
        before = self.merge(text, keep=token)
        return tuple(before) if len(before) == 2 else None

    def merge(self, piece: bytes, keep: int = -1) -> list[int]:
        """Direct merging of a short byte string, the lowest rank first."""
        parts = [piece[i : i + 1] for i in range(len(piece))]
        ranks = self.ranks.get
        scores = [ranks(a + b, 1 << 60) for a, b in zip(parts, parts[1:], strict=False)]
        while scores and (low := min(scores)) < 1 << 60:
            i = scores.index(low)
            if low == keep and len(parts) == 2:
                break
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
            del scores[i]
            if i < len(scores):
                scores[i] = ranks(parts[i] + parts[i + 1], 1 << 60)
            if i:
                scores[i - 1] = ranks(parts[i - 1] + parts[i], 1 << 60)
        return [self.ranks[p] for p in parts]

    def _arc(self, state: int, byte: int) -> tuple[int, tuple[int, ...]]:
        """The arc of a state on a byte: next state and the tokens that are now certain."""
        live, done, step, token_at, fits = [], None, self.step.get, self.token_at, self.fits.get
        for node, last, pending in self.states[state]:
            node = step(node << 8 | byte)
            if node is None:
                continue
            live.append((node, last, pending))
            token = token_at[node]
            if token >= 0:
                fit = fits((last + 1) << 24 | token)
                if self.neighbours(last, token) if fit is None else fit:
                    if done is not None:
                        raise ValueError("these ranks give a prefix two encodings")
                    done = (0, token, (*pending, token))
        if done is None:
            raise ValueError("these ranks leave a byte string without an encoding")
        live.append(done)
        out, same = done[2], 0
        if len(live) > 1:
            for column in zip(*[p for _, _, p in live], strict=False):
                if column.count(column[0]) < len(column):
                    break
                same += 1
            out = out[:same]
            target = tuple([(node, last, p[same:]) for node, last, p in live]) if same else tuple(live)
        else:
            target = ((0, done[1], ()),)
        n = self.number.get(target)
        if n is None:
            n = self.number[target] = len(self.states)
            self.states.append(target)
        return n, out

    def stream(self, piece: Iterable[int]) -> Iterator[int]:
        """Ids of a piece, each as soon as no later byte can change it."""
        state = 0
        for byte in piece:
            state, out = self.arc(state, byte)
            yield from out
        yield from self.states[state][-1][2]

    def arc(self, state: int, byte: int) -> tuple[int, tuple[int, ...]]:
        found = self.arcs.get(state << 8 | byte)
        if found is None:
            found = self.arcs[state << 8 | byte] = self._arc(state, byte)
        return found

    def encode(self, piece: bytes) -> list[int]:
        if len(self.arcs) >= self.limit:
            self._reset()
        state, arcs, ids = 0, self.arcs.get, []
        for byte in piece:
            state, out = arcs(state << 8 | byte) or self.arc(state, byte)
            if out:
                ids += out
        ids += self.states[state][-1][2]
        return ids


def _utf8_machine() -> list[bytes]:
    """Next state by state and byte: 0 between characters, 1 to 3 with so many bytes to come, 4 to 7 where the next byte's range is narrower, 8 malformed."""
    table = [bytearray([8]) * 256 for _ in range(9)]

    def step(state: int, first: int, last: int, to: int) -> None:
        table[state][first : last + 1] = bytes([to]) * (last + 1 - first)

    step(0, 0x00, 0x7F, 0)
    step(0, 0xC2, 0xDF, 1)
    step(0, 0xE1, 0xEF, 2)
    step(0, 0xF1, 0xF3, 3)
    for to, lead, first, last, rest in ((4, 0xE0, 0xA0, 0xBF, 1), (5, 0xED, 0x80, 0x9F, 1), (6, 0xF0, 0x90, 0xBF, 2), (7, 0xF4, 0x80, 0x8F, 2)):
        step(0, lead, lead, to)
        step(to, first, last, rest)
    for state in (1, 2, 3):
        step(state, 0x80, 0xBF, state - 1)
    return list(map(bytes, table))


class Utf8Stream:
    """Decodes UTF-8 that comes in parts; malformed bytes become U+FFFD.

    A state machine tells whether a part ends within a character; it need only read
    from the last byte that can begin one, at most three from the end.
    """

    STEPS, MALFORMED = _utf8_machine(), 8

    def __init__(self) -> None:
        self.held = b""

    def feed(self, part: bytes) -> str:
        data = self.held + part
        cut = len(data) - self._open(data)
        self.held = data[cut:]
        return data[:cut].decode("utf-8", "replace")

    def close(self) -> str:
        rest, self.held = self.held, b""
        return rest.decode("utf-8", "replace")

    @classmethod
    def state(cls, data: bytes) -> int:
        """Where the machine stands after these bytes; it stays malformed once it is."""
        state = 0
        for byte in data:
            state = cls.STEPS[state][byte]
        return state

    @classmethod
    def _open(cls, data: bytes) -> int:
        """How many last bytes begin a character that more bytes may complete."""
        for back in range(1, min(3, len(data)) + 1):
            if data[-back] & 0xC0 != 0x80:
                return back if cls.state(data[-back:]) not in (0, cls.MALFORMED) else 0
        return 0


class Codec:
    """Texts to ids and back under ranks and a splitting pattern."""

    def __init__(self, data: bytes, pattern: str, room: float = 1):
        ranks = parse_ranks(data)
        if max(ranks.values()) >= 1 << 24 or any(bytes([b]) not in ranks for b in range(256)):
            raise ValueError("ranks must hold every byte and stay below 2**24")
        transducer = Transducer(ranks, room)
        self.table = [b""] * (max(ranks.values()) + 1)
        for token, rank in ranks.items():
            self.table[rank] = token
        self.findall = regex.compile(pattern).findall
        self.pieces = BoundedCache(lambda p: np.array(transducer.encode(p.encode()), "<u4").tobytes(), PIECES * room)

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        return b"".join(map(self.pieces.__getitem__, self.findall(text)))

    def decode(self, ids: bytes, digest=None) -> str:
        """The text of ids; ``digest`` is updated with the bytes that they stand for."""
        stream, numbers, out = Utf8Stream(), np.frombuffer(ids, "<u4"), []
        for i in range(0, len(numbers), DECODE_PART):
            part = b"".join(map(self.table.__getitem__, numbers[i : i + DECODE_PART].tolist()))
            if digest is not None:
                digest.update(part)
            out.append(stream.feed(part))
        return "".join([*out, stream.close()])


def codec(data, pattern: str, room: float = 1) -> Codec:
    """One codec a Python worker."""
    return worker_state(("codec", hash((data.value, pattern)), room), lambda: Codec(data.value, pattern, room))


def encode(docs: DataFrame, ranks: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, ``ids`` (binary, little-endian unsigned 32-bit) and ``n_tokens``."""
    data = broadcast_file(docs.sparkSession, ranks)

    def kernel(texts: list[str]) -> list:
        ids = list(map(codec(data, pattern).encode, texts))
        return [ids, [len(x) // 4 for x in ids]]

    return map_texts(docs, "ids binary, n_tokens long", kernel, id_col, text_col)


def decode(encoded: DataFrame, ranks: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """``(id, text)`` from the rows of ``encode``; null ids give ''."""
    import pyarrow as pa

    data = broadcast_file(encoded.sparkSession, ranks)
    kind = encoded.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            texts = [codec(data, pattern).decode(x or b"") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[id_col, "text"])

    return encoded.select(id_col, "ids").mapInArrow(run, f"`{id_col}` {kind}, text string")


def round_trip(docs: DataFrame, ranks: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", room: float = 1) -> DataFrame:
    """Per document: ``n_tokens`` and SHA-256 of the ids and of the bytes decoded from them, in one pass.

    ``room`` multiplies the bounds of a worker's tables: more memory, less work done again, the same result.
    """
    data = broadcast_file(docs.sparkSession, ranks)

    def kernel(texts: list[str]) -> list:
        own, rows = codec(data, pattern, room), []
        for text in texts:
            ids = own.encode(text)
            back = hashlib.sha256()
            own.decode(ids, back)
            rows.append((len(ids) // 4, hashlib.sha256(ids).hexdigest(), back.hexdigest()))
        return [list(x) for x in zip(*rows, strict=True)]

    return map_texts(docs, "n_tokens long, ids_sha256 string, decoded_sha256 string", kernel, id_col, text_col)


def op7_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cooccur import _tokenizer_assets

    ranks = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    return round_trip(documents(spark, sf_dir), ranks, _tokenizer_assets.PATTERN, room=4)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op7_bpe_codec": op7_bpe_codec}
ORACLE_SQL: dict[str, str] = {}
