"""Distinct word shingles of many texts at a time, as 64-bit hashes in array operations.

Words are hashed by a polynomial over random values of their bytes, mixed, and
five of them are combined with one multiplier a place and mixed again.
"""

from __future__ import annotations

import numpy as np

#: Words of a shingle.
WIDTH = 5
_BASE = 0x9E3779B97F4A7C15 | 3
_random = np.random.default_rng(20240229)
_VALUE = _random.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _random.integers(1, 1 << 63, WIDTH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SHORT = _random.integers(1, 1 << 63, WIDTH, dtype=np.uint64)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
#: Bytes whose words are hashed at a time; bounds the memory of a text of any length.
BLOCK = 1 << 18


def _run(base: int) -> np.ndarray:
    steps = np.full(BLOCK + 1, base & (1 << 64) - 1, np.uint64)
    steps[0] = 1
    return np.cumprod(steps)


_POWER, _INVERSE = _run(_BASE), _run(pow(_BASE, -1, 1 << 64))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit numbers."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _words(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of lower-cased bytes and where they start, a block at a time; a word may span blocks."""
    hashes, starts = [], []
    begun, held, length = -1, 0, 0  # the word that the last block left open
    for at in range(0, len(raw), BLOCK):
        part = raw[at : at + BLOCK]
        space = np.concatenate([[begun < 0], _SPACE[part]])
        edge = np.flatnonzero(space[1:] != space[:-1])
        sums = np.zeros(len(part) + 1, np.uint64)
        np.cumsum(_VALUE[part] * _POWER[: len(part)], out=sums[1:])
        if begun >= 0:
            stop = int(edge[0]) if len(edge) else len(part)
            held = (held + int(sums[stop]) * pow(_BASE, length, 1 << 64)) & ((1 << 64) - 1)
            length += stop
            if not len(edge):
                continue
            hashes.append(np.array([held], np.uint64))
            starts.append(np.array([begun]))
            begun, edge = -1, edge[1:]
        first, last = edge[::2], edge[1::2]
        if len(first) > len(last):
            i = int(first[-1])
            begun, length, first = at + i, len(part) - i, first[:-1]
            held = (int(sums[-1]) - int(sums[i])) * int(_INVERSE[i]) & ((1 << 64) - 1)
        hashes.append((sums[last] - sums[first]) * _INVERSE[first])
        starts.append(first + at)
    if begun >= 0:
        hashes.append(np.array([held], np.uint64))
        starts.append(np.array([begun]))
    if not hashes:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return mix(np.concatenate(hashes)), np.concatenate(starts)


def shingles(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of each text, ascending, end to end; and where each text's begin (one more than texts)."""
    data = [t.encode("utf-8", "surrogatepass") + b"\n" for t in texts]
    raw = _LOWER[np.frombuffer(b"".join(data), np.uint8)] if data else np.zeros(0, np.uint8)
    words, starts = _words(raw)
    bounds = np.cumsum([0, *map(len, data)])
    first = np.searchsorted(starts, bounds)
    count = np.diff(first)
    m = np.maximum(count - WIDTH + 1, (count > 0).astype(np.int64))
    at = np.concatenate([[0], np.cumsum(m)])
    rows = np.repeat(first[:-1] - at[:-1], m) + np.arange(at[-1])
    padded = np.concatenate([words, np.zeros(WIDTH, np.uint64)])
    total = np.zeros(len(rows), np.uint64)
    for k in range(WIDTH):
        total += padded[rows + k] * _PLACE[k]
    for i in np.flatnonzero((count > 0) & (count < WIDTH)).tolist():
        n = int(count[i])
        own = words[first[i] : first[i] + n] * _PLACE[:n]
        total[at[i]] = np.append(own, _SHORT[n]).sum(dtype=np.uint64)
    hashes = mix(total)
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        hashes[a:b].sort()
    keep = np.ones(len(hashes), bool)
    keep[1:] = hashes[1:] != hashes[:-1]
    keep[at[:-1][m > 0]] = True
    kept = np.concatenate([[0], np.cumsum(keep)])
    return hashes[keep], kept[at]


def fingerprints(hashes: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two signed 64-bit fingerprints of each set; 0 for the empty set."""
    out = []
    for salt in (0x51, 0xA7):
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(hashes + np.uint64(salt)), dtype=np.uint64)])
        out.append(mix(sums[at[1:]] - sums[at[:-1]]).view(np.int64))
    return out[0], out[1]
