"""Gap-weighted subsequence kernel of words, for many pairs at a time.

The kernel of two words sums, over every string of ``LENGTH`` letters that both
hold as a subsequence, ``DECAY`` to the power of the letters that the two
occurrences span.  Gaps and inserted letters lower it but don't end it.  Values
are normalised, so a word has 1 with itself.

A word whose triples with at most ``GAP`` letters between neighbours include, place by
place, fewer than one in ``SHARE`` of a landmark's, and ``COMMON`` at least, has the
value 0 with it by definition; so have all words that share no triple.  Of a landmark
or a word with fewer triples than that all are asked for.  This keeps the kernel sparse
and lets most words be settled by table lookups.  Words of fewer than ``LENGTH``
letters have no subsequence.
"""

from __future__ import annotations

import unicodedata

import numpy as np

#: Letters of a subsequence, weight of each spanned letter, close triples that a word must share with a landmark, as a number
#: and as a share of the landmark's, and their gaps at most.
LENGTH, DECAY, COMMON, SHARE, GAP = 3, 0.6, 2, 5, 2
#: Places of the counters of shared triples.
_LEVELS = 5
#: Words are read in windows of this many letters, half of it apart.
WIDTH = 16
_CODES = 64


def letter_code(letter: str) -> int:
    """1..26 for Latin letters without their marks, 27..63 for any other: apart within 37 letters in a row, as in most alphabets."""
    base = unicodedata.normalize("NFD", letter)[0]
    return ord(base) - 96 if "a" <= base <= "z" else 27 + ord(base) % 37


class LetterCodes(dict):
    def __missing__(self, letter: str) -> int:
        value = self[letter] = letter_code(letter)
        return value


_letters = LetterCodes()


def matrix(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Letter codes (words by WIDTH, filled up with 0) and lengths; words have WIDTH letters at most."""
    lengths = np.array([len(w) for w in words], np.int64)
    out = np.zeros((len(words), WIDTH), np.int64)
    if words:
        flat = np.fromiter((_letters[c] for w in words for c in w), np.int64, int(lengths.sum()))
        out[np.repeat(np.arange(len(words)), lengths), np.arange(len(flat)) - np.repeat(np.cumsum(lengths) - lengths, lengths)] = flat
    return out, lengths


def triples(codes: np.ndarray) -> np.ndarray:
    """Numbers of the close triples of each word, 0 where a position has none."""
    w = np.pad(codes, ((0, 0), (0, 2 * GAP + 2)))
    n = codes.shape[1]
    parts = []
    for i, j in ((i, j) for i in range(1, GAP + 2) for j in range(i + 1, i + GAP + 2)):
        a, b, c = w[:, :n], w[:, i : n + i], w[:, j : n + j]
        parts.append(np.where(c > 0, (a * _CODES + b) * _CODES + c, 0))
    return np.concatenate(parts, axis=1)


def kernel(s: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Unnormalised kernel of the words in the rows of ``s`` and ``t``, by dynamic programming over prefixes."""
    n, m = (int(x.astype(bool).sum(axis=1).max()) if len(x) else 0 for x in (s, t))
    total = np.zeros(len(s))
    square = DECAY * DECAY
    # inner[i][k]: weight of the common subsequences of i letters within the prefix of s so far and the first k letters of t, counted to the ends
    inner = [np.ones((m + 1, len(s)))] + [np.zeros((m + 1, len(s))) for _ in range(LENGTH - 1)]
    match = [(s[:, x][None, :] == t[:, :m].T) & (t[:, :m].T > 0) for x in range(n)]
    for x in range(n):
        hit = match[x] * square
        total += (hit * inner[LENGTH - 1][:m]).sum(axis=0)
        for i in range(LENGTH - 1, 0, -1):
            run, row = np.zeros(len(s)), inner[i]
            row *= DECAY
            step = hit * inner[i - 1][:m]
            for k in range(m):
                run = run * DECAY + step[k]
                row[k + 1] += run
    return total


class Landmarks:
    """Kernel values of words against a fixed list of landmark words."""

    def __init__(self, words: list[str]):
        self.words = words
        self.codes, _ = matrix(words)
        self.own = kernel(self.codes, self.codes)
        n = -(-len(words) // 64)
        self.masks = np.zeros((_CODES**3, n), np.uint64)
        self.need = np.zeros(len(words), np.int64)
        for i, row in enumerate(triples(self.codes)):
            self.masks[row[row > 0], i // 64] |= np.uint64(1 << (i % 64))
            held = len(np.unique(row[row > 0]))
            self.need[i] = min(held, max(COMMON, held // SHARE))
        self.masks[0] = 0

    def _shared(self, close: np.ndarray) -> np.ndarray:
        """How many of each word's close triples each landmark holds, by counters of a bit a landmark; at most 2 ** _LEVELS."""
        marks = self.masks[close]
        level = np.zeros((_LEVELS + 1, *marks[:, 0].shape), np.uint64)
        for k in range(marks.shape[1]):
            carry = marks[:, k]
            for c in level[:-1]:
                both = c & carry
                c ^= carry
                carry = both
            level[-1] |= carry
        out = np.zeros((len(close), len(self.words)), np.uint8)
        for k, c in enumerate(level):
            bits = np.unpackbits(c.view(np.uint8), axis=1, bitorder="little")[:, : len(self.words)]
            out = np.where(bits > 0, np.uint8(1 << _LEVELS), out) if k == _LEVELS else out + (bits << np.uint8(k))
        return out

    def values(self, words: list[str]) -> np.ndarray:
        """Words by landmarks; a word longer than WIDTH has the largest value of its windows."""
        pieces, of = [], []
        for i, w in enumerate(words):
            for a in range(0, max(1, len(w) - WIDTH // 2), WIDTH // 2):
                pieces.append(w[a : a + WIDTH])
                of.append(i)
        codes, _ = matrix(pieces)
        out = np.zeros((len(words), len(self.words)))
        if not pieces:
            return out
        close = triples(codes)
        shared, own = self._shared(close), (close > 0).sum(axis=1)
        need = np.where(own[:, None] < COMMON, np.maximum(own[:, None], 1), self.need[None, :])
        bits = (shared > 0) & (shared >= need)
        rows, cols = np.nonzero(bits)
        if len(rows):
            near = np.unique(rows)
            own = np.zeros(len(pieces))
            own[near] = kernel(codes[near], codes[near])
            value = np.zeros(len(rows))
            for a in range(0, len(rows), 20_000):
                r, c = rows[a : a + 20_000], cols[a : a + 20_000]
                value[a : a + 20_000] = kernel(codes[r], self.codes[c]) / np.sqrt(own[r] * self.own[c])
            np.maximum.at(out, (np.array(of)[rows], cols), value)
        return out
