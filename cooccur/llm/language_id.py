"""Operator 4: language identification by prediction by partial matching.

For each language a variable-order tree of byte contexts, up to ``ORDER`` bytes, holds
how often each byte followed each context in training text.  A byte is coded in the
longest context that was seen; where it never followed that context, an escape is
coded and the next shorter context is tried, down to a uniform code of all bytes.
The escape's share is the number of distinct bytes of the context (method C); bytes
that longer contexts have ruled out are not excluded from shorter ones.  Statistics
are frozen after training, so the code length of every byte in every context is a
fixed number, and a text's exact length under each language is a sum of lookups.  The
language with the shortest code is predicted; the score is its posterior under equal
priors.

A tree is kept as sorted arrays, one a depth, of the contexts and of the contexts
with a byte that were seen; so memory follows the training text, whatever the number
of languages or the script.  Scoring sorts the contexts of a block of text once and
looks up distinct ones alone.

Bytes are first folded: ASCII letters to lower case, digits to one and white space
to one; all other bytes stay.

Training reads whole texts of a bounded sample: about ``per_language`` documents
of each language, chosen by a hash of their ids.

Defined cases: a null or empty text and one without a letter is ``und`` with
score 0; so is every text if nothing could be learned; rows with a null language
aren't learned from; ties go to the language first by code point; repeated rows
each get their row; texts of any length are read whole, a block at a time; an empty
table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.plans.scratch import materialize

from .common import chunks, documents, map_texts, small_batches

#: Bytes of the longest context.
ORDER = 3
#: Training documents of a language, about.
PER_LANGUAGE = 1500
#: Positions that are scored at a time, a power of 2.
BLOCK = 1 << 20


def fold() -> np.ndarray:
    """Each byte's stand-in."""
    table = np.arange(256, dtype=np.uint8)
    table[ord("A") : ord("Z") + 1] += 32
    table[ord("0") : ord("9") + 1] = ord("0")
    table[[*range(9, 14), 32]] = 32
    return table


_FOLD = fold()


def grams(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Of each byte of the texts its context and itself as one number, and which text it is in, a block at a time.

    Each text follows ``ORDER`` spaces.
    """
    lead = b" " * ORDER
    data = [lead + t.encode("utf-8", "surrogatepass") for t in texts]
    ends = np.cumsum([len(d) for d in data])
    raw = _FOLD[np.frombuffer(b"".join(data), np.uint8)]
    own = np.ones(len(raw), bool)
    for k in range(ORDER):
        own[np.concatenate([[0], ends[:-1]])[: len(data)] + k] = False
    for a in range(0, len(raw), BLOCK):
        b = min(a + BLOCK, len(raw))
        code = np.zeros(b - a, np.uint64)
        for k in range(ORDER + 1):
            part = raw[max(a - k, 0) : max(b - k, 0)]
            code[len(code) - len(part) :] |= part.astype(np.uint64) << np.uint64(8 * k)
        at = np.flatnonzero(own[a:b])
        yield code[at], np.searchsorted(ends, at + a, "right")


class Tree:
    """Frozen code lengths in bits of one language, from its grams and how often each occurs."""

    def __init__(self, codes: np.ndarray, n: np.ndarray):
        self.seen: list[tuple[np.ndarray, np.ndarray]] = []  # by depth: context with byte, bits
        self.escape: list[tuple[np.ndarray, np.ndarray]] = []  # by depth: context, bits
        for k in range(ORDER + 1):
            gram, where = np.unique(codes & np.uint64((1 << 8 * (k + 1)) - 1), return_inverse=True)
            count = np.bincount(where, n, len(gram))
            context, where = np.unique(gram >> np.uint64(8), return_inverse=True)
            total, kinds = np.bincount(where, count, len(context)), np.bincount(where, minlength=len(context))
            self.seen.append((gram, np.log2((total + kinds)[where] / count)))
            self.escape.append((context, np.log2((total + kinds) / kinds)))

    def bits(self, codes: np.ndarray) -> np.ndarray:
        """Code length of each gram, a byte after its context."""
        out, open_ = np.zeros(len(codes)), np.arange(len(codes))
        for k in range(ORDER, -1, -1):
            own = codes[open_] & np.uint64((1 << 8 * (k + 1)) - 1)
            hit, value = _look(*self.seen[k], own)
            out[open_[hit]] += value[hit]
            open_, own = open_[~hit], own[~hit]
            met, value = _look(*self.escape[k], own >> np.uint64(8))
            out[open_[met]] += value[met]
        out[open_] += 8.0
        return out


def _look(keys: np.ndarray, values: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of the wanted are among the sorted keys, and the values there."""
    if not len(keys):
        return np.zeros(len(wanted), bool), np.zeros(len(wanted))
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return keys[at] == wanted, values[at]


class CodeLengths:
    """The trees of all languages."""

    def __init__(self, languages: list[str], trees: list[Tree]):
        self.languages, self.trees = languages, trees

    def lengths(self, texts: list[str]) -> np.ndarray:
        """Bits of each text under each language."""
        out = np.zeros((len(texts), len(self.trees)))
        low = np.uint64(BLOCK - 1)
        for codes, text in grams(texts):
            order = codes << np.uint64(BLOCK.bit_length() - 1) | np.arange(len(codes), dtype=np.uint64)
            order.sort()
            codes, text = order >> np.uint64(BLOCK.bit_length() - 1), text[(order & low).astype(np.int64)]
            first = np.flatnonzero(np.diff(codes, prepend=~codes[:1]))
            times = np.diff(np.append(first, len(codes)))
            distinct = codes[first]
            for i, tree in enumerate(self.trees):
                out[:, i] += np.bincount(text, np.repeat(tree.bits(distinct), times), len(texts))
        return out

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        if not texts:
            return [], []
        bits = self.lengths(texts)
        best = bits.argmin(axis=1)
        gap = np.minimum(bits - bits.min(axis=1, keepdims=True), 1000)
        sure = 1 / np.exp2(-gap).sum(axis=1)
        letter = [any(map(str.isalpha, t)) for t in texts]
        names = [self.languages[i] if has else "und" for i, has in zip(best.tolist(), letter, strict=True)]
        return names, [p if has else 0.0 for p, has in zip(sure.tolist(), letter, strict=True)]


def training_sample(docs: DataFrame, key: Column, per_language: int, text_col: str, lang_col: str) -> DataFrame:
    """``(lang, text)`` of about ``per_language`` documents of each language, by a hash of ``key``."""
    rows = docs.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), F.pmod(F.xxhash64(key), F.lit(1 << 20)).alias("draw")).where(
        F.col("lang").isNotNull() & F.col("text").isNotNull()
    )
    number = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not number:
        return rows.select("lang", "text").limit(0)
    below = F.create_map(*[F.lit(x) for lang, n in number.items() for x in (lang, (per_language << 20) // n + 1)])
    return rows.where(F.col("draw") < F.element_at(below, F.col("lang"))).select("lang", "text")


def train(docs: DataFrame, key: str = "doc_id", per_language: int = PER_LANGUAGE, text_col: str = "text", lang_col: str = "lang") -> CodeLengths | None:
    """Code lengths learned from ``docs``; None if there is no text with a language."""
    sample = materialize(training_sample(small_batches(docs), F.col(key), per_language, text_col, lang_col), "ppm-sample")

    languages = sorted((r["lang"] for r in sample.select("lang").distinct().collect()), key=str.encode)
    if not languages:
        return None
    place = {lang: i for i, lang in enumerate(languages)}

    def count(batches):
        for batch in chunks(batches):
            langs, texts = np.array([place[lang] for lang in batch.column(0).to_pylist()]), batch.column(1).to_pylist()
            for codes, text in grams(texts):
                own = langs[text]
                for lang in np.unique(own).tolist():
                    values, n = np.unique(codes[own == lang], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(values), lang, np.int32)), pa.array(values.astype(np.int64)), pa.array(n)], names=["lang", "code", "n"])

    # one row for each language and gram that occurs in the bounded sample
    table = sample.mapInArrow(count, "lang int, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n")).toArrow()
    langs, codes, ns = (table.column(i).to_numpy() for i in range(3))
    return CodeLengths(languages, [Tree(codes[langs == i].astype(np.uint64), ns[langs == i]) for i in range(len(languages))])


def identify(docs: DataFrame, model: CodeLengths | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, ``lang_pred`` and ``score``."""
    sent = docs.sparkSession.sparkContext.broadcast(model)  # of the grams of the bounded sample at most

    def kernel(texts: list[str]) -> list:
        if sent.value is None:
            return [["und"] * len(texts), [0.0] * len(texts)]
        return list(sent.value.predict(texts))

    return map_texts(docs, "lang_pred string, score double", kernel, id_col, text_col)


def fold_of(key: Column, folds: int) -> Column:
    """CRC-32 of the id as text by remainder; a null id counts as ''."""
    return F.pmod(F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), F.lit(folds))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held = fold_of(F.col("doc_id"), 3) == 1
    model = train(docs.where(~held))
    return identify(docs, model).select("doc_id", held.alias("held_out"), "lang_pred", "score")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op4_language_id": op4_language_id}
ORACLE_SQL: dict[str, str] = {}
