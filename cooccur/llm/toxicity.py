"""Operator 3: toxicity by a subsequence-kernel support vector machine with Nyström landmarks.

Texts are read as sentences of words; a sentence ends at a line's end or after a word
that ends in a full stop, an exclamation or a question mark.  A word is its letters
alone, in lower case, with look-alike digits turned into letters; single letters in a
row are joined, so ``i.d.i.0.t`` and ``i d i o t`` are both one word, the latter a
sentence of its own, and the kernel tolerates letters put between or left out.

The kernel of a sentence and a landmark word is the largest of its words' kernels.
Landmarks are words that training documents marked toxic hold far more often than
others.  A sentence's kernels with them, whitened by the landmarks' own kernel matrix
(its negative part left out, as the sparse kernel isn't definite), are the Nyström
features of a linear support vector machine with squared hinge loss.  It is trained on
sentences, each with its document's label.  Not every sentence of a toxic document is
toxic: the machine starts from those nearest to a landmark, and then
takes in turn those that it finds toxic itself, one of each document at least.  A text's words get margins as sentences
of one word; a second machine of the same loss, trained on the other half of the
sample, turns the margins of the worst ones, and how many lie above given steps, into
the margin of the text.

Training reads whole texts of a bounded sample of labelled documents, about
``PER_CLASS`` of each label, chosen by a hash of their ids, and of each document the
``SENTENCES`` nearest to any landmark; so one task can hold them all.

Defined cases: a null or empty text scores as a text without any landmark's
likeness; repeated rows each get their row; labels that are null are ignored, and
a document with both labels counts as toxic; if either label is missing every text
scores 0; texts of any length are read whole; an empty table gives an empty result;
other columns are not read.
"""

from __future__ import annotations

import heapq
import math
import re
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.plans.scratch import materialize
from cooccur.sources.tables import load_table, spread

from .common import chunks, documents, drop_state, map_texts, small_batches, worker_state
from .language_id import fold_of
from .string_kernel import WIDTH, Landmarks, kernel

#: Training documents of a label, about; landmarks and words that they are chosen from, at most; sentences of a training document.
PER_CLASS, LANDMARKS, CANDIDATES, SENTENCES = 3000, 128, 2000, 32
#: Letters of a landmark, at least; worst words whose margins decide on a text; turns in which toxic sentences are chosen.
LEAST_LETTERS, WORST, TURNS = 3, 4, 3
#: Kernel with a landmark above which a toxic document's sentence counts as toxic at the start.
NEAR = 0.9
#: A text's words are counted above each of these margins.
STEPS = (0.0, 0.3, 0.5, 0.7, 0.8)
#: A landmark occurs in this many toxic training documents at least and is this many times as frequent there.
LEAST_DOCS, LIFT = 3, 8.0
#: Slope of the logistic that turns a margin into a score.
SLOPE = 4.0
#: Digits and signs that stand for letters inside words.
LOOK_ALIKE = str.maketrans("013457@$", "oieastas")

_ends = (".", "!", "?")
_single = re.compile(r"(?<!\S)(?:[^\W\d_][\s.\-_*]+){2,}[^\W\d_](?!\S)")
_other = re.compile(r"[\W\d_]+")


def sentences(text: str) -> list[list[str]]:
    """Words of each sentence of a text, as they stand there; joined runs of single letters come last."""
    out = []
    for line in text.split("\n"):
        own: list[str] = []
        for word in line.split():
            own.append(word)
            if word.endswith(_ends):
                out.append(own)
                own = []
        out.append(own)
    return [s for s in out if s] + [[_other.sub("", m.group())] for m in _single.finditer(text)]


def words_of(text: str) -> set[str]:
    """The distinct normalised words of a text, joined runs of single letters among them."""
    found = {plain(w) for w in set(text.split())}
    found |= {_other.sub("", m.group()).lower() for m in _single.finditer(text)}
    found.discard("")
    return found


def plain(word: str) -> str:
    """A word's letters in lower case; digits count as letters only inside a word with letters."""
    if word.isalpha():
        return word.lower()
    core = word.strip("!?.,;:$%&#*\"'()[]|-_")
    if not core.isalpha():
        if not any(map(str.isalpha, core)):
            return ""
        core = _other.sub("", core.translate(LOOK_ALIKE))
    return core.lower()


class Machine:
    """A trained scorer of sentences and texts."""

    def __init__(self, landmarks: Landmarks, weights: np.ndarray, bias: float):
        self.landmarks, self.weights, self.bias = landmarks, weights, bias
        self.key = uuid.uuid4().hex  # tells machines apart in a worker that outlives them
        self.text_weights, self.text_bias = np.array([1.0] + [0.0] * (WORST + len(STEPS) - 1)), 0.0


    def margins(self, words: list[str]) -> np.ndarray:
        """Of words, each a sentence by itself."""
        return self.landmarks.values(words) @ self.weights + self.bias


def pooled(marks: Landmarks, texts: list[str]) -> tuple[np.ndarray, list[int]]:
    """Landmark kernels of each sentence that has any, and which text it is in."""
    own = [(i, {w for w in map(plain, words) if w}) for i, text in enumerate(texts) for words in sentences(text)]
    distinct = sorted(set().union(*(words for _, words in own)))
    values = np.concatenate([marks.values(distinct[a : a + 4000]) for a in range(0, max(1, len(distinct)), 4000)])
    near = {w: i for i, (w, some) in enumerate(zip(distinct, values.any(axis=1).tolist(), strict=True)) if some}
    rows = [(i, [near[w] for w in words if w in near]) for i, words in own]
    rows = [(i, at) for i, at in rows if at]
    return np.array([values[at].max(axis=0) for _, at in rows]).reshape(len(rows), len(marks.words)).astype(np.float32), [i for i, _ in rows]


class Scorer:
    """A machine with the margins of words it has met, in bounded memory."""

    def __init__(self, machine: Machine, limit: int = 400_000):
        self.machine, self.limit, self.known = machine, limit, {}

    def features(self, texts: list[str]) -> np.ndarray:
        """Margins of each text's worst words, in falling order, and how many words lie above each step."""
        known = self.known
        if len(known) > self.limit:
            known.clear()
        sets = [words_of(t) for t in texts]
        new = list(set().union(*sets) - known.keys())
        for a in range(0, len(new), 4000):
            part = new[a : a + 4000]
            known.update(zip(part, self.machine.margins(part).tolist(), strict=True))
        out = np.full((len(texts), WORST + len(STEPS)), self.machine.bias)
        for row, words in zip(out, sets, strict=True):
            values = list(map(known.__getitem__, words))
            worst = heapq.nlargest(WORST, values)
            row[: len(worst)] = worst
            above = [v for v in values if v > STEPS[0]]
            row[WORST:] = [math.log1p(sum(v > step for v in above)) for step in STEPS]
        return out

    def score(self, texts: list[str]) -> list[float]:
        m = self.features(texts) @ self.machine.text_weights + self.machine.text_bias
        return (1 / (1 + np.exp(-SLOPE * np.clip(m, -50, 50)))).tolist()


def nystrom(marks: Landmarks) -> np.ndarray:
    """What whitens kernels with the landmarks: the inverse square root of their own kernel matrix, its negative part left out."""
    gram = marks.values(marks.words)
    values, vectors = np.linalg.eigh((gram + gram.T) / 2)
    keep = values > 1e-6
    return vectors[:, keep] / np.sqrt(values[keep])


def fit(landmarks: list[str], pooled: np.ndarray, bag: np.ndarray, clean: int) -> Machine:
    """A machine from sentences' kernels; ``bag`` numbers the toxic document of a sentence, -1 for sentences of the ``clean`` other ones."""
    marks = Landmarks(landmarks)
    whiten = nystrom(marks)
    x = np.vstack([pooled.astype(np.float32) @ whiten.astype(np.float32), np.zeros((1, whiten.shape[1]), np.float32)])  # the last: all sentences of clean documents like no landmark
    bag = np.append(bag, -1)
    of, inside = bag[bag >= 0], np.flatnonzero(bag >= 0)
    worth = pooled.max(axis=1)[inside] if len(inside) else np.zeros(0)
    chosen: np.ndarray | None = None
    weights, bias = np.zeros(x.shape[1]), -1.0
    for _ in range(TURNS):
        order = np.lexsort((-worth, of))
        best = inside[order[np.flatnonzero(np.diff(of[order], prepend=-1))]]
        pick = np.union1d(best, inside[worth > (0 if chosen is not None else NEAR)])
        if chosen is not None and np.array_equal(pick, chosen):
            break
        chosen = pick
        rows = np.concatenate([pick, np.flatnonzero(bag < 0)])
        y = np.where(bag[rows] >= 0, 1.0, -1.0)
        share = np.where(y > 0, 0.5 / max(1, len(pick)), 0.5 / max(1, len(rows) - len(pick) - 1 + clean))
        share[-1] *= clean
        weights, bias = _squared_hinge(x[rows], y, share)
        worth = x[inside] @ weights + bias
    return Machine(marks, whiten @ weights, bias)


def _squared_hinge(x: np.ndarray, y: np.ndarray, share: np.ndarray, ridge: float = 1e-4, steps: int = 30) -> tuple[np.ndarray, float]:
    """Newton's method on the regularised squared hinge loss."""
    x = np.hstack([x, np.ones((len(x), 1), x.dtype)])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-8
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        short = 1 - y * (x @ w)
        on = short > 0
        a = x[on] * share[on, None].astype(x.dtype)
        grad = penalty * w - a.T @ (y[on] * short[on])
        move = np.linalg.solve(np.diag(penalty) + a.T @ x[on], grad)
        w = w - move
        if np.abs(move).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def training_sample(docs: DataFrame, labels: DataFrame, per_class: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(toxic, half, text)`` of about ``per_class`` labelled documents of each class, one of each text.

    The draw is made on the labels alone; only the ids drawn, a bounded number, are
    sent to the scan of the texts.
    """
    marked = labels.where(F.col("toxic").isNotNull() & F.col(id_col).isNotNull()).groupBy(id_col).agg(F.max("toxic").cast("int").alias("toxic"))
    number = {r["toxic"]: r["n"] for r in marked.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    below = F.create_map(*[F.lit(x) for t in (0, 1) for x in (t, (per_class << 20) // max(1, number.get(t, 0)) + 1)])
    draw = F.pmod(F.xxhash64(F.col(id_col), F.lit("toxicity")), F.lit(1 << 20))
    drawn = marked.where(F.col("toxic").isin(0, 1) & (draw < F.element_at(below, F.col("toxic")))).select(id_col, "toxic")
    texts = docs.select(id_col, text_col).join(F.broadcast(drawn), id_col).select("toxic", F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return texts.dropDuplicates(["toxic", "text"]).withColumn("half", F.pmod(F.xxhash64("text"), F.lit(2)).cast("int")).select("toxic", "half", "text")


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, id_col: str = "doc_id", text_col: str = "text") -> Machine | None:
    """A machine learned from the labelled documents; None without documents of both labels or without any landmark."""
    sample = materialize(training_sample(small_batches(docs), labels, per_class, id_col, text_col), "toxicity-sample")

    def words(batches):
        drop_state()
        for batch in batches:
            for toxic, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = sorted(words_of(text))
                yield pa.RecordBatch.from_arrays([pa.array([toxic] * len(found), pa.int32()), pa.array(found, pa.string())], names=["toxic", "word"])

    first = sample.where("half = 0").select("toxic", "text")
    sizes = {r["toxic"]: r["n"] for r in first.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(sizes) < 2:
        return None
    seen = materialize(first.mapInArrow(words, "toxic int, word string").groupBy("word").agg(F.count_if(F.col("toxic") == 1).alias("bad"), F.count_if(F.col("toxic") == 0).alias("good")), "toxicity-words")
    lift = (F.col("bad") / sizes[1]) / ((F.col("good") + 0.5) / sizes[0])
    marked = (F.col("bad") >= LEAST_DOCS) & (lift >= LIFT) & (F.length("word") >= LEAST_LETTERS)
    ranked = seen.where(marked).select("word", (F.col("bad") * F.log(lift)).alias("worth")).orderBy(F.desc("worth"), "word").limit(CANDIDATES).collect()
    landmarks = _spread([r["word"][:WIDTH] for r in ranked])
    if not landmarks:
        return None

    def of_sentences(batches) -> Iterator[pa.RecordBatch]:
        drop_state()
        marks = Landmarks(landmarks)
        for batch in chunks(batches):
            values, text = pooled(marks, batch.column(1).to_pylist())
            text = np.array(text, np.int64)
            order = np.lexsort((-values.max(axis=1, initial=0), text))
            own = text[order]
            nearest = order[np.arange(len(own)) - np.searchsorted(own, own) < SENTENCES]
            at = pa.array(text[nearest])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(2).take(at), pa.array(map(bytes, values[nearest]), pa.binary())], names=["toxic", "doc", "kernels"])

    clean_docs = sizes[0]

    def learn(batches) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches, pa.schema([("toxic", pa.int32()), ("doc", pa.int64()), ("kernels", pa.binary())]))
        values = np.frombuffer(b"".join(table.column(2).to_pylist()), np.float32).reshape(-1, len(landmarks))
        _, bag = np.unique(table.column(1).to_numpy(), return_inverse=True)
        found = fit(landmarks, values, np.where(table.column(0).to_numpy() == 1, bag, -1), clean_docs)
        yield pa.RecordBatch.from_arrays([pa.array([found.weights.tobytes()], pa.binary()), pa.array([found.bias])], names=["weights", "bias"])

    rows = first.select("toxic", "text", F.xxhash64("text").alias("doc")).mapInArrow(of_sentences, "toxic int, doc long, kernels binary")
    # at most SENTENCES rows for each document of the bounded sample
    rows = rows.repartition(1).sortWithinPartitions("toxic", "doc", "kernels")
    found = rows.mapInArrow(learn, "weights binary, bias double").first()
    machine = Machine(Landmarks(landmarks), np.frombuffer(found["weights"]), found["bias"])

    def worst(batches) -> Iterator[pa.RecordBatch]:
        drop_state()
        scorer = Scorer(machine)
        for batch in batches:
            values = scorer.features([t or "" for t in batch.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(values.tolist(), pa.list_(pa.float64()))], names=["toxic", "worst"])

    rows = sample.where("half = 1").select("toxic", "text").mapInArrow(worst, "toxic int, worst array<double>").orderBy("toxic", "worst").collect()
    y = np.array([1.0 if r["toxic"] else -1.0 for r in rows])
    if len(set(y)) == 2:
        x = np.array([r["worst"] for r in rows])
        machine.text_weights, machine.text_bias = _squared_hinge(x, y, np.full(len(y), 1 / len(y)))
    return machine


def _spread(candidates: list[str], like: float = 0.75) -> list[str]:
    """Candidates in order of worth, without those that an earlier one nearly equals."""
    chosen: list[str] = []
    for word in candidates:
        if chosen and len(chosen) < LANDMARKS:
            if Landmarks(chosen).values([word]).max() >= like:
                continue
        if len(chosen) >= LANDMARKS:
            break
        chosen.append(word)
    return chosen


def score(docs: DataFrame, machine: Machine | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, ``score`` in 0..1 and ``predicted`` (1 from 0.5 on)."""
    sent = docs.sparkSession.sparkContext.broadcast(machine)  # of LANDMARKS words and their tables

    def kernel_of(texts: list[str]) -> list:
        if sent.value is None:
            return [[0.0] * len(texts), pa.array([0] * len(texts), pa.int32())]
        values = _scorer(sent.value).score(texts)
        return [values, pa.array([int(v >= 0.5) for v in values], pa.int32())]

    return map_texts(docs, "score double, predicted int", kernel_of, id_col, text_col)


def _scorer(machine: Machine) -> Scorer:
    """One scorer a Python worker and machine."""
    return worker_state(("scorer", machine.key), lambda: Scorer(machine))


def clean(docs: DataFrame, machine: Machine | None, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose text isn't predicted toxic, with all their columns and without a shuffle."""
    sent = docs.sparkSession.sparkContext.broadcast(machine)
    at = docs.columns.index(text_col)

    def run(batches):
        for batch in chunks(batches, text=at):
            if sent.value is not None:
                scores = _scorer(sent.value).score([t or "" for t in batch.column(at).to_pylist()])
                batch = batch.filter(pa.array([v < 0.5 for v in scores]))
            yield batch

    return spread(small_batches(docs)).mapInArrow(run, docs.schema)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    learn = fold_of(F.col("doc_id"), 5) != 0
    machine = train(docs.where(learn), load_table(spark, sf_dir, "labels").where(learn))
    return score(docs, machine).select("doc_id", (~learn).alias("held_out"), "score", "predicted")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op3_toxicity": op3_toxicity}
ORACLE_SQL: dict[str, str] = {}
