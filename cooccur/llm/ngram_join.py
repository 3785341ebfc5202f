"""Operator 8: exact n-gram Jaccard join by a size-aware heavy-light plan.

A document's set holds its distinct five-word shingles.  Documents with equal
sets are collapsed by a 128-bit fingerprint; links are sought between sets.

Light sets, up to a boundary size, enumerate subsets: for sizes s <= t a link
needs c = ceil(3 (s + t) / 7) shared shingles, so both sides list their subsets of
exactly c shingles, and sharing one is a link.  Heavy sets scan inverted lists:
shingles are ordered from rare to frequent, the same way everywhere, and two linked
sets share one of their first n - ceil(3 n / 4) + 1 shingles.  The boundary is the
size at which enumeration and scanning cost least in all, from the exact histogram
of set sizes and the mean length of a list.

Postings go to ranges of shingles as packed byte planes; a range is sorted in one
task, which drops shingles of one set and entries whose size and place fit no other
entry of their list.  The list of a very frequent shingle is dealt over several
tasks; subset lists are reduced before they are sent.

Lists are compared in passes.  In the first an entry proposes the smallest set of
its list that fits it and the one before it; a set tries the few partners that most
of its lists propose, and verified links are joined to components.  While rounds
find links, entries of long lists propose sets of the largest component of their
list.  In the last pass every pair of a list whose sets still lie in different components is
compared.  Sizes, the places of the shared shingle in both sets and the number of
first shingles that a pair shares leave few candidates; these are verified by the
exact size of the intersection.  A
group of thousands of near copies thus costs a few pairs a set, while no link that
would join two components is missed.

Frequencies are exact counts over all documents, made by merging sorted runs of
hashes; the list of frequent shingles that is broadcast has ``MOST_FREQUENT``
entries at most, by the choice of its threshold.  Any order gives the same
result; frequencies only keep the lists short.

Defined cases: a null or empty text, or one of white space, has no shingles,
links with nothing and is its own component; a document without an id has no
component and isn't compared; rows that repeat an id are one vertex, whatever their
texts; texts of any length are hashed a block at a time; an empty table gives an
empty result; other columns are not read.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cooccur.plans.scratch import discard, materialize
from cooccur.sources.tables import spread

from .common import chunks, documents, drop_state, small_batches, trim
from .components import components, forest
from .shingles import fingerprints, mix, shingles

#: Similarity of a link as a fraction, largest light size considered, least documents of a frequent shingle,
#: most frequent shingles that are broadcast, most ids of a broadcast filter.
OVER, UNDER, MOST_LIGHT, FREQUENT, MOST_FREQUENT, MOST_IDS = 3, 4, 16, 24, 4_000_000, 300_000
#: Partners that a set tries in a round, shared shingles that a proposal stands for, and share of all links that a round must find to be followed by another.
PARTNERS, SLACK, WORTH = 2, 4, 128
#: Entries of a list that takes part in rounds, at least (shorter ones cost few pairs an entry in the last pass), and sets it proposes.
LONG, HEADS = 8, 8
#: Hashes that a task sorts at a time, postings of a range, about, documents of a list that is dealt, and text bytes of a call.
RUN, RANGE, DEALT, PART = 500_000, 300_000, 500_000, 1 << 20
#: Sets that a task remembers, to list copies once.
MET = 200_000
#: Sides of a subset list: sets of the smaller and of the larger of two sizes, and all if the sizes are equal.
SMALLER, LARGER, EQUAL = -1, 0, -2


def needed(s: int, t: int) -> int:
    """Shared shingles that sets of s and t shingles need for a link."""
    return -(-OVER * (s + t) // (OVER + UNDER))


def _probe(n: Column | int):
    return n - -(-OVER * n // UNDER) + 1


def _shingled(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    drop_state()
    for batch in chunks(batches, limit=PART):
        texts = [t or "" for t in batch.column(1).to_pylist()]
        yield batch, *shingles(texts)
    trim()


def shingle_sets(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(id, n, k1, k2)``: size and fingerprint of each document's set."""

    def run(batches):
        for batch, hashes, at in _shingled(batches):
            k1, k2 = fingerprints(hashes, at)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(at)), pa.array(k1), pa.array(k2)], names=["id", "n", "k1", "k2"])

    kind = docs.schema[id_col].dataType.simpleString()
    return spread(docs.select(id_col, text_col)).mapInArrow(run, f"id {kind}, n long, k1 long, k2 long")


def frequencies(docs: DataFrame, total: int, id_col: str, text_col: str) -> tuple[np.ndarray, np.ndarray, float]:
    """Buckets of frequent shingles with their numbers of documents, and the mean length of a shingle's list.

    Tasks sort the leading bits of their hashes and send runs of (bucket, count) by
    range, as byte planes that compress well; a range is merged in one task, and the
    number of ranges follows the data.
    """
    bits = min(62, max(16, math.ceil(math.log2(max(2, total))) + 6))
    ranges = 1 << max(5, math.ceil(math.log2(max(1, total / RUN))))
    shift, drop = np.uint64(64 - bits), bits - int(math.log2(ranges))
    least = max(FREQUENT, -(-total // MOST_FREQUENT))

    def pack(held: list[np.ndarray]) -> pa.RecordBatch:
        values, n = np.unique(np.concatenate(held), return_counts=True)
        cut = np.searchsorted(values >> drop, np.arange(ranges + 1))
        rows = []
        for r, (a, b) in enumerate(itertools.pairwise(cut.tolist())):
            if b > a:
                steps = np.diff(values[a:b], prepend=0).astype("<u8").view(np.uint8).reshape(-1, 8)
                rows.append((r, b - a, steps.T.tobytes(), n[a:b].astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()))
        columns = list(zip(*rows, strict=True)) or [()] * 4
        kinds = [pa.int32(), pa.int32(), pa.binary(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["r", "n", "steps", "counts"])

    def count(batches):
        held, size = [], 0
        for _, hashes, _at in _shingled(batches):
            held.append((hashes >> shift).astype(np.int64))
            size += len(hashes)
            if size >= RUN:
                yield pack(held)
                held, size = [], 0
        if size:
            yield pack(held)

    def merge(table: pa.Table) -> pa.Table:
        values, counts = [], []
        for row in table.to_pylist():
            n = row["n"]
            steps = np.frombuffer(row["steps"], np.uint8).reshape(8, n).T.copy().view("<u8").ravel()
            values.append(np.cumsum(steps.astype(np.int64)))
            counts.append(np.frombuffer(row["counts"], np.uint8).reshape(4, n).T.copy().view("<u4").ravel())
        value, n = np.concatenate(values), np.concatenate(counts).astype(np.int64)
        order = np.argsort(value, kind="stable")
        value, n = value[order], n[order]
        first = np.flatnonzero(np.diff(value, prepend=-1))
        df = np.add.reduceat(n, first)
        often = df >= least
        bucket = np.append(value[first][often], -1)
        trim()
        return pa.table({"bucket": pa.array(bucket), "df": pa.array(np.append(df[often], 0)), "square": pa.array(np.append(np.zeros(often.sum()), (df.astype(float) ** 2).sum()))})

    packed = docs.select(id_col, text_col).mapInArrow(count, "r int, n int, steps binary, counts binary")
    table = materialize(packed.groupBy("r").applyInArrow(merge, "bucket long, df long, square double"), "shingle-frequency")
    squares = table.agg(F.sum("square")).first()[0] or 0.0
    often = table.where("bucket >= 0").select("bucket", "df").orderBy("bucket").toArrow()
    return often.column(0).to_numpy(), often.column(1).to_numpy(), squares / max(1, total)


def boundary(sizes: dict[int, int], mean_list: float) -> int:
    """The light size that costs least: subsets listed by light sets and list entries scanned by heavy ones."""

    def listed(n: int, light: int) -> int:
        return sum(math.comb(n, needed(min(n, m), max(n, m))) for m in range(-(-OVER * n // UNDER), min(light, UNDER * n // OVER) + 1) if m > 0)

    def cost(light: int) -> float:
        small = sum(k * listed(n, light) for n, k in sizes.items() if 0 < n <= light)
        return small + sum(k * _probe(n) * mean_list for n, k in sizes.items() if n > light)

    return min(range(1, MOST_LIGHT + 1), key=lambda b: (cost(b), b))


def subset_keys(hashes: np.ndarray, light: int) -> list[tuple[int, int]]:
    """Keys of the subsets that a light set lists, each with the side of the list that the set is on."""
    n, mixed, out = len(hashes), mix(hashes), []
    for m in range(-(-OVER * n // UNDER), min(light, UNDER * n // OVER) + 1):
        s, t = min(n, m), max(n, m)
        places = np.array(list(itertools.combinations(range(n), needed(s, t))))
        keys = mix(mixed[places].sum(axis=1, dtype=np.uint64) + np.uint64(s * 4096 + t))
        side = EQUAL if s == t else SMALLER if n == s else LARGER
        out += [(k, side) for k in keys.view(np.int64).tolist()]
    return out


def subset_links(h: np.ndarray, v: np.ndarray, side: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of subset lists in order of (h, side): the entries to keep, and links (a, b) that join what lists join.

    Every smaller set of a list links with every larger one, and sets of equal
    sizes with each other, so a list of both sides, or of equal sizes, is one
    component; a list of one side joins nothing.  Larger sets that share a list
    needn't link with each other, and a smaller one may be in another task: one entry
    of each side stays for every component that the links make.
    """
    if not len(h):
        return np.zeros(0, np.int64), v, v
    new = np.concatenate([[True], h[1:] != h[:-1]])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(h)) - 1
    joins = (side[first] == EQUAL) | (side[first] != side[last])
    of = np.cumsum(new) - 1
    head = v[first[of]]
    use = joins[of] & (head != v)
    a, b = forest(v[use], head[use]) if use.any() else (v[:0], v[:0])
    root = v
    if len(a):
        at = np.minimum(np.searchsorted(a, v), len(a) - 1)
        root = np.where(a[at] == v, b[at], v)
    part = np.cumsum(new | np.concatenate([[True], side[1:] != side[:-1]]))
    order = np.lexsort((root, part))
    own = np.concatenate([[True], (part[order[1:]] != part[order[:-1]]) | (root[order[1:]] != root[order[:-1]])])
    return np.sort(order[own]), a, b


# packed postings: byte planes of the steps between ascending hashes, of sets, sizes and places

_PACKED = "r long, n int, h binary, v binary, size binary, place binary"
_LIST = "h long, v long, size int, place int, able boolean, u long, u_size int, w long, w_size int"


def _planes(values: np.ndarray) -> bytes:
    return values.view(np.uint8).reshape(len(values), -1).T.tobytes()


def _values(data: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(data, np.uint8).reshape(np.dtype(kind).itemsize, -1).T.copy().view(kind).ravel()


class Packer:
    """Postings of a task, sorted and cut by range when a run of them is full."""

    def __init__(self, ranges: int, run: int):
        self.shift = np.uint64(64 - int(math.log2(ranges)))
        self.ranges, self.run, self.held, self.size = ranges, run, [], 0

    def add(self, h: np.ndarray, v: int, size, place, dealt: int = 0) -> None:
        """Postings of one set; ``dealt`` numbers the part of a list that is dealt over tasks, from 1."""
        n = len(h)
        self.held.append((h.view(np.uint64), np.full(n, v), np.broadcast_to(np.asarray(size, np.int32), n), np.broadcast_to(np.asarray(place, np.int32), n), np.full(n, dealt, np.int32)))
        self.size += n

    def full(self) -> bool:
        return self.size >= self.run

    def flush(self) -> Iterator[pa.RecordBatch]:
        if not self.size:
            return
        h, v, size, place, dealt = (np.concatenate(c) for c in zip(*self.held, strict=True))
        self.held, self.size = [], 0
        light = size <= 0
        rows = []
        if light.any():
            order = np.flatnonzero(light)
            order = order[np.lexsort((size[order], h[order]))]
            kept, a, b = subset_links(h[order], v[order], size[order])
            if len(a):  # links of this task's light sets pass through any range
                rows.append((-1 - int(a[0] & 0xFFFF), len(a), b"", _planes(a), _planes(np.zeros(len(a), np.int32)), _planes(b)))
            light[order[kept]] = False
        order = np.flatnonzero(~light)
        order = order[np.argsort(h[order], kind="stable")]
        for part in np.unique(dealt[order]).tolist():
            own = order[dealt[order] == part]
            x, y, s, p = h[own], v[own], size[own], place[own]
            at = (x >> self.shift).astype(np.int64) if self.ranges > 1 else np.zeros(len(x), np.int64)
            cut = np.searchsorted(at, np.arange(self.ranges + 1))
            for r, (i, j) in enumerate(itertools.pairwise(cut.tolist())):
                if j > i:
                    steps = np.diff(x[i:j], prepend=np.uint64(0))
                    rows.append((r + part * self.ranges, j - i, _planes(steps), _planes(y[i:j]), _planes(s[i:j]), _planes(p[i:j])))
        columns = zip(*rows, strict=True)
        kinds = [pa.int64(), pa.int32(), *[pa.binary()] * 4]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["r", "n", "h", "v", "size", "place"])


def postings(docs: DataFrame, frequent, light: int, ranges: int, run: int, id_col: str, text_col: str) -> DataFrame:
    """Packed ``(h, v, size, place)`` of every set's first shingles, and the subsets of light sets with their side as size.

    ``v`` is the first fingerprint.  Copies within a task are left out.  Links
    between light sets that the task itself finds have negative ranges.
    """

    def read(batches):
        values, df, shift = frequent.value
        met: set[int] = set()
        packer = Packer(ranges, run)
        for batch, hashes, at in _shingled(batches):
            k1, _ = fingerprints(hashes, at)
            absent = batch.column(0).is_null().to_pylist()
            rank = np.zeros(len(hashes), np.int64)
            if len(values):
                bucket = (hashes >> shift).astype(np.int64)
                place = np.minimum(np.searchsorted(values, bucket), len(values) - 1)
                rank = np.where(values[place] == bucket, df[place], 0)
            for i, key in enumerate(k1.tolist()):
                a, b = int(at[i]), int(at[i + 1])
                n = b - a
                if not n or absent[i] or key in met:
                    continue
                if len(met) >= MET:
                    met.clear()
                met.add(key)
                own = hashes[a:b]
                if n <= light:
                    keys = subset_keys(own, light)
                    packer.add(np.array([k for k, _ in keys], np.int64), key, [side for _, side in keys], 0)
                if n * UNDER >= OVER * (light + 1):
                    length = _probe(n)
                    r = rank[a:b]
                    if not r.any():
                        packer.add(own[:length], key, n, np.arange(length))
                        continue
                    first = np.argsort(r, kind="stable")[:length]
                    often = r[first] >= DEALT
                    packer.add(own[first[~often]], key, n, np.flatnonzero(~often))
                    for j in np.flatnonzero(often).tolist():
                        parts = -(-int(r[first[j]]) // DEALT)
                        packer.add(own[first[j : j + 1]], key, n, j, 1 + key % parts)
            if packer.full():
                yield from packer.flush()
        yield from packer.flush()

    return spread(docs.select(id_col, text_col)).mapInArrow(read, _PACKED)


def _reach(size: np.ndarray, place: np.ndarray) -> np.ndarray:
    """Largest set that an entry's set can link with if their first shared shingle is at this place."""
    return ((OVER + UNDER) * (size - place) - OVER * size) // OVER


def _others(h: np.ndarray, size: np.ndarray, reach: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of entries in order of (h, size): the first entry of the list whose size is near enough, and the number of those up to ``reach``, itself left out."""
    number = np.cumsum(np.concatenate([[False], h[1:] != h[:-1]])[: len(h)])
    at = (number << 32) + size
    low = np.searchsorted(at, (number << 32) + -(-OVER * size // UNDER))
    high = np.searchsorted(at, (number << 32) + np.maximum(reach, 0), "right")
    return low, high - low - (size <= reach)


def sift(h: np.ndarray, v: np.ndarray, size: np.ndarray, place: np.ndarray, whole: bool) -> list[np.ndarray]:
    """Entries of lists of several sets, in order of (h, size, v): h, v, size, place, able, and two proposals (set, size).

    ``able`` tells entries that can be the first that their set shares with another
    one of the list.  If the lists are ``whole``, entries without any other of near
    enough size go.  Proposals are 0 with size 0 where there is none.
    """
    order = np.argsort(h, kind="stable")
    if whole and len(h):
        same = h[order[1:]] == h[order[:-1]]
        order = order[np.concatenate([[False], same]) | np.concatenate([same, [False]])]
    h, v, size, place = h[order], v[order], size[order].astype(np.int64), place[order].astype(np.int64)
    order = np.lexsort((v, size, h))
    h, v, size, place = h[order], v[order], size[order], place[order]
    if len(h):  # copies listed by several tasks
        keep = np.concatenate([[True], (h[1:] != h[:-1]) | (v[1:] != v[:-1])])
        h, v, size, place = h[keep], v[keep], size[keep], place[keep]
    if whole:
        keep = _others(h, size, UNDER * size // OVER)[1] > 0
        h, v, size, place = h[keep], v[keep], size[keep], place[keep]
    reach = _reach(size, place)
    low, others = _others(h, size, reach)
    able = (others > 0) | (not whole)
    out = [h.view(np.int64), v, size, place, able]
    for other in (np.minimum(low, max(len(h) - 1, 0)), np.maximum(np.arange(len(h)) - 1, 0)):
        fits = (h[other] == h) & (v[other] != v) & (size[other] <= reach) & (size <= reach[other]) & (size[other] * UNDER >= size * OVER)
        out += [np.where(fits, v[other], 0), np.where(fits, size[other], 0)]
    return out


def _sifted(table: pa.Table, ranges: int) -> pa.Table:
    """The lists of a range as rows of ``_LIST``; links (v, u) that light sets give have size 0."""
    rows = table.to_pylist()
    parts: list[list[np.ndarray]] = []
    joined: list[tuple[np.ndarray, np.ndarray]] = []
    if rows[0]["r"] < 0:
        joined += [(_values(r["v"], "<i8"), _values(r["place"], "<i8")) for r in rows]
    else:
        held = [(np.cumsum(_values(r["h"], "<u8"), dtype=np.uint64), _values(r["v"], "<i8"), _values(r["size"], "<i4"), _values(r["place"], "<i4")) for r in rows]
        h, v, size, place = (np.concatenate(c) for c in zip(*held, strict=True))
        light = np.flatnonzero(size <= 0)
        light = light[np.lexsort((size[light], h[light]))]
        joined.append(subset_links(h[light], v[light], size[light])[1:])
        heavy = size > 0
        parts.append(sift(h[heavy], v[heavy], size[heavy], place[heavy], rows[0]["r"] < ranges))
    a, b = forest(*(np.concatenate(c) for c in zip(*joined, strict=True)))
    none = np.zeros(len(a), np.int64)
    parts.append([none, a, none, none, none.astype(bool), b, none, none, none])
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_()] + [pa.int64(), pa.int32()] * 2
    names = [c.split()[0] for c in _LIST.split(", ")]
    return pa.table({n: pa.array(np.concatenate(c), k) for n, k, c in zip(names, kinds, zip(*parts, strict=True), strict=True)})


def _likely(pairs: DataFrame, partners: int, fits: bool = False) -> DataFrame:
    """The partners of each set that most proposals ``(v, size, u, u_size)``, one row a list, name, as pairs (p, q).

    With ``fits`` those that ``SLACK`` times as many shared lists wouldn't make a
    link are left out: two sets share more lists than those of their proposals.
    """
    pair = pairs.select("v", "u", F.greatest("size", "u_size").alias("most"), F.least("size", "u_size").alias("least"))
    pair = pair.groupBy("v", "u").agg((F.count(F.lit(1)) * SLACK).alias("k"), F.max("most").alias("most"), F.min("least").alias("least")).where(_fits() if fits else F.lit(True))
    best = F.row_number().over(Window.partitionBy("v").orderBy(F.desc("k"), "u"))
    pair = pair.withColumn("best", best).where(F.col("best") <= partners)
    return pair.select(F.least("u", "v").alias("p"), F.greatest("u", "v").alias("q")).distinct()


def _few(ids: DataFrame) -> DataFrame:
    """Marked for broadcast if its rows are few; ``ids`` is a stored table."""
    return F.broadcast(ids) if ids.count() <= MOST_IDS else ids


def _still_likely(pairs: DataFrame, lists: DataFrame) -> DataFrame:
    """Those of the stored distinct pairs (p, q) that share enough of their first shingles, counted from the lists alone.

    Sets that share k of their first shingles share at most k more than what the
    rest of the one with the longer rest holds, because both are in one order.
    """
    ends = materialize(pairs.select(F.col("p").alias("v")).union(pairs.select("q")).distinct(), "join-ends")
    firsts = lists.where("size > 0").join(_few(ends), "v", "left_semi").groupBy("v").agg(F.max("size").alias("size"), F.collect_set("h").alias("first"))
    firsts = materialize(firsts, "join-firsts")
    for end in ("p", "q"):
        pairs = pairs.join(firsts.select(F.col("v").alias(end), F.col("size").alias(f"{end}_size"), F.col("first").alias(f"{end}_first")), end)
    pairs = pairs.select("p", "q", F.size(F.array_intersect("p_first", "q_first")).alias("k"), F.greatest("p_size", "q_size").alias("most"), F.least("p_size", "q_size").alias("least"))
    return pairs.where(_fits()).select("p", "q")


def _fits() -> Column:
    """Whether sets of ``least`` and ``most`` shingles that share ``k`` of their first ones can be a link."""
    rest = F.expr(f"(most * {OVER} + {UNDER - 1}) div {UNDER} - 1")
    return (F.col("least") * UNDER >= F.col("most") * OVER) & ((F.col("k") + rest) * (OVER + UNDER) >= (F.col("most") + F.col("least")) * OVER)


def verified(pairs: DataFrame, groups: DataFrame, docs: DataFrame, again: bool, id_col: str, text_col: str) -> DataFrame:
    """Of candidate pairs (p, q) of first fingerprints, the links (a, b) between representatives, by exact intersection; a stored table.

    ``again`` tells that rows repeat an id.
    """
    pick = groups.select(F.col("k1").alias("p"), F.col("rep").alias("a"), "k2", F.col("n").alias("n_a"))
    other = groups.select(F.col("k1").alias("q"), F.col("rep").alias("b"), F.col("k2").alias("k2_b"), F.col("n").alias("n_b"))
    pairs = pairs.join(pick, "p").join(other, "q").where((F.least("n_a", "n_b") * UNDER >= F.greatest("n_a", "n_b") * OVER) & ((F.col("p") != F.col("q")) | (F.col("k2") != F.col("k2_b"))))
    pairs = materialize(pairs.select("p", "q", "a", "b", "k2", "k2_b", "n_a", "n_b"), "join-pairs")
    ids = materialize(pairs.select(F.col("a").alias(id_col)).union(pairs.select("b")).distinct(), "join-ids")
    wanted = ids.count()

    def run(batches):
        for batch, hashes, at in _shingled(batches):
            k1, k2 = fingerprints(hashes, at)
            lists = pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(hashes.view(np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(k1), pa.array(k2), lists], names=["id", "k1", "k2", "s"])

    kind = docs.schema[id_col].dataType.simpleString()
    chosen = docs.select(id_col, text_col).join(F.broadcast(ids) if wanted <= MOST_IDS else ids, id_col, "left_semi")
    sets = materialize(chosen.mapInArrow(run, f"id {kind}, k1 long, k2 long, s array<long>"), "join-sets")
    held = sets.dropDuplicates(["id", "k1", "k2"]) if again else sets
    left = held.select(F.col("id").alias("a"), F.col("k1").alias("p"), "k2", F.col("s").alias("s_a"))
    right = held.select(F.col("id").alias("b"), F.col("k1").alias("q"), F.col("k2").alias("k2_b"), F.col("s").alias("s_b"))
    both = pairs.join(left, ["a", "p", "k2"]).join(right, ["b", "q", "k2_b"])
    shared = F.size(F.array_intersect("s_a", "s_b")).cast("long")
    links = materialize(both.where(shared * (OVER + UNDER) >= (F.col("n_a") + F.col("n_b")) * OVER).select("a", "b", "p", "q"), "join-links")
    discard(pairs, ids, sets)
    return links


def _open(entries: DataFrame, links: DataFrame, groups: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Lists among ``entries(h, v, size, place)`` that span components, with those and the lists' lengths, stored; and the components."""
    roots = components(links).select(F.col("v").alias("rep"), "root")
    # a set outside any link is a component of its own, named by itself
    members = materialize(groups.join(roots, "rep").select(F.col("k1").alias("v"), F.xxhash64("root").alias("c")), "join-members")
    found = entries.select("h", "v", "size", "place").join(_few(members), "v", "left").select("h", "v", "size", "place", F.coalesce("c", "v").alias("c"))
    spans = found.groupBy("h").agg(F.min("c").alias("low"), F.max("c").alias("high"), F.count(F.lit(1)).alias("n")).where("low <> high").select("h", "n")
    spans = materialize(spans, "join-spans")
    found = materialize(found.join(_few(spans), "h"), "join-open")
    discard(members, spans)
    return found, roots


def _proposed(open_lists: DataFrame, turn: int) -> DataFrame:
    """Proposals of the entries of open lists: ``HEADS`` sets drawn from the list's largest component, others in each turn."""
    drawn = [F.max(F.struct(F.xxhash64("v", F.lit(turn), F.lit(k)).alias("draw"), "v", "size")) for k in range(HEADS)]
    parts = open_lists.groupBy("h", "c").agg(F.count(F.lit(1)).alias("m"), F.array(*drawn).alias("drawn"))
    heads = parts.groupBy("h").agg(F.max_by(F.struct("c", "drawn"), F.struct("m", "c")).alias("best"))
    both = open_lists.join(heads, "h").where("c <> best.c")
    both = both.select("v", "size", F.explode(F.array_distinct(F.transform("best.drawn", lambda d: F.struct(d["v"].alias("v"), d["size"].alias("size"))))).alias("o"))
    return both.select("v", "size", F.col("o.v").alias("u"), F.col("o.size").alias("u_size"))


def _same_id(sets: DataFrame, groups: DataFrame) -> DataFrame:
    """Links (a, b) between the representatives of different sets that rows of one id hold."""
    own = sets.where("n > 0 AND id IS NOT NULL").select("id", "k1", "k2")
    again = own.groupBy("id").agg(F.min("k1").alias("low"), F.max("k1").alias("high"), F.min("k2").alias("low2"), F.max("k2").alias("high2")).where("low <> high OR low2 <> high2")
    again = materialize(again.select("id"), "join-again")
    held = own.join(_few(again), "id", "left_semi").distinct().join(groups.select("k1", "k2", "rep"), ["k1", "k2"])
    return materialize(held.select(F.col("id").cast("long").alias("a"), F.col("rep").alias("b")), "join-same-id")


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, ``n_shingles`` and ``component_id``, the smallest id reachable by links."""
    spark = small_batches(docs).sparkSession
    sets = materialize(shingle_sets(docs, id_col, text_col), "join-documents")
    groups = materialize(
        sets.where("n > 0 AND id IS NOT NULL").groupBy("k1", "k2").agg(F.first("n").alias("n"), F.min("id").cast("long").alias("rep"), F.count(F.lit(1)).alias("copies")), "join-groups"
    )
    facts = groups.agg(F.coalesce(F.sum(F.col("n") * F.col("copies")), F.lit(0)).alias("total"), F.coalesce(F.sum("n"), F.lit(0)).alias("different")).first()
    sizes = {r["n"]: r["k"] for r in groups.where(F.col("n") <= 2 * MOST_LIGHT).groupBy("n").agg(F.count(F.lit(1)).alias("k")).collect()}
    values, df, mean_list = frequencies(docs, facts["total"], id_col, text_col)
    light = boundary(sizes, mean_list)
    bits = min(62, max(16, math.ceil(math.log2(max(2, facts["total"]))) + 6))
    frequent = spark.sparkContext.broadcast((values, df, np.uint64(64 - bits)))
    ranges = 1 << max(4, math.ceil(math.log2(max(1, facts["different"] / UNDER / RANGE))))
    run = min(max(RUN, 64 * ranges), 8 * RUN)
    packed = postings(docs, frequent, light, ranges, run, id_col, text_col)
    lists = materialize(packed.groupBy("r").applyInArrow(lambda table: _sifted(table, ranges), _LIST), "join-lists")

    # links of light sets and of repeated ids
    sure = lists.where("size = 0").select(F.col("v").alias("p"), F.col("u").alias("q"))
    for end, rep in (("p", "a"), ("q", "b")):
        sure = sure.join(groups.select(F.col("k1").alias(end), F.col("rep").alias(rep)), end)
    links = materialize(sure.select("a", "b").union(_same_id(sets, groups)), "join-sure")
    again = bool(sets.where("id IS NOT NULL").groupBy("id").agg(F.count(F.lit(1)).alias("rows")).where("rows > 1").limit(1).count())

    # first pass: the proposals made while sifting
    told = lists.where("size > 0 AND (u_size > 0 OR w_size > 0)")
    told = told.select("v", "size", F.explode(F.array_distinct(F.array(F.struct(F.col("u"), F.col("u_size")), F.struct(F.col("w").alias("u"), F.col("w_size").alias("u_size"))))).alias("o"))
    told = told.where("o.u_size > 0").select("v", "size", "o.u", "o.u_size")
    tried = materialize(_likely(told, PARTNERS, True), "join-tried")
    first = verified(_still_likely(tried, lists), groups, docs, again, id_col, text_col)
    links = links.union(first.select("a", "b"))
    open_lists, roots = _open(lists.where("able"), links, groups)

    # further leaders of long lists, while rounds find links
    long_lists, fresh, many, partners = open_lists.where(F.col("n") >= LONG), first.count(), 0, 2 * PARTNERS
    while fresh and many <= WORTH * fresh:
        many += fresh
        before = tried.select(F.col("p").alias("v"), F.col("q").alias("u")).union(tried.select("q", "p"))
        partners *= 2
        pairs = materialize(_likely(_proposed(long_lists, many).join(before, ["v", "u"], "left_anti"), partners), "join-tried")
        found = verified(_still_likely(pairs, lists), groups, docs, again, id_col, text_col)
        fresh = found.count()
        tried, links = tried.union(pairs), links.union(found.select("a", "b"))
        if fresh:
            long_lists, roots = _open(long_lists, links, groups)
    if many:
        closed = open_lists
        open_lists, roots = _open(open_lists, links, groups)
        discard(closed)

    # last pass: every pair of a list that lies in two components
    other = open_lists.select("h", *[F.col(k).alias(f"u_{k}") for k in ("v", "size", "place", "c")])
    fits = (
        (F.col("c") != F.col("u_c"))
        & ((F.col("size") < F.col("u_size")) | ((F.col("size") == F.col("u_size")) & (F.col("v") < F.col("u_v"))))
        & (F.col("size") * UNDER >= F.col("u_size") * OVER)
        & (F.least(F.col("size") - F.col("place"), F.col("u_size") - F.col("u_place")) * (OVER + UNDER) >= (F.col("size") + F.col("u_size")) * OVER)
    )
    rest = open_lists.join(other, "h").where(fits).select(F.least("v", "u_v").alias("p"), F.greatest("v", "u_v").alias("q")).distinct()
    rest = _still_likely(materialize(rest.join(tried, ["p", "q"], "left_anti"), "join-rest"), lists)
    more = verified(rest, groups, docs, again, id_col, text_col)
    if more.limit(1).count():
        roots = components(links.union(more.select("a", "b"))).select(F.col("v").alias("rep"), "root")
    known = materialize(groups.join(roots, "rep", "left").select("k1", "k2", F.coalesce("root", "rep").alias("component_id")), "join-result")
    discard(lists, open_lists)
    out = sets.join(known, ["k1", "k2"], "left")
    return out.select(
        F.col("id").alias(id_col), F.col("n").alias("n_shingles"),
        F.when(F.col("n") > 0, F.when(F.col("id").isNotNull(), F.col("component_id"))).otherwise(F.col("id").cast("long")).alias("component_id"),
    )


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` with one document of each component, that of the smallest id; texts aren't shuffled for it.

    Of rows that repeat an id, the one with the first text stays; rows without an id all stay.
    """
    found = materialize(near_copies(docs, id_col, text_col), "join-found")
    gone = materialize(found.where(F.col(id_col) != F.col("component_id")).select(id_col).distinct(), "join-gone")
    again = materialize(found.where(F.col(id_col).isNotNull()).groupBy(id_col).agg(F.count(F.lit(1)).alias("rows")).where("rows > 1").select(id_col), "join-again")
    few = lambda ids: F.broadcast(ids) if ids.count() <= MOST_IDS else ids
    kept = docs.join(few(gone), id_col, "left_anti").select(*docs.columns)
    if again.limit(1).count():
        twice = kept.join(few(again), id_col, "left_semi").select(F.col(id_col).alias("own_id"), F.struct(*docs.columns).alias("row"))
        first = twice.groupBy("own_id").agg(F.min_by("row", F.coalesce(F.col(f"row.{text_col}"), F.lit(""))).alias("row")).select("row.*")
        kept = kept.join(few(again), id_col, "left_anti").select(*docs.columns).unionByName(first)
    return kept


def op8_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_copies(documents(spark, sf_dir))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op8_ngram_join": op8_ngram_join}
ORACLE_SQL: dict[str, str] = {}
