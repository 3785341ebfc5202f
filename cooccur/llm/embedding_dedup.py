"""Operator 2: near-duplicate embeddings by navigable small-world graphs, one a shard.

Equal vectors of a label are collapsed first, with their number.  The vectors of
a label are dealt by hash over shards of bounded size; each shard gets a
hierarchical graph, which every vector of the label searches: its own shard's
where the graph is built, the others' in a second stage over pairs of shards.
What a search finds is verified by cosine in double precision, found links are
joined to groups within the pair of shards, and all pairs of a group are then
verified, so a vector's number of links is symmetric and doesn't end at the beam.
After the search an audit compares every vector with all of the shard, ``AUDIT``
at a time, and joins the groups of each link that the search missed, so no link is
lost to the beam or to the graph.  Components join the groups.

Only per-vector counts and spanning links leave a task, never all pairs.  Asking every
shard costs a search for each vector and shard of its label; the audit's block products
are as many, so it changes the constant and not the growth.

Defined cases: a vector that is null, all zeros, or holds a null or non-finite
component, and one with a null label or a null id, has no links and is its own
component; vectors of different lengths don't link; equal vectors link, and each
counts; rows that repeat an id are one vertex, whatever their vectors, with the links
of all of them; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cooccur.plans.scratch import materialize
from cooccur.sources.tables import load_table

from .components import components, forest
from .hnsw import Graph

#: Least cosine of a link; vectors and bytes of a shard, at most; beam; vectors audited at a time.
COSINE, SHARD, SHARD_BYTES, BEAM, AUDIT = 0.93, 8192, 32 << 20, 32, 256
_SHARDS = "dim int, shard int, n int, ids binary, copies binary, vectors binary, graph binary, counts binary, roots binary"


def unit(vectors: np.ndarray) -> np.ndarray:
    x = vectors.astype(np.float64)
    return x / np.sqrt(np.einsum("nd,nd->n", x, x))[:, None]


def _verified(x: np.ndarray, y: np.ndarray, i: np.ndarray, j: np.ndarray, least: float) -> np.ndarray:
    out = np.zeros(len(i), bool)
    for a in range(0, len(i), 200_000):
        p, q = i[a : a + 200_000], j[a : a + 200_000]
        out[a : a + 200_000] = np.einsum("nd,nd->n", x[p], y[q]) >= least
    return out


def _grouped(a: np.ndarray, b: np.ndarray, size: int) -> np.ndarray:
    """For each of ``size`` vertices the root of its group; its own number if it has no link."""
    vertex, root = forest(a, b)
    group = np.arange(size)
    group[vertex] = root
    return group


def search_links(queries: np.ndarray, graph: Graph, target: np.ndarray, least: float, same: bool, beam: int = BEAM) -> tuple[np.ndarray, np.ndarray]:
    """Groups of linked vectors by search: for each query and each target the number of its group, -1 for none.

    With ``same`` the queries are the targets.  The audit sees every query.
    """
    n, m = len(queries), len(target)
    size, shift = (n, 0) if same else (n + m, n)
    ids, sims = graph.search(queries, beam)
    i, at = np.nonzero((ids >= 0) & (sims >= least - 1e-3))
    j = ids[i, at]
    ok = _verified(queries, target, i, j, least)
    a, b = [i[ok]], [j[ok] + shift]
    group = _grouped(a[0], b[0], size)
    for s in range(0, n, AUDIT):
        rows, cols = np.nonzero((queries[s : s + AUDIT] @ target.T >= least) & (group[s : min(s + AUDIT, n), None] != group[None, shift : shift + m]))
        if len(rows):
            vertex, root = forest(rows + s, cols + shift)
            a.append(vertex)
            b.append(root)
    if len(a) > 1:
        group = _grouped(np.concatenate(a), np.concatenate(b), size)
    members = np.bincount(group, minlength=size)
    group = np.where(members[group] > 1, group, -1)
    return group[:n], group if same else group[n:]


def count_links(x: np.ndarray, y: np.ndarray, left: np.ndarray, right: np.ndarray, weight: np.ndarray, least: float) -> np.ndarray:
    """For each row of ``x`` the weight of the rows of ``y`` in its group at the least cosine, in double precision."""
    out = np.zeros(len(x), np.int64)
    order = np.argsort(right, kind="stable")
    groups = right[order]
    for g in np.unique(left[left >= 0]):
        rows = np.flatnonzero(left == g)
        cols = order[np.searchsorted(groups, g) : np.searchsorted(groups, g, "right")]
        for a in range(0, len(rows), 1024):
            out[rows[a : a + 1024]] = (x[rows[a : a + 1024]] @ y[cols].T >= least) @ weight[cols]
    return out


def _shard(ids: np.ndarray, copies: np.ndarray, vectors: np.ndarray, least: float, beam: int) -> list[bytes]:
    """Graph of a shard, and link counts and group roots within it."""
    order = np.argsort(ids, kind="stable")
    ids, copies, vectors = ids[order], copies[order], vectors[order]
    x = unit(vectors)
    graph = Graph(x)
    group, _ = search_links(x, graph, x, least, True, beam)
    counts = count_links(x, x, group, group, copies, least)
    own = np.where(group >= 0, 0, copies)  # a vector outside any group still links with its copies
    counts = np.where(group >= 0, counts, own) - 1
    roots = ids[np.where(group >= 0, group, np.arange(len(ids)))]
    return [a.tobytes() for a in (ids, copies, vectors.astype(np.float64))] + [graph.dump(), counts.astype(np.int64).tobytes(), roots.tobytes()]


def _load(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    ids, copies, roots = (np.frombuffer(row[k], np.int64) for k in ("ids", "copies", "roots"))
    return ids, copies, roots, unit(np.frombuffer(row["vectors"], np.float64).reshape(len(ids), -1))


def shards(groups: DataFrame, least: float, shard: int, beam: int) -> DataFrame:
    """One row a shard of ``groups(label, dim, rep, copies, embedding)``."""
    sizes = materialize(groups.groupBy("label", "dim").agg(F.count(F.lit(1)).alias("n")), "vector-labels")
    most = F.least(F.lit(shard), F.greatest(F.lit(1), F.floor(F.lit(SHARD_BYTES) / (F.col("dim") * 8))))
    dealt = groups.join(sizes, ["label", "dim"]).withColumn("shard", F.pmod(F.xxhash64("rep", F.lit("shard")), F.ceil(F.col("n") / most)).cast("int"))
    kind = groups.schema["label"].dataType.simpleString()

    def build(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        vectors = np.asarray(table.column("embedding").combine_chunks().flatten(), np.float64).reshape(table.num_rows, -1)
        ids, copies = (table.column(c).to_numpy().astype(np.int64) for c in ("rep", "copies"))
        parts = _shard(ids, copies, vectors, least, beam)
        head = {c: table.column(c).slice(0, 1).combine_chunks() for c in ("label", "dim", "shard")}
        body = dict(zip(("ids", "copies", "vectors", "graph", "counts", "roots"), parts, strict=True))
        arrays = head | {"n": pa.array([len(ids)], pa.int32())} | {k: pa.array([v], pa.binary()) for k, v in body.items()}
        return pa.table(arrays)

    columns = dealt.select("label", "dim", "shard", "rep", "copies", "embedding")
    return columns.groupBy("label", "dim", "shard").applyInArrow(build, f"label {kind}, {_SHARDS}")


def _own(table: DataFrame) -> DataFrame:
    def run(batches) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                parts = [np.frombuffer(batch.column(c)[i].as_py(), np.int64) for c in range(3)]
                yield pa.RecordBatch.from_arrays([pa.array(p) for p in parts], names=["v", "links", "root"])

    return table.select("ids", "counts", "roots").mapInArrow(run, "v long, links long, root long")


def _across(table: DataFrame, least: float, beam: int) -> DataFrame:
    """Links between the shards of a label, from every pair of them; a task holds one pair at a time."""
    number = materialize(table.groupBy("label", "dim").agg(F.count(F.lit(1)).cast("int").alias("k")).where("k > 1"), "vector-shards")
    shard_no = F.dense_rank().over(Window.partitionBy("label", "dim").orderBy("shard")) - 1
    rows = table.join(number, ["label", "dim"]).withColumn("no", shard_no)
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("k") - 1))).where("other <> no")
    rows = rows.select("label", "dim", F.least("no", "other").alias("p"), F.greatest("no", "other").alias("q"), "no", "ids", "copies", "vectors", "graph", "roots")

    def pair(t: pa.Table) -> pa.Table:
        one, two = sorted(t.to_pylist(), key=lambda r: r["no"])
        ids, copies, roots, x = _load(one)
        ids2, copies2, roots2, y = _load(two)
        left, right = search_links(x, Graph.load(y, two["graph"]), y, least, False, beam)
        forth, back = count_links(x, y, left, right, copies2, least), count_links(y, x, right, left, copies, least)
        group = np.concatenate([left, right])
        every, roots = np.concatenate([ids, ids2]), np.concatenate([roots, roots2])
        counts = np.concatenate([forth, back])
        keep = np.flatnonzero(group >= 0)
        _, place = np.unique(group[keep], return_inverse=True)
        least_root = np.full(place.max(initial=-1) + 1, np.iinfo(np.int64).max)
        np.minimum.at(least_root, place, roots[keep])
        joined = least_root[place]
        return pa.table({"v": pa.array(every[keep]), "links": pa.array(counts[keep]), "root": pa.array(joined)})

    return rows.groupBy("label", "dim", "p", "q").applyInArrow(pair, "v long, links long, root long")


def near_duplicates(
    table: DataFrame, least: float = COSINE, shard: int = SHARD, beam: int = BEAM,
    id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label",
) -> DataFrame:
    """Per row: id, ``n_links``, ``component_id`` (smallest id of the component) and ``kept`` (is that id)."""
    vector = F.col(vector_col)
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(vector, lambda x: x != 0)
    usable = F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & vector.isNotNull() & F.coalesce(fine, F.lit(False))
    doubles = F.transform(vector, lambda x: x.cast("double"))
    # two independent hashes of 64 bits stand for the vector in the join back
    rows = table.select(F.col(id_col).alias("id"), F.col(label_col).alias("label"), F.when(usable, doubles).alias("embedding"))
    rows = rows.select("id", "label", "embedding", F.xxhash64("label", "embedding").alias("k1"), F.xxhash64(F.lit("second"), "embedding", "label").alias("k2"))
    good = rows.where(F.col("embedding").isNotNull())
    groups = materialize(
        good.groupBy("label", "k1", "k2").agg(F.min("id").cast("long").alias("rep"), F.count(F.lit(1)).alias("copies"), F.first("embedding").alias("embedding"))
        .select("*", F.size("embedding").alias("dim")), "vector-groups",
    )
    built = materialize(shards(groups, least, shard, beam), "vector-shards")
    found = _own(built)
    if built.groupBy("label", "dim").agg(F.count(F.lit(1)).alias("k")).where("k > 1").limit(1).count():
        found = found.union(_across(built, least, beam))
    found = materialize(found, "vector-links")
    links = found.select(F.col("v").alias("a"), F.col("root").alias("b"))
    # an id whose rows hold different vectors links the groups of all of them
    again = good.groupBy("id").agg(*[f(k).alias(f"{n}_{k}") for k in ("k1", "k2") for n, f in (("low", F.min), ("high", F.max))]).where("low_k1 <> high_k1 OR low_k2 <> high_k2")
    again = materialize(again.select("id"), "vector-again")
    same = good.select("id", "label", "k1", "k2").join(again, "id", "left_semi").distinct().join(groups.select("label", "k1", "k2", "rep"), ["label", "k1", "k2"])
    roots = components(links.union(same.select(F.col("id").cast("long"), "rep")))
    counts = found.groupBy("v").agg(F.sum("links").alias("n_links"))
    known = counts.join(roots, "v", "full").select(F.col("v").alias("rep"), "n_links", F.coalesce("root", "v").alias("component_id"))
    known = materialize(groups.select("k1", "k2", "rep", "label").join(known, "rep").select("k1", "k2", F.col("label").alias("known_label"), "n_links", "component_id"), "vector-result")
    out = rows.select("id", F.when(F.col("embedding").isNotNull(), F.col("label")).alias("label"), "k1", "k2").alias("r").join(
        known.alias("k"), (F.col("r.k1") == F.col("k.k1")) & (F.col("r.k2") == F.col("k.k2")) & (F.col("r.label") == F.col("k.known_label")), "left"
    )
    component = F.coalesce("component_id", F.col("id").cast("long"))
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))


def op2_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(load_table(spark, sf_dir, "embeddings"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op2_embedding_dedup": op2_embedding_dedup}
ORACLE_SQL: dict[str, str] = {}
