"""Registry of the engine's own queries and of the SQL they are checked against."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cooccur.functions import context, textprep
from cooccur.functions.context import NeighbourSpec
from cooccur.operators import assoc, baselines, blocks, estimate, keyed, pairs, relational, stripes, vocab
from cooccur.plans import cost, experiments, measures, scaling, strategy
from cooccur.plans.scratch import materialize, scratch_root
from cooccur.sources import packed
from cooccur.sources.tables import load_table, spread
from cooccur.streaming import incremental

Query = Callable[[SparkSession, str], DataFrame]
W2 = NeighbourSpec.window(2)
SPLITS = 8
PCTS = tuple(range(10, 101, 10))


def tokens(spark: SparkSession, d: str, table: str = "documents") -> DataFrame:
    """Tokens of a table's texts; a table of one row group is dealt over all cores first."""
    keys = {"documents": "doc_id", "benchmark": "item_id"}
    return textprep.token_table(spread(load_table(spark, d, table).select(keys[table], "text")), keys[table])


# SQL parts ------------------------------------------------------------------

TOK = r"tok AS (SELECT doc_id, coalesce(regexp_extract_all(lower(text), '[\p{L}\p{N}]+'), []) AS t FROM documents)"
POS = TOK + ", pos AS (SELECT doc_id, unnest(t) AS w, CAST(generate_subscripts(t, 1) AS BIGINT) AS i FROM tok)"


def cells_sql(before: int, after: int, name: str = "cells", where: str = "") -> str:
    return f"{name} AS (SELECT a.w, b.w AS u, count(*) AS c FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -{before} AND {after} {where} GROUP BY a.w, b.w)"


def full(m: int) -> str:
    return f"WITH {POS}, {cells_sql(m, m)} SELECT w, u, c FROM cells"


CELLS = f"WITH {POS}, {cells_sql(2, 2)} "
UPPER = f"WITH {POS} SELECT least(a.w, b.w) AS w, greatest(a.w, b.w) AS u, count(*) AS c FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i - a.i BETWEEN 1 AND 2 GROUP BY ALL"
BENCH = r"tok AS (SELECT item_id AS doc_id, coalesce(regexp_extract_all(lower(text), '[\p{L}\p{N}]+'), []) AS t FROM benchmark), pos AS (SELECT doc_id, unnest(t) AS w, CAST(generate_subscripts(t, 1) AS BIGINT) AS i FROM tok)"
LEN = TOK + ", len AS (SELECT doc_id, CAST(len(t) AS BIGINT) AS n FROM tok)"


def emitted_sql(before: int, after: int) -> str:
    return " + ".join(f"greatest(n - {k}, 0)" for k in [*range(1, before + 1), *range(1, after + 1)])


MARGINS = ", l AS (SELECT w, sum(c) AS cw FROM cells GROUP BY w), r AS (SELECT u, sum(c) AS cu FROM cells GROUP BY u), n AS (SELECT sum(c) AS n FROM cells)"


def unit_sql(split: str, table: str = "documents", key: str = "doc_id", presence: bool = False) -> str:
    units = f"[{'text'}]" if split == "" else f"regexp_split_to_array(text, '{split}')"
    bag = rf"""u0 AS (SELECT {key} AS d, unnest({units}) AS s, generate_subscripts({units}, 1) AS k FROM {table}),
u1 AS (SELECT d, k, unnest(regexp_extract_all(lower(s), '[\p{{L}}\p{{N}}]+')) AS w FROM u0),
bag AS (SELECT d, k, w, count(*) AS f FROM u1 GROUP BY ALL)"""
    if presence:
        return f"WITH {bag} SELECT a.w, b.w AS u, count(*) AS c FROM bag a JOIN bag b ON a.d = b.d AND a.k = b.k AND a.w <> b.w GROUP BY a.w, b.w"
    return f"WITH {bag} SELECT a.w, b.w AS u, CAST(sum(a.f * (b.f - CASE WHEN a.w = b.w THEN 1 ELSE 0 END)) AS BIGINT) AS c FROM bag a JOIN bag b ON a.d = b.d AND a.k = b.k GROUP BY a.w, b.w HAVING sum(a.f * (b.f - CASE WHEN a.w = b.w THEN 1 ELSE 0 END)) > 0"


# Queries --------------------------------------------------------------------

_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a query, with SQL where there is an equivalent."""

    def put(fn: Query) -> Query:
        _queries[name] = fn
        if sql is not None:
            _sql[name] = sql
        return fn

    return put


def _cells_of(name: str, sql: str, make: Callable[[DataFrame], DataFrame]) -> None:
    query(name, sql)(lambda s, d: make(tokens(s, d)).select("w", "u", "c"))


_cells_of("pairs_w2", full(2), lambda t: pairs.count(t, W2))
_cells_of("pairs_uncombined_w2", full(2), lambda t: pairs.count(t, W2, combine="off"))
for _m in (3, 4, 5):
    _cells_of(f"pairs_w{_m}", full(_m), lambda t, m=_m: pairs.count(t, NeighbourSpec.window(m)))
_cells_of("pairs_w6", full(6), lambda t: pairs.count(t, NeighbourSpec.window(6), combine="blocks"))
_cells_of("pairs_upper_w2", UPPER, lambda t: pairs.count(t, W2, shape="upper"))
_cells_of("pairs_mirrored_w2", full(2), lambda t: pairs.mirror(pairs.count(t, W2, shape="upper")))
_cells_of("pairs_directed", f"WITH {POS}, {cells_sql(0, 2)} SELECT w, u, c FROM cells", lambda t: pairs.count(t, NeighbourSpec(0, 2)))
_cells_of("stripes_w2_cells", full(2), lambda t: stripes.count(t, W2))
_cells_of("stripes_buffered_w2_cells", full(2), lambda t: stripes.count(t, W2, combine="buffer"))
_cells_of("stripes_document_w2_cells", full(2), lambda t: stripes.count(t, W2, per="document"))
_cells_of("stripes_w6_cells", full(6), lambda t: stripes.count(t, NeighbourSpec.window(6), combine="blocks"))
_cells_of("stripes_blocked_cells", full(2), lambda t: stripes.count_blocked(t, W2, 16))
_cells_of("strategy_auto_cells", full(2), lambda t: strategy.count(t, W2))
_cells_of("stripes_hot_cells", full(2), lambda t: stripes.count(t, W2, combine="buffer", hot=[r["w"] for r in vocab.build(t).where("term_id < 8").select(F.col("term").alias("w")).collect()]))
_cells_of("self_join_cells", full(2), lambda t: baselines.self_join(textprep.positions(t), W2))
_cells_of("offset_join_cells", full(2), lambda t: baselines.offset_join(textprep.positions(t), W2))
_cells_of("lead_form_cells", full(2), lambda t: baselines.lead_form(textprep.positions(t), 2))
_cells_of("stripes_round_trip", full(2), lambda t: stripes.to_cells(stripes.rows(pairs.count(t, W2), 5000)).union(stripes.long_cells(pairs.count(t, W2), 5000)))
_cells_of(
    "keyed_skeleton_cells", full(2),
    lambda t: keyed.run(
        t, F.flatten(F.transform(context.neighbours(F.col("tokens"), W2), lambda x: F.transform(x["n"], lambda u: F.struct(F.struct(x["w"].alias("w"), u.alias("u")).alias("key"), F.lit(1).alias("value"))))), F.sum
    ).select(F.col("key.w").alias("w"), F.col("key.u").alias("u"), F.col("value").alias("c")),
)
_cells_of("category_cells", f"WITH {POS.replace('unnest(t) AS w', 'substr(unnest(t), 1, 1) AS w')}, {cells_sql(2, 2)} SELECT w, u, c FROM cells", lambda t: pairs.count(t.select("doc_id", context.categorise(F.col("tokens")).alias("tokens")), W2))


@query("stopped_cells", rf"WITH tok AS (SELECT doc_id, list_filter(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+'), lambda x: NOT list_contains([{', '.join(repr(w) for w in textprep.STOPWORDS_EN)}], x)) AS t FROM documents), pos AS (SELECT doc_id, unnest(t) AS w, CAST(generate_subscripts(t, 1) AS BIGINT) AS i FROM tok), {cells_sql(2, 2)} SELECT w, u, c FROM cells")
def stopped_cells(s, d):
    return pairs.count(textprep.token_table(spread(load_table(s, d, "documents").select("doc_id", "text")), stopwords=textprep.STOPWORDS_EN), W2)


query("stopped_stripes_cells", _sql["stopped_cells"])(lambda s, d: stripes.count(textprep.token_table(spread(load_table(s, d, "documents").select("doc_id", "text")), stopwords=textprep.STOPWORDS_EN), W2, combine="buffer"))


def _packed(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Code arrays and vocabulary of the documents, packed anew in the scratch folder."""
    path = f"{scratch_root(s)}/packed-{uuid.uuid4().hex[:8]}"
    vocabulary = packed.pack(tokens(s, d), path)
    return packed.coded_tokens(s, path), vocabulary


@query("pairs_on_codes", full(2))
def pairs_on_codes(s, d):
    codes, vocabulary = _packed(s, d)
    return packed.decoded_cells(pairs.count(codes, W2), vocabulary)


@query("stripes_on_codes", full(2))
def stripes_on_codes(s, d):
    codes, vocabulary = _packed(s, d)
    return packed.decoded_cells(stripes.count(codes, W2, combine="buffer"), vocabulary)


@query("packed_corpus", f"WITH {LEN} SELECT count(*) AS documents, CAST(sum(n) AS BIGINT) AS tokens FROM len WHERE n > 0")
def packed_corpus(s, d):
    return _packed(s, d)[0].agg(F.count(F.lit(1)).alias("documents"), F.sum(F.size("tokens").cast("long")).alias("tokens"))


@query("packed_sizes")
def packed_sizes(s, d):
    """Bytes of the texts, and of their codes and vocabulary in files."""
    path = f"{scratch_root(s)}/packed-{uuid.uuid4().hex[:8]}"
    packed.pack(tokens(s, d), path)
    raw = load_table(s, d, "documents").agg(F.sum(F.octet_length("text"))).first()[0]
    rows = [("text", raw), ("codes", packed.folder_bytes(s, f"{path}/documents")), ("vocabulary", packed.folder_bytes(s, f"{path}/vocabulary"))]
    return s.createDataFrame(rows, "part string, bytes long")


@query("benchmark_in_memory", f"WITH {BENCH}, {cells_sql(2, 2)} SELECT w, u, c FROM cells")
def benchmark_in_memory(s, d):
    cells = baselines.in_memory_matrix(tokens(s, d, "benchmark"), W2)
    return s.createDataFrame([(w, u, c) for (w, u), c in cells.items()], "w string, u string, c long")


@query("offset_counts", f"WITH {POS} SELECT a.w, b.w AS u, CAST(abs(b.i - a.i) AS INTEGER) AS k, count(*) AS c FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -3 AND 3 GROUP BY ALL")
def offset_counts(s, d):
    return pairs.count_by_offset(tokens(s, d), 3)


def _rows_of(sql: str) -> str:
    return f"SELECT w, count(*) AS cells, CAST(sum(c) AS BIGINT) AS c FROM ({sql}) GROUP BY w"


SENTENCE = r"[.!?]+\s+|\n+"
query("sentence_context", unit_sql(SENTENCE, "benchmark", "item_id"))(lambda s, d: context.unit_cells(textprep.unit_table(load_table(s, d, "benchmark"), "sentence", "item_id")))
query("sentence_rows", _rows_of(unit_sql(SENTENCE)))(lambda s, d: blocks.cells(textprep.unit_table(spread(load_table(s, d, "documents").select("doc_id", "text")), "sentence"), blocks.units(presence=False), result="rows"))
query("line_presence_context", unit_sql(r"\n", "benchmark", "item_id", presence=True))(lambda s, d: context.unit_cells(textprep.unit_table(load_table(s, d, "benchmark"), "line", "item_id"), "presence"))
query("line_presence_rows", _rows_of(unit_sql(r"\n", presence=True)))(lambda s, d: blocks.cells(textprep.unit_table(spread(load_table(s, d, "documents").select("doc_id", "text")), "line"), blocks.units(presence=True), "unit", "rows", blocks=6))
query("turn_rows", _rows_of(unit_sql("", "conversations", "(conv_id, turn)", presence=True)))(lambda s, d: blocks.cells(textprep.unit_table(spread(load_table(s, d, "conversations").select(F.struct("conv_id", "turn").alias("doc_id"), "text")), "document"), blocks.units(presence=True), result="rows"))

query("tokens", f"WITH {POS} SELECT doc_id, CAST(i - 1 AS INTEGER) AS pos, w AS term FROM pos")(lambda s, d: textprep.positions(tokens(s, d)))
query("vocab", f"WITH {POS}, f AS (SELECT w AS term, count(*) AS freq FROM pos GROUP BY w) SELECT term, row_number() OVER (ORDER BY freq DESC, term) - 1 AS term_id, freq FROM f")(lambda s, d: vocab.build(tokens(s, d)))
query("vocab_coverage", f"WITH {POS}, f AS (SELECT w AS term, count(*) AS freq FROM pos GROUP BY w), v AS (SELECT freq, row_number() OVER (ORDER BY freq DESC, term) - 1 AS id FROM f), b AS (SELECT CAST(floor(log2(id + 1)) AS INTEGER) AS band, count(*) AS terms, CAST(sum(freq) AS BIGINT) AS freq FROM v GROUP BY 1) SELECT band, terms, freq, round(sum(freq) OVER (ORDER BY band) / sum(freq) OVER (), 9) AS covered FROM b")(
    lambda s, d: vocab.coverage(vocab.build(tokens(s, d))).withColumn("covered", F.round("covered", 9))
)


@query("encoded_roundtrip", f"WITH {POS} SELECT doc_id, CAST(i - 1 AS INTEGER) AS pos, w AS term FROM pos")
def encoded_roundtrip(s, d):
    t = tokens(s, d)
    v = materialize(vocab.build(t), "vocab")
    return textprep.positions(vocab.decode(vocab.encode(t, v), v))


@query("encoded_merge_lengths", f"WITH {LEN} SELECT doc_id, n FROM len WHERE n > 0")
def encoded_merge_lengths(s, d):
    t = tokens(s, d)
    return vocab.encode(t, vocab.build(t), "merge").select("doc_id", F.size("ids").cast("long").alias("n"))


_STRIPPED = r"regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', ' ', 'g'), '(?is)<script\b.*?</script\s*>', ' ', 'g'), '(?is)<style\b.*?</style\s*>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')"
for _name, _sign in (("nbsp", " "), ("lt", "<"), ("gt", ">"), ("quot", '"'), ("apos", "''"), ("#39", "''"), ("amp", "&")):
    _STRIPPED = f"replace({_STRIPPED}, '&{_name};', '{_sign}')"


@query("page_text_tokens", rf"WITH p AS (SELECT page_id, regexp_extract_all(lower({_STRIPPED}), '[\p{{L}}\p{{N}}]+') AS t FROM pages) SELECT w AS term, count(*) AS freq, count(DISTINCT page_id) AS pages FROM (SELECT page_id, unnest(t) AS w FROM p) GROUP BY w")
def page_text_tokens(s, d):
    t = textprep.token_table(load_table(s, d, "pages").select("page_id", textprep.strip_markup(F.col("html")).alias("text")), "page_id")
    return textprep.positions(t).groupBy("term").agg(F.count(F.lit(1)).alias("freq"), F.countDistinct("doc_id").alias("pages"))


@query("unique_documents", "SELECT count(DISTINCT text) AS texts FROM documents")
def unique_documents(s, d):
    return textprep.unique(load_table(s, d, "documents").select("text")).agg(F.count(F.lit(1)).alias("texts"))


# measures
query("pair_emissions", f"WITH {LEN} SELECT CAST(sum({emitted_sql(2, 2)}) AS BIGINT) AS records FROM len")(lambda s, d: measures.pair_emissions(tokens(s, d), W2))
query("pair_emissions_directed", f"WITH {LEN} SELECT CAST(sum({emitted_sql(1, 3)}) AS BIGINT) AS records FROM len")(lambda s, d: measures.pair_emissions(tokens(s, d), NeighbourSpec(1, 3)))
query("pair_emissions_counted", f"WITH {POS} SELECT count(*) AS records FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -2 AND 2")(lambda s, d: measures.emitted_records(tokens(s, d), W2))
query("stripe_emissions", f"WITH {LEN} SELECT CAST(sum(CASE WHEN n >= 2 THEN n ELSE 0 END) AS BIGINT) AS records FROM len")(lambda s, d: measures.stripe_emissions(tokens(s, d), W2))
query("combined_pairs", f"WITH {POS} SELECT count(*) AS records FROM (SELECT DISTINCT a.doc_id % {SPLITS} AS split, a.w, b.w AS u FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -2 AND 2)")(lambda s, d: measures.combined_pairs(tokens(s, d), W2, SPLITS))
query("combined_stripes", f"WITH {POS}, n AS (SELECT doc_id, count(*) AS n FROM pos GROUP BY doc_id) SELECT count(*) AS records FROM (SELECT DISTINCT doc_id % {SPLITS} AS split, w FROM pos JOIN n USING (doc_id) WHERE n > 1)")(lambda s, d: measures.combined_stripes(tokens(s, d), W2, SPLITS))
query("matrix_stats", CELLS + "SELECT count(*) AS row_words, CAST(sum(n) AS BIGINT) AS cells, CAST(sum(c) AS BIGINT) AS total, max(n) AS largest_row, round(avg(n), 9) AS mean_row, round(sum(n) / (CAST(count(*) AS DOUBLE) * count(*)), 12) AS density FROM (SELECT w, count(*) AS n, sum(c) AS c FROM cells GROUP BY w)")(
    lambda s, d: measures.matrix_stats(pairs.count(tokens(s, d), W2)).withColumns({"mean_row": F.round("mean_row", 9), "density": F.round("density", 12)})
)
query("stripes_row_stats", CELLS + "SELECT w, count(*) AS entries, CAST(sum(c) AS BIGINT) AS c, max(c) AS largest FROM cells GROUP BY w")(
    lambda s, d: stripes.count(tokens(s, d), W2).groupBy("w").agg(F.count(F.lit(1)).alias("entries"), F.sum("c").alias("c"), F.max("c").alias("largest"))
)
query("corpus_stats", f"WITH {POS} SELECT (SELECT count(*) FROM documents) AS documents, (SELECT CAST(sum(strlen(text)) AS BIGINT) FROM documents) AS bytes, count(*) AS tokens, count(DISTINCT w) AS terms FROM pos")(lambda s, d: measures.corpus_stats(load_table(s, d, "documents"), tokens(s, d)))
query("vocabulary_size_sketch")(lambda s, d: measures.vocabulary_size(tokens(s, d), approx=True))

# estimation
query("marginals", CELLS + "SELECT w, CAST(sum(c) AS BIGINT) AS c FROM cells GROUP BY w")(lambda s, d: estimate.marginals(pairs.count(tokens(s, d), W2)))
MLE = CELLS + "SELECT w, u, round(c / sum(c) OVER (PARTITION BY w), 9) AS p FROM cells"
query("mle_words", MLE)(lambda s, d: estimate.mle_from_cells(pairs.count(tokens(s, d), W2)).withColumn("p", F.round("p", 9)))
@query("mle_from_stripes", MLE)
def mle_from_stripes(s, d):
    """Rows of at most 5,000 entries are held as maps, the others stay cells."""
    cells = materialize(stripes.count(tokens(s, d), W2, combine="buffer"), "stripe-cells")
    return estimate.mle_from_stripes(stripes.rows(cells, 5000), stripes.long_cells(cells, 5000)).withColumn("p", F.round("p", 9))


BIGRAMS = f"WITH {POS}, {cells_sql(0, 1, 'b')}, uni AS (SELECT w AS u, count(*) AS n FROM pos GROUP BY w), tot AS (SELECT count(*) AS total FROM pos) "


@query(
    "backoff_bigrams",
    f"WITH {BENCH}, {cells_sql(0, 1, 'q')}, " + POS.replace("tok AS", "tok2 AS").replace("FROM tok)", "FROM tok2)").replace("pos AS", "pos2 AS") + ", "
    + "b AS (SELECT a.w, c.w AS u, count(*) AS c FROM pos2 a JOIN pos2 c ON a.doc_id = c.doc_id AND c.i = a.i + 1 GROUP BY a.w, c.w), h AS (SELECT w, sum(c) AS h FROM b GROUP BY w), uni AS (SELECT w AS u, count(*) AS n FROM pos2 GROUP BY w), tot AS (SELECT count(*) AS total FROM pos2) "
    + "SELECT q.w, q.u, round(CASE WHEN b.c IS NOT NULL THEN b.c / h.h ELSE 0.4::DOUBLE * coalesce(n, 0) / total END, 9) AS score FROM q LEFT JOIN b ON q.w = b.w AND q.u = b.u LEFT JOIN h ON q.w = h.w LEFT JOIN uni ON q.u = uni.u, tot",
)
def backoff_bigrams(s, d):
    """Bigrams of the benchmark items scored by the counts of the documents."""
    t = tokens(s, d)
    wanted = estimate.bigrams(tokens(s, d, "benchmark")).select("w", "u")
    return estimate.backoff_scores(wanted, estimate.bigrams(t), estimate.unigrams(t)).withColumn("score", F.round("score", 9))


_THREE = "{0} AS (SELECT a.w AS a, b.w AS w, c.w AS u, count(*) AS c FROM {1} a JOIN {1} b ON a.doc_id = b.doc_id AND b.i = a.i + 1 JOIN {1} c ON a.doc_id = c.doc_id AND c.i = a.i + 2 GROUP BY ALL)"


@query(
    "backoff_trigrams",
    f"WITH {BENCH}, {_THREE.format('q', 'pos')}, " + POS.replace("tok AS", "tok2 AS").replace("FROM tok)", "FROM tok2)").replace("pos AS", "pos2 AS") + ", " + _THREE.format("t3", "pos2")
    + ", h3 AS (SELECT a, w, sum(c) AS h FROM t3 GROUP BY a, w), t2 AS (SELECT a.w, c.w AS u, count(*) AS c FROM pos2 a JOIN pos2 c ON a.doc_id = c.doc_id AND c.i = a.i + 1 GROUP BY a.w, c.w), h2 AS (SELECT w, sum(c) AS h FROM t2 GROUP BY w)"
    + ", t1 AS (SELECT w AS u, count(*) AS n FROM pos2 GROUP BY w), total AS (SELECT count(*) AS total FROM pos2) "
    + "SELECT q.a, q.w, q.u, round(CASE WHEN t3.c IS NOT NULL THEN t3.c / h3.h WHEN t2.c IS NOT NULL THEN 0.4::DOUBLE * (t2.c / h2.h) ELSE 0.4::DOUBLE * (0.4::DOUBLE * coalesce(n, 0) / total) END, 9) AS score "
    + "FROM q LEFT JOIN t3 ON q.a = t3.a AND q.w = t3.w AND q.u = t3.u LEFT JOIN h3 ON q.a = h3.a AND q.w = h3.w LEFT JOIN t2 ON q.w = t2.w AND q.u = t2.u LEFT JOIN h2 ON q.w = h2.w LEFT JOIN t1 ON q.u = t1.u, total",
)
def backoff_trigrams(s, d):
    """Trigrams of the benchmark items scored by the counts of the documents."""
    g = estimate.ngrams(tokens(s, d, "benchmark"), 3)
    wanted = g.select(F.get("g", F.lit(0)).alias("a"), F.get("g", F.lit(1)).alias("w"), F.get("g", F.lit(2)).alias("u"))
    return estimate.backoff_trigrams(wanted, tokens(s, d)).withColumn("score", F.round("score", 9))


@query("additive_smoothing", CELLS + f", v AS (SELECT count(DISTINCT w) AS n FROM pos) SELECT w, u, round((c + 0.5::DOUBLE) / (sum(c) OVER (PARTITION BY w) + 0.5::DOUBLE * n), 9) AS p FROM cells, v")
def additive_smoothing(s, d):
    t = tokens(s, d)
    terms = measures.vocabulary_size(t).first()[0]
    return estimate.additive(pairs.count(t, W2), 0.5, terms).withColumn("p", F.round("p", 9))


query("interpolated_bigrams", BIGRAMS + ", x AS (SELECT u, count(*) AS contexts FROM b GROUP BY u), k AS (SELECT count(*) AS kinds FROM b), y AS (SELECT *, sum(c) OVER (PARTITION BY w) AS h, count(*) OVER (PARTITION BY w) AS types FROM b) SELECT y.w, y.u, round(greatest(c - 0.75::DOUBLE, 0) / h + 0.75::DOUBLE * types / h * contexts / kinds, 9) AS p FROM y JOIN x USING (u), k")(
    lambda s, d: estimate.interpolated(estimate.bigrams(tokens(s, d))).withColumn("p", F.round("p", 9))
)
_PMI = "log2(c * n / (CAST(cw AS DOUBLE) * cu))"
query("pmi", CELLS + MARGINS + f" SELECT cells.w, cells.u, c, round({_PMI}, 8) AS pmi FROM cells JOIN l USING (w) JOIN r USING (u), n")(lambda s, d: assoc.pmi(pairs.count(tokens(s, d), W2)).withColumn("pmi", F.round("pmi", 8)))
query("ppmi", CELLS + MARGINS + f" SELECT cells.w, cells.u, c, round(greatest({_PMI}, 0), 8) AS pmi FROM cells JOIN l USING (w) JOIN r USING (u), n")(lambda s, d: assoc.pmi(pairs.count(tokens(s, d), W2), positive=True).withColumn("pmi", F.round("pmi", 8)))
query("dice", CELLS + MARGINS + " SELECT cells.w, cells.u, round(2.0::DOUBLE * c / (cw + cu), 9) AS dice FROM cells JOIN l USING (w) JOIN r USING (u)")(lambda s, d: assoc.dice(pairs.count(tokens(s, d), W2)).withColumn("dice", F.round("dice", 9)))


def _llr_part(k: str, row: str, column: str) -> str:
    return f"CASE WHEN {k} > 0 THEN {k} * ln({k} / (CAST({row} AS DOUBLE) * ({column}) / n)) ELSE 0 END"


query("log_likelihood", CELLS + MARGINS + ", z AS (SELECT cells.w, cells.u, c, cw, cu, n, cw - c AS k12, cu - c AS k21, n - c - (cw - c) - (cu - c) AS k22 FROM cells JOIN l USING (w) JOIN r USING (u), n) SELECT w, u, round(2 * (" + " + ".join([_llr_part("c", "cw", "cu"), _llr_part("k12", "cw", "n - cu"), _llr_part("k21", "(n - cw)", "cu"), _llr_part("k22", "(n - cw)", "n - cu")]) + "), 4) AS llr FROM z")(
    lambda s, d: assoc.log_likelihood(pairs.count(tokens(s, d), W2)).withColumn("llr", F.round("llr", 4))
)
query("topk_neighbours", CELLS + "SELECT w, u, c, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY w ORDER BY c DESC, u) AS rank FROM cells) WHERE rank <= 5")(lambda s, d: assoc.topk(pairs.count(tokens(s, d), W2), 5))
query("global_topk", CELLS + "SELECT w, u, c FROM cells ORDER BY c DESC, w, u LIMIT 50")(lambda s, d: assoc.global_topk(pairs.count(tokens(s, d), W2), 50))
_COSINE = f"WITH {BENCH}, {cells_sql(2, 2)}, nrm AS (SELECT w, sqrt(sum(CAST(c AS DOUBLE) * c)) AS norm FROM cells GROUP BY w), dot AS (SELECT a.w, b.w AS v, sum(CAST(a.c AS DOUBLE) * b.c) AS dot FROM cells a JOIN cells b ON a.u = b.u AND a.w <> b.w GROUP BY a.w, b.w), sc AS (SELECT dot.w, dot.v, round(dot / (x.norm * y.norm), 9) AS cosine FROM dot JOIN nrm x ON x.w = dot.w JOIN nrm y ON y.w = dot.v) SELECT w, v, cosine, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY w ORDER BY cosine DESC, v) AS rank FROM sc) WHERE rank <= 3"
query("cosine_topk", _COSINE)(lambda s, d: assoc.nearest_rows(pairs.count(tokens(s, d, "benchmark"), W2), 3))


@query("sense_clusters")
def sense_clusters(s, d):
    t = tokens(s, d, "benchmark")
    cells = pairs.count(t, W2)
    features = [r["u"] for r in cells.groupBy("u").agg(F.sum("c").alias("c")).orderBy(F.desc("c"), "u").limit(16).collect()]
    return assoc.sense_clusters(assoc.context_vectors(t, cells, features, W2), 4)


# events of relational tables
query("basket_pairs", "WITH x AS (SELECT DISTINCT l_orderkey AS k, l_partkey AS x FROM lineitem) SELECT p.x AS a, q.x AS b, count(*) AS c FROM x p JOIN x q ON p.k = q.k AND p.x < q.x GROUP BY ALL")(lambda s, d: relational.basket_pairs(load_table(s, d, "lineitem"), "l_orderkey", "l_partkey"))
query("brand_basket_pairs", "WITH x AS (SELECT DISTINCT l_orderkey AS k, p_brand AS x FROM lineitem JOIN part ON l_partkey = p_partkey) SELECT p.x AS a, q.x AS b, count(*) AS c FROM x p JOIN x q ON p.k = q.k AND p.x < q.x GROUP BY ALL")(
    lambda s, d: relational.basket_pairs(load_table(s, d, "lineitem").join(load_table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_brand"), "l_orderkey", "p_brand")
)


def _nations(s: SparkSession, d: str) -> DataFrame:
    """Supplier and customer nation and region of each line item; nations and regions are tiny fixed tables."""
    nation = load_table(s, d, "nation").join(load_table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    line = load_table(s, d, "lineitem").select("l_orderkey", "l_suppkey")
    order = load_table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    supplier = load_table(s, d, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("l_suppkey"), F.col("n_name").alias("s_nation"), F.col("r_name").alias("s_region"))
    customer = load_table(s, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("o_custkey"), F.col("n_name").alias("c_nation"), F.col("r_name").alias("c_region"))
    return line.join(order, "l_orderkey").join(supplier, "l_suppkey").join(customer, "o_custkey")


_NATIONS = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey"
query("nation_pairs_mle", f"WITH x AS (SELECT sn.n_name AS a, cn.n_name AS b, count(*) AS c {_NATIONS} GROUP BY ALL) SELECT a, b, c, round(c / sum(c) OVER (PARTITION BY a), 9) AS p FROM x")(lambda s, d: estimate.mle(_nations(s, d), F.col("s_nation"), F.col("c_nation")).withColumn("p", F.round("p", 9)))
query("nation_pairs_rollup", f"SELECT sr.r_name AS s_region, sn.n_name AS s_nation, cr.r_name AS c_region, count(*) AS c, CAST(grouping(sr.r_name, sn.n_name, cr.r_name) AS INTEGER) AS level {_NATIONS} GROUP BY ROLLUP (sr.r_name, sn.n_name, cr.r_name)")(
    lambda s, d: _nations(s, d).rollup("s_region", "s_nation", "c_region").agg(F.count(F.lit(1)).alias("c"), F.grouping_id().cast("int").alias("level"))
)


def _mle(name: str, source: str, a: str, b: str, make: Query) -> None:
    sql = f"WITH x AS (SELECT {a} AS a, {b} AS b, count(*) AS c FROM {source} WHERE {a} IS NOT NULL AND {b} IS NOT NULL GROUP BY ALL) SELECT a, b, c, round(c / sum(c) OVER (PARTITION BY a), 9) AS p FROM x"
    query(name, sql)(lambda s, d: estimate.mle(make(s, d), F.col(a), F.col(b)).withColumn("p", F.round("p", 9)))


_mle("segment_priority_mle", "orders JOIN customer ON o_custkey = c_custkey", "c_mktsegment", "o_orderpriority", lambda s, d: load_table(s, d, "orders").join(load_table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")))
_mle("segment_status_mle", "orders JOIN customer ON o_custkey = c_custkey", "c_mktsegment", "o_orderstatus", lambda s, d: load_table(s, d, "orders").join(load_table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")))
_mle("linestatus_returnflag_mle", "lineitem", "l_linestatus", "l_returnflag", lambda s, d: load_table(s, d, "lineitem"))
_mle("brand_type_mle", "part", "p_brand", "p_type", lambda s, d: load_table(s, d, "part"))
_mle("source_lang_mle", "documents", "source", "lang", lambda s, d: load_table(s, d, "documents"))
_mle("source_quality_mle", "documents JOIN labels USING (doc_id)", "source", "quality", lambda s, d: load_table(s, d, "documents").select("doc_id", "source").join(load_table(s, d, "labels"), "doc_id"))
_LEADS = "lead(event_type, {k}) OVER (PARTITION BY user_id ORDER BY ts, event_id)"
query("event_transitions", f"SELECT a, b, count(*) AS c FROM (SELECT event_type AS a, {_LEADS.format(k=1)} AS b FROM events) WHERE b IS NOT NULL GROUP BY ALL")(lambda s, d: relational.transitions(load_table(s, d, "events"), "user_id", ["ts", "event_id"], "event_type"))
query("event_window_pairs", "SELECT a, b, count(*) AS c FROM (" + " UNION ALL ".join(f"SELECT event_type AS a, {_LEADS.format(k=k)} AS b FROM events" for k in (1, 2, 3)) + ") WHERE b IS NOT NULL GROUP BY ALL")(lambda s, d: relational.transitions(load_table(s, d, "events"), "user_id", ["ts", "event_id"], "event_type", 3))


@query("label_word_mle", rf"WITH x AS (SELECT toxic AS a, w AS b, count(*) AS c FROM (SELECT DISTINCT doc_id, toxic, unnest(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+')) AS w FROM documents JOIN labels USING (doc_id)) GROUP BY ALL) SELECT a, b, c, round(c / sum(c) OVER (PARTITION BY a), 9) AS p FROM x")
def label_word_mle(s, d):
    t = tokens(s, d).join(load_table(s, d, "labels").select("doc_id", "toxic"), "doc_id")
    rows = t.select("toxic", F.explode_outer(F.array_distinct("tokens")).alias("word"))
    return estimate.mle(rows, F.col("toxic"), F.col("word")).withColumn("p", F.round("p", 9))


@query("turn_pair_words", r"WITH t AS (SELECT conv_id, turn, role, list_distinct(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS t FROM conversations), x AS (SELECT a.conv_id, a.turn, unnest(a.t) AS w, b.t FROM t a JOIN t b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1 WHERE a.role = 'user' AND b.role = 'assistant') SELECT w, u, count(*) AS c FROM (SELECT w, unnest(t) AS u FROM x) GROUP BY w, u")
def turn_pair_words(s, d):
    t = load_table(s, d, "conversations").select("conv_id", "turn", "role", F.array_distinct(textprep.tokenise(F.col("text"))).alias("words"))
    ask = t.where("role = 'user'").select("conv_id", (F.col("turn") + 1).alias("turn"), "words")
    told = t.where("role = 'assistant'").select("conv_id", "turn", F.col("words").alias("answer"))
    rows = ask.join(told, ["conv_id", "turn"]).select(F.explode_outer("words").alias("w"), "answer").select("w", F.explode_outer("answer").alias("u"))
    return rows.where("w IS NOT NULL AND u IS NOT NULL").groupBy("w", "u").agg(F.count(F.lit(1)).alias("c"))


query("asof_purchase", "SELECT l.event_id, (SELECT arg_max(value, ts) FROM events r WHERE r.event_type = 'view' AND r.user_id = l.user_id AND r.ts <= l.ts) AS asof_value FROM events l WHERE event_type = 'purchase'")(
    lambda s, d: relational.asof(load_table(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), load_table(s, d, "events").where("event_type = 'view'"), "user_id", "ts", "value").select("event_id", "asof_value")
)
query("interval_events", "SELECT l.event_type AS a, r.event_type AS b, count(*) AS c FROM events l JOIN events r ON l.user_id = r.user_id AND r.ts >= l.ts AND r.ts <= l.ts + INTERVAL 3600 SECONDS GROUP BY ALL")(
    lambda s, d: relational.interval_join(load_table(s, d, "events").select("user_id", "ts", "event_type"), load_table(s, d, "events").select("user_id", "ts", "event_type"), "user_id", "ts", 3600).groupBy(F.col("l.event_type").alias("a"), F.col("r.event_type").alias("b")).agg(F.count(F.lit(1)).alias("c"))
)
query("recent_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS recent FROM events")(lambda s, d: relational.events_within(load_table(s, d, "events").select("event_id", "user_id", "ts"), "user_id", "ts", 86400).select("event_id", "recent"))
query("corpus_cube", "SELECT lang, source, count(*) AS docs, CAST(sum(n_chars) AS BIGINT) AS chars, CAST(grouping(lang, source) AS INTEGER) AS level FROM documents GROUP BY CUBE (lang, source)")(lambda s, d: relational.corpus_cube(load_table(s, d, "documents")))

query("corpus_grouping_sets", "SELECT lang, source, count(*) AS docs, CAST(grouping(lang, source) AS INTEGER) AS level FROM documents GROUP BY GROUPING SETS ((lang, source), (lang), ())")(
    lambda s, d: load_table(s, d, "documents").groupingSets([["lang", "source"], ["lang"], []], "lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.grouping_id().cast("int").alias("level"))
)
_BANDS = "PARTITION BY p_brand ORDER BY p_retailprice, p_partkey"
query("part_price_bands", f"SELECT p_partkey, CAST(ntile(4) OVER ({_BANDS}) AS INTEGER) AS band, round(percent_rank() OVER ({_BANDS}), 9) AS rank, round(cume_dist() OVER ({_BANDS}), 9) AS share, nth_value(p_partkey, 2) OVER ({_BANDS}) AS second FROM part")(
    lambda s, d: load_table(s, d, "part").select("p_partkey", *relational.bands("p_brand", "p_retailprice", "p_partkey"))
)
query("part_strings", "SELECT p_partkey, upper(substr(p_type, 1, 3)) AS short, CAST(length(p_type) AS INTEGER) AS letters, CAST(instr(p_name, ' ') AS INTEGER) AS gap, concat_ws('/', trim(p_brand), p_type) AS label, translate(p_brand, '#', '-') AS code, CAST(levenshtein(p_brand, p_type) AS INTEGER) AS distance FROM part")(
    lambda s, d: load_table(s, d, "part").select(
        "p_partkey", F.upper(F.substring("p_type", 1, 3)).alias("short"), F.length("p_type").alias("letters"), F.instr("p_name", " ").alias("gap"),
        F.concat_ws("/", F.trim("p_brand"), "p_type").alias("label"), F.translate("p_brand", "#", "-").alias("code"), F.levenshtein("p_brand", "p_type").alias("distance"),
    )
)
_TERMS = r"SELECT DISTINCT unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS term FROM "
query("terms_in_both", _TERMS + "documents INTERSECT " + _TERMS + "benchmark")(lambda s, d: vocab.build(tokens(s, d)).select("term").intersect(vocab.build(tokens(s, d, "benchmark")).select("term")))
query("terms_of_benchmark_alone", _TERMS + "benchmark EXCEPT " + _TERMS + "documents")(lambda s, d: vocab.build(tokens(s, d, "benchmark")).select("term").exceptAll(vocab.build(tokens(s, d)).select("term")))
query("page_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, count(*) AS pages FROM pages GROUP BY 1")(lambda s, d: load_table(s, d, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count(F.lit(1)).alias("pages")))
query("event_props", "SELECT event_type, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS c FROM events GROUP BY ALL")(lambda s, d: load_table(s, d, "events").groupBy("event_type", F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count(F.lit(1)).alias("c")))
query("order_months", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, o_orderpriority, count(*) AS c, count(*) FILTER (WHERE o_orderstatus = 'F') AS filled FROM orders GROUP BY ALL")(
    lambda s, d: load_table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), "o_orderpriority").agg(F.count(F.lit(1)).alias("c"), F.count_if(F.col("o_orderstatus") == "F").alias("filled"))
)

# experiments
query(
    "corpus_sweep",
    f"WITH {POS}, p AS (SELECT unnest([{', '.join(map(str, PCTS))}]) AS pct), len AS (SELECT doc_id, CAST(len(t) AS BIGINT) AS n FROM tok), a AS (SELECT pct, count(*) AS docs, CAST(sum(n) AS BIGINT) AS tokens, CAST(sum({emitted_sql(2, 2)}) AS BIGINT) AS emissions FROM len JOIN documents USING (doc_id), p WHERE lang = 'en' AND doc_id % 100 < pct GROUP BY pct), "
    f"f AS (SELECT a.w, b.w AS u, min(a.doc_id % 100) AS draw FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -2 AND 2 JOIN documents x ON x.doc_id = a.doc_id WHERE lang = 'en' GROUP BY a.w, b.w), c AS (SELECT pct, count(*) AS cells FROM f, p WHERE draw < pct GROUP BY pct) SELECT pct, docs, tokens, emissions, coalesce(cells, 0) AS cells FROM a LEFT JOIN c USING (pct)",
)(lambda s, d: experiments.corpus_sweep(spread(load_table(s, d, "documents").where("lang = 'en'").select("doc_id", "text")), PCTS))
query(
    "window_sweep",
    f"WITH {POS}, len AS (SELECT CAST(len(t) AS BIGINT) AS n FROM tok), f AS (SELECT a.w, b.w AS u, min(abs(b.i - a.i)) AS k FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -6 AND 6 GROUP BY a.w, b.w), e AS ("
    + " UNION ALL ".join(f"SELECT {m} AS m, CAST(sum({emitted_sql(m, m)}) AS BIGINT) AS emissions FROM len" for m in range(1, 7))
    + ") SELECT m, emissions, count(*) AS cells FROM e JOIN f ON k <= m GROUP BY m, emissions",
)(lambda s, d: experiments.window_sweep(tokens(s, d), 6))
query(
    "intermediate_data",
    f"WITH {POS}, len AS (SELECT CAST(len(t) AS BIGINT) AS n FROM tok), near AS (SELECT a.doc_id, a.i, a.w, b.w AS u FROM pos a JOIN pos b ON a.doc_id = b.doc_id AND b.i <> a.i AND b.i - a.i BETWEEN -2 AND 2), "
    f"e AS (SELECT CAST(sum({emitted_sql(2, 2)}) AS BIGINT) AS r FROM len), c AS (SELECT count(*) AS r FROM (SELECT DISTINCT doc_id % {SPLITS} AS split, w, u FROM near)), "
    f"s AS (SELECT count(*) AS r, CAST(sum(n) AS BIGINT) AS x FROM (SELECT count(DISTINCT u) AS n FROM near GROUP BY doc_id, i)), k AS (SELECT count(*) AS r FROM (SELECT DISTINCT doc_id % {SPLITS} AS split, w FROM near)), "
    "z AS (SELECT 'pairs' AS form, r AS records, r * 12 AS bytes FROM e UNION ALL SELECT 'pairs combined', r, r * 12 FROM c UNION ALL SELECT 'stripes', r, r * 8 + x * 8 FROM s UNION ALL SELECT 'stripes combined', k.r, k.r * 8 + c.r * 8 FROM k, c) "
    "SELECT form, records, bytes, round(bytes / (SELECT r * 12 FROM e), 9) AS ratio FROM z",
)(lambda s, d: experiments.intermediate_data(tokens(s, d), W2, SPLITS).withColumn("ratio", F.round("ratio", 9)))
_SWEEP_SQL = ", ".join(f"({p})" for p in PCTS)
query(
    "extrapolated_emissions",
    f"WITH {LEN}, e AS (SELECT pct, CAST(sum({emitted_sql(2, 2)}) AS BIGINT) AS emissions FROM len JOIN documents USING (doc_id) JOIN (VALUES {_SWEEP_SQL}) p(pct) ON doc_id % 100 < pct WHERE lang = 'en' GROUP BY pct), "
    "f AS (SELECT regr_slope(emissions, pct) * 100 + regr_intercept(emissions, pct) AS told FROM e WHERE pct <= 50) SELECT round(told, 3) AS told, emissions AS true, round(abs(told - emissions) / emissions, 9) AS error FROM f, e WHERE pct = 100",
)(lambda s, d: experiments.extrapolated(experiments.corpus_sweep(spread(load_table(s, d, "documents").where("lang = 'en'").select("doc_id", "text")), PCTS), 50).select(F.round("told", 3).alias("told"), "true", F.round("error", 9).alias("error")))
query("linear_fit_emissions", f"WITH {LEN}, r AS (SELECT n, {emitted_sql(2, 2)} AS e FROM len) SELECT round(regr_slope(e, n), 6) AS slope, round(regr_intercept(e, n), 6) AS intercept, round(regr_r2(e, n), 6) AS r2 FROM r")(
    lambda s, d: scaling.linear_fit(tokens(s, d).select(F.size("tokens").cast("long").alias("n")).withColumn("e", measures._emitted(F.col("n"), W2)), "n", "e").select(*[F.round(c, 6).alias(c) for c in ("slope", "intercept", "r2")])
)
query("timings")(lambda s, d: experiments.timings(load_table(s, d, "documents").select("doc_id", "text"), runs=1))
query("share_timings")(lambda s, d: experiments.priced(experiments.timings(load_table(s, d, "documents").select("doc_id", "text"), ("pairs", "stripes_buffered"), pcts=(25, 50, 75, 100), runs=1)))
query("window_timings")(lambda s, d: experiments.priced(experiments.timings(load_table(s, d, "documents").select("doc_id", "text"), ("stripes_buffered",), windows=(2, 3, 4, 5, 6), runs=1)))
query("share_timing_fits")(lambda s, d: scaling.linear_fit(experiments.timings(load_table(s, d, "documents").select("doc_id", "text"), ("pairs", "stripes_buffered"), pcts=(25, 50, 75, 100), runs=1), "emissions", "seconds", "algo"))
query("window_timing_fits")(lambda s, d: scaling.linear_fit(experiments.timings(load_table(s, d, "documents").select("doc_id", "text"), ("stripes_buffered",), windows=(2, 3, 4, 5, 6), runs=1), "m", "seconds", "algo"))

# money: a task of the cluster a million emissions long takes its share of an hour
_RUNS = "SELECT CAST(20 + 20 * (nationkey % 4) AS INTEGER) AS workers, CAST(1000 + 100 * nationkey AS BIGINT) AS seconds FROM (SELECT n_nationkey AS nationkey FROM nation)"


def _runs(s: SparkSession, d: str) -> DataFrame:
    key = F.col("n_nationkey")
    return load_table(s, d, "nation").select((20 + 20 * (key % 4)).cast("int").alias("workers"), (1000 + 100 * key).cast("long").alias("seconds"))


query("instance_cost", f"SELECT workers, seconds, round((workers + 1) * 0.10::DOUBLE * (CAST(seconds AS DOUBLE) / 3600), 6) AS usd FROM ({_RUNS})")(lambda s, d: cost.instance_cost(_runs(s, d)))
query("instance_cost_whole_hours", f"SELECT workers, seconds, round((workers + 1) * 0.10::DOUBLE * ceil(CAST(seconds AS DOUBLE) / 3600), 6) AS usd FROM ({_RUNS})")(lambda s, d: cost.instance_cost(_runs(s, d), "whole_hour"))
query("storage_placement", "SELECT gb, runs, months, round(gb * runs * 0.10::DOUBLE, 6) AS send_usd, round(gb * (0.10::DOUBLE + months * 0.15::DOUBLE), 6) AS keep_usd, CASE WHEN gb * runs * 0.10::DOUBLE > gb * (0.10::DOUBLE + months * 0.15::DOUBLE) THEN 'keep' ELSE 'send' END AS choice FROM (SELECT 4.69::DOUBLE AS gb, CAST(n_nationkey + 1 AS INTEGER) AS runs, CAST(1 + n_nationkey % 5 AS INTEGER) AS months FROM nation)")(
    lambda s, d: cost.placement(load_table(s, d, "nation").select(F.lit(4.69).alias("gb"), (F.col("n_nationkey") + 1).cast("int").alias("runs"), (1 + F.col("n_nationkey") % 5).cast("int").alias("months")))
)
# each order is a job: an instance a unit ordered, eight hours an item, no masters
query("larger_job_price", "SELECT job, workers, seconds, round(workers * 0.10::DOUBLE * (CAST(seconds AS DOUBLE) / 3600), 6) AS usd FROM (SELECT l_orderkey AS job, CAST(sum(l_quantity) AS INTEGER) AS workers, CAST(28800 * count(*) AS BIGINT) AS seconds FROM lineitem GROUP BY l_orderkey)")(
    lambda s, d: cost.instance_cost(load_table(s, d, "lineitem").groupBy(F.col("l_orderkey").alias("job")).agg(F.sum("l_quantity").cast("int").alias("workers"), (28800 * F.count(F.lit(1))).alias("seconds")), masters=0)
)
query("transfer_and_storage", "SELECT source, CAST(sum(strlen(text)) AS BIGINT) AS bytes, round(sum(strlen(text)) / 1e9 * 0.10::DOUBLE, 9) AS in_usd, round(sum(strlen(text)) / 1e9 * 0.17::DOUBLE, 9) AS out_usd, round(sum(strlen(text)) / 1e9 * 0.15::DOUBLE, 9) AS month_usd FROM documents GROUP BY source")(
    lambda s, d: cost.data_cost(load_table(s, d, "documents").groupBy("source").agg(F.sum(F.octet_length("text").cast("long")).alias("bytes")))
)
query("bill_rollup", f"WITH r AS ({_RUNS}), i AS (SELECT 'instances' AS component, CAST(workers AS VARCHAR) AS item, round((workers + 1) * 0.10::DOUBLE * (CAST(seconds AS DOUBLE) / 3600), 6) AS usd FROM r UNION ALL SELECT 'storage', n_name, round(4.69::DOUBLE * n_regionkey * 0.15::DOUBLE, 6) FROM nation) SELECT component, item, round(sum(usd), 6) AS usd, CAST(grouping(component, item) AS INTEGER) AS level FROM i GROUP BY ROLLUP (component, item)")(
    lambda s, d: cost.bill(
        cost.instance_cost(_runs(s, d)).select(F.lit("instances").alias("component"), F.col("workers").cast("string").alias("item"), "usd")
        .union(load_table(s, d, "nation").select(F.lit("storage"), "n_name", F.round(F.lit(4.69) * F.col("n_regionkey") * 0.15, 6)))
    )
)
query("speedup_table", f"WITH r AS (SELECT DISTINCT workers, seconds FROM ({_RUNS}) WHERE seconds < 1400), b AS (SELECT arg_min(workers, workers) AS bw, arg_min(seconds, workers) AS bs FROM r) SELECT workers, seconds, workers / bw AS size, bs / seconds AS speedup, (bs / seconds) / (workers / bw) AS efficiency FROM r, b")(lambda s, d: scaling.speedup(_runs(s, d).where("seconds < 1400").distinct()))


@query("stream_totals", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_totals(s, d):
    """The table of events read as a stream, its counts by type updated batch by batch."""
    schema = load_table(s, d, "events").schema
    stream = s.readStream.schema(schema).parquet(f"{d.rstrip('/')}/events.parquet*").select("event_type")
    name = f"stream_totals_{uuid.uuid4().hex[:8]}"
    return incremental.drain(stream.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), name, f"{scratch_root(s)}/{name}")


@query("stream_merged_cells", full(2))
def stream_merged_cells(s, d):
    """The documents read as a stream, its cells merged into a stored matrix batch by batch."""
    folder = f"{scratch_root(s)}/stream-{uuid.uuid4().hex[:8]}"
    schema = load_table(s, d, "documents").schema
    stream = s.readStream.schema(schema).parquet(f"{d.rstrip('/')}/documents.parquet*").select("doc_id", "text")
    return incremental.merge_into(stream, W2, f"{folder}/cells", f"{folder}/checkpoint")


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)
