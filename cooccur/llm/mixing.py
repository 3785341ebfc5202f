"""Operator 1: mixing sources to target weights by hash-threshold histograms.

Each document has a fixed 60-bit hash of its id and text.  A source that needs a
share of its words takes exactly the documents whose hash lies below a
threshold.  Thresholds come from nested histograms: words are summed by source
and the top hash digits, running sums find the bucket in which the budget ends,
and only the documents of that bucket are summed again by the next digits, until
the bucket is one hash value.  Documents are then filtered by comparison alone;
nothing is sorted.

A source whose target is k times its size and a rest takes every document k
times and those below the threshold once more.  Of the two thresholds around the
budget the nearer is taken, so a source misses its target by half a document at
most (rows of one id and text share a hash and move together).

Defined cases: a null or empty text has size 0 and takes 0; a null source is a
source of its own, last in order; null and repeated ids are allowed, and the
hash of a document doesn't depend on other rows, so reruns agree; an empty table
gives an empty result; other columns are not read by ``mix``.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cooccur.plans.scratch import materialize

from .common import documents

#: Weights by place of the source in order, repeating.
WEIGHTS = (5, 2, 1)
#: A source is taken this many times at most.
LIMIT = 3
#: Hash digits: bits in all and bits a histogram refines.
HASH_BITS, DIGIT_BITS = 60, 12
#: Sources up to which their thresholds are broadcast; beyond, documents are joined under a salt.
BROADCAST_SOURCES = 100_000
SALTS = 64
WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def document_hash(doc_id: Column, text: Column) -> Column:
    """60 bits of MD5 of the id and the text's own MD5: the same in any engine."""
    whole = F.concat_ws("|", F.coalesce(doc_id.cast("string"), F.lit("")), F.md5(F.coalesce(text, F.lit(""))))
    return F.conv(F.substring(F.md5(whole), 1, HASH_BITS // 4), 16, 10).cast("long")


def targets(totals: DataFrame, weights: Sequence[int] = WEIGHTS, limit: int = LIMIT) -> DataFrame:
    """``(source, source_size)`` to ``(source, source_size, target)``.

    The excess over ``limit`` times a source's size is shared again by weight until
    no source is above.  That fixed point is a water level: with sources ordered by
    limit over weight, those below the level get their limit and the others weight
    times level; it is the largest share that running sums give.  One row a source, whatever the data.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(int(w)) for w in weights])
    rows = totals.withColumn("weight", F.element_at(cycle, (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int")).cast("long"))
    rows = rows.withColumn("most", F.col("source_size") * limit)
    level = Window.orderBy((F.col("most") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before, after = level.rowsBetween(Window.unboundedPreceding, -1), level.rowsBetween(0, Window.unboundedFollowing)
    whole = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing).partitionBy()
    rows = rows.withColumn("share", (F.sum("source_size").over(whole) - F.coalesce(F.sum("most").over(before), F.lit(0))).cast("double") / F.sum("weight").over(after))
    rows = rows.withColumn("level", F.max(F.when(F.col("most") >= F.col("weight") * F.col("share"), F.col("share"))).over(whole))
    return rows.select("source", "source_size", F.least(F.col("most").cast("double"), F.col("weight") * F.col("level")).alias("target"))


def _same(a: str, b: str) -> Column:
    return F.col(a).eqNullSafe(F.col(b))


def thresholds(sized: DataFrame, plan: DataFrame) -> DataFrame:
    """Adds to each source of ``plan`` ``copies`` and ``cut``: documents with a hash below ``cut`` are taken once more.

    ``sized`` has ``source, size, h``.  Every level reads only (source, digit)
    sums; the rows carried between levels are one a source.
    """
    plan = plan.select(
        "*",
        F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long").alias("copies"),
    )
    # ``taken``: words of the hashes below ``low``; ``budget``: words still wanted besides whole copies
    state = materialize(plan.select("*", (F.col("target") - F.col("copies") * F.col("source_size")).alias("budget"), F.lit(0).cast("long").alias("taken"), F.lit(0).cast("long").alias("low")), "mix-level")
    small = state.count() <= BROADCAST_SOURCES
    keys = ["source", "source_size", "target", "copies", "budget", "taken", "low"]
    for level in range(HASH_BITS // DIGIT_BITS):
        shift = HASH_BITS - DIGIT_BITS * (level + 1)
        edge = state.select(F.col("source").alias("edge_source"), "low")
        if small:
            edge = F.broadcast(edge)
        inside = sized if level == 0 else sized.join(
            edge, _same("source", "edge_source") & (F.shiftright("h", shift + DIGIT_BITS) == F.shiftright("low", shift + DIGIT_BITS))
        ).select("source", "size", "h")
        sums = inside.groupBy("source", F.shiftright("h", shift).alias("digit")).agg(F.sum("size").alias("words"), F.count(F.lit(1)).alias("docs"), F.min("h").alias("least"), F.max("h").alias("most_h"))
        run = Window.partitionBy("source").orderBy("digit")
        sums = sums.withColumn("upto", F.sum("words").over(run))
        sums = sums.select(F.col("source").alias("digit_source"), "digit", "words", "upto", "least", "most_h")
        found = state.select(*keys).join(sums, _same("source", "digit_source") & (F.col("taken") + F.col("upto") > F.col("budget")), "left")
        first = F.min_by(F.struct("digit", "words", "upto", "least", "most_h"), "digit").alias("edge")
        found = found.groupBy(*keys).agg(first).select(
            *keys[:-2],
            # no bucket reaches beyond the budget: all of what is left is taken
            F.when(F.col("edge").isNull(), F.col("taken")).otherwise(F.col("taken") + F.col("edge.upto") - F.col("edge.words")).alias("taken"),
            F.when(F.col("edge").isNull(), F.col("low")).otherwise(F.shiftleft("edge.digit", shift)).alias("low"),
            F.coalesce(F.col("edge.words"), F.lit(0)).alias("edge_words"),
            F.col("edge.least").alias("least"),
            (F.col("edge.least") < F.col("edge.most_h")).alias("open"),
        )
        state = materialize(found, "mix-level")
        if not state.where("open").limit(1).count():
            break
    nearer = (F.col("budget") - F.col("taken")) * 2 > F.col("edge_words")
    return state.select(
        "source", "source_size", "target", "copies",
        F.when(F.col("budget") <= 0, F.lit(-1)).when(nearer, F.col("least")).otherwise(F.col("least") - 1).alias("cut"),
    )


def sized_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    return docs.select(
        F.col(id_col), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"),
        document_hash(F.col(id_col), F.col(text_col)).alias("h"),
    )


def attach(rows: DataFrame, plan: DataFrame, sources: int) -> DataFrame:
    """Each document with its source's plan: by broadcast up to a checked number of sources, else under a salt."""
    right = plan.withColumnRenamed("source", "plan_source")
    if sources <= BROADCAST_SOURCES:
        return rows.join(F.broadcast(right), _same("source", "plan_source")).drop("plan_source")
    left = rows.withColumn("salt", F.pmod(F.col("h"), F.lit(SALTS)))
    right = right.withColumn("plan_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return left.join(right, _same("source", "plan_source") & (F.col("salt") == F.col("plan_salt"))).drop("plan_source", "salt", "plan_salt")


def mix_plan(sized: DataFrame, weights: Sequence[int] = WEIGHTS, limit: int = LIMIT) -> tuple[DataFrame, int]:
    """``(source, source_size, target, copies, cut)`` and the number of sources."""
    totals = materialize(sized.groupBy("source").agg(F.sum("size").alias("source_size")), "mix-totals")
    return thresholds(sized, targets(totals, weights, limit)), totals.count()


def times() -> Column:
    """How often a document is taken."""
    return F.col("copies") + F.when((F.col("cut") >= 0) & (F.col("h") <= F.col("cut")), 1).otherwise(0)


def mix(docs: DataFrame, weights: Sequence[int] = WEIGHTS, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """Per document: id, ``source``, ``size``, ``source_size``, ``target``, ``times`` and ``taken`` = size * times."""
    sized = materialize(sized_documents(docs, id_col, text_col, source_col), "mix-sized")
    plan, sources = mix_plan(sized, weights, limit)
    return attach(sized, plan, sources).select(
        id_col, "source", "size", "source_size", "target", times().alias("times"), (F.col("size") * times()).alias("taken")
    )


def mixed(docs: DataFrame, weights: Sequence[int] = WEIGHTS, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The rows of ``docs`` as often as the mix takes them, with all their columns; texts aren't shuffled."""
    key = (F.col(id_col), F.col(text_col))
    plan, sources = mix_plan(materialize(sized_documents(docs, id_col, text_col, source_col), "mix-sized"), weights, limit)
    rows = docs.select(F.struct("*").alias("row"), F.col(source_col).alias("source"), document_hash(*key).alias("h"))
    taken = attach(rows, plan, sources).where(times() > 0)
    return taken.select("row", F.explode(F.sequence(F.lit(1).cast("long"), times()))).select("row.*")


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|' || md5(coalesce(text, ''))), 1, 15) AS BIGINT) AS h
  FROM documents),
totals AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         CASE (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight
  FROM sized GROUP BY source),
shares AS (
  SELECT *, CAST(sum(source_size) OVER () - coalesce(sum(3 * source_size) OVER (ORDER BY 3 * source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE)
         / sum(weight) OVER (ORDER BY 3 * source_size / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS share
  FROM totals),
plan AS (
  SELECT source, source_size, least(CAST(3 * source_size AS DOUBLE), weight * (SELECT max(share) FROM shares WHERE 3 * source_size >= weight * share)) AS target
  FROM shares),
placed AS (
  SELECT s.*, p.source_size, p.target,
         CASE WHEN p.source_size > 0 THEN CAST(floor(p.target / p.source_size) AS BIGINT) ELSE 0 END AS copies,
         sum(size) OVER (PARTITION BY s.source ORDER BY h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto,
         sum(size) OVER (PARTITION BY s.source, h) AS own
  FROM sized s JOIN plan p ON s.source IS NOT DISTINCT FROM p.source)
SELECT doc_id, size, source_size, target,
       CAST(size * (copies + CASE
         WHEN upto <= target - copies * source_size THEN 1
         WHEN upto - own <= target - copies * source_size AND (target - copies * source_size - (upto - own)) * 2 > own THEN 1
         ELSE 0 END) AS BIGINT) AS taken
FROM placed
"""

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op1_mix_sources": op1_mix_sources}
ORACLE_SQL: dict[str, str] = {"op1_mix_sources": ORACLE}
