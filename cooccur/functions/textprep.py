"""Text to tokens: markup removal, tokenising, stopwords, natural units.  All narrow, JVM-side columns."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A token is a maximal run of letters and digits.
TOKEN = r"[\p{L}\p{N}]+"
#: Common English function words, for callers that ask for their removal.
STOPWORDS_EN = (
    "a an and are as at be by for from has have he her his i in is it its not of on or she that the their they this to was were which will with you"
).split()
_UNITS = {"sentence": r"[.!?]+\s+|\n+", "line": r"\n", "document": None}


def strip_markup(html: Column) -> Column:
    """Text of a page: comments, scripts, styles and tags go, the five named entities and spaces are resolved."""
    out = F.regexp_replace(html, r"(?s)<!--.*?-->", " ")
    for tag in ("script", "style"):
        out = F.regexp_replace(out, rf"(?is)<{tag}\b.*?</{tag}\s*>", " ")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    for name, sign in (("nbsp", " "), ("lt", "<"), ("gt", ">"), ("quot", '"'), ("apos", "'"), ("#39", "'"), ("amp", "&")):
        out = F.replace(out, F.lit(f"&{name};"), F.lit(sign))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def tokenise(text: Column, pattern: str = TOKEN, lower: bool = True) -> Column:
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(pattern), F.lit(0))


def drop_stopwords(tokens: Column, words: Sequence[str]) -> Column:
    """Tokens without the words, in order: distances are taken afterwards."""
    stop = F.array(*[F.lit(w) for w in words]).cast("array<string>")
    return F.filter(tokens, lambda t: ~F.array_contains(stop, t))


def drop_stopwords_join(positions: DataFrame, words: DataFrame) -> DataFrame:
    """The relational form: an anti join of ``(doc_id, pos, term)`` with a list of terms."""
    return positions.join(words.select("term"), "term", "left_anti")


def units(text: Column, kind: str) -> Column:
    """Natural units of a text as an array of texts."""
    if kind not in _UNITS:
        raise ValueError(f"unknown unit {kind!r}")
    pattern = _UNITS[kind]
    return F.array(text) if pattern is None else F.split(text, pattern)


def token_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", stopwords: Sequence[str] = ()) -> DataFrame:
    """``(doc_id, tokens)``; a null text has no tokens."""
    tokens = F.coalesce(tokenise(F.col(text_col)), F.array().cast("array<string>"))
    if stopwords:
        tokens = drop_stopwords(tokens, stopwords)
    return docs.select(F.col(id_col).alias("doc_id"), tokens.alias("tokens"))


def unit_table(docs: DataFrame, kind: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, unit_no, tokens)`` of every unit with a token."""
    parts = docs.select(F.col(id_col).alias("doc_id"), F.posexplode_outer(units(F.col(text_col), kind)).alias("unit_no", "unit"))
    return parts.select("doc_id", "unit_no", tokenise(F.col("unit")).alias("tokens")).where(F.size("tokens") > 0)


def positions(tokens: DataFrame) -> DataFrame:
    """``(doc_id, pos, term)``, positions from 0."""
    rows = tokens.select("doc_id", F.posexplode_outer("tokens").alias("pos", "term"))
    return rows.where(F.col("term").isNotNull())


def unique(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """One document of each text, by a hash of 256 bits."""
    return docs.withColumn("_digest", F.sha2(text_col, 256)).dropDuplicates(["_digest"]).drop("_digest")
