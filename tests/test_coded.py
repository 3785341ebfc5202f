"""Counting on dense codes, and timings on them."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from cooccur.functions import textprep
from cooccur.functions.context import NeighbourSpec
from cooccur.operators import coded, pairs, stripes
from cooccur.plans import experiments, measures, scratch
from cooccur.sources.tables import fraction, load_table

from .conftest import SF

DOCS = [list("aaab"), [], None, ["x"], ["é", None, "a", "b", "é"], list("abcabcab"), list("ab") * 40]


def test_pack_is_one_to_one(spark):
    t = spark.createDataFrame(list(enumerate(DOCS)), "doc_id long, tokens array<string>")
    packed, bits = coded.pack(t, part_tokens=6, part_words=3)
    got = {r["doc_id"]: r["tokens"] for r in packed.collect()}
    assert sorted(got) == list(range(len(DOCS)))
    codes = {}
    for i, doc in enumerate(DOCS):
        words = [w for w in doc or [] if w is not None]
        assert len(words) == len(got[i]) and all(codes.setdefault(w, c) == c for w, c in zip(words, got[i], strict=True))
    assert len(set(codes.values())) == len(codes) and all(c < 1 << bits for c in codes.values())


@pytest.mark.parametrize("form", coded.FORMS)
@pytest.mark.parametrize("spec", [NeighbourSpec(2, 2), NeighbourSpec(1, 3), NeighbourSpec(0, 1)])
def test_forms_count_the_same(spark, form, spec):
    packed = spark.createDataFrame([(i, [ord(w) - 97 for w in d or [] if w in list("abcxyz")]) for i, d in enumerate(DOCS)], "doc_id long, tokens array<int>")
    want = pairs.count(packed, spec)
    for bits, held in ((5, 7), (31, coded.HELD)):
        assert stripes.same(coded.cells(packed, spec, form, bits, held), want)


def test_timed_runs_send_little(spark):
    """Once a row of words was exchanged for each emission or stripe, and files of all runs were kept."""
    docs = load_table(spark, SF, "documents").select("doc_id", "text")
    words = textprep.token_table(docs)
    packed, bits = coded.pack(words)
    w2 = NeighbourSpec()
    assert measures.pair_emissions(packed, w2).first() == measures.pair_emissions(words, w2).first()
    want = sorted(r["c"] for r in pairs.count(words, w2).select("c").collect())
    for form in coded.FORMS:
        got = coded.cells(packed, w2, form, bits)
        assert sorted(r["c"] for r in got.select("c").collect()) == want and got.select("w", "u").distinct().count() == len(want)
        before, now = (measures.shuffled(spark, lambda d=d: d.write.format("noop").mode("overwrite").save())[1] for d in (experiments.METHODS[form](words, w2), got))
        assert now < 0.7 * before, form
    root = scratch.scratch_root(spark)
    seen = set(os.listdir(root.removeprefix("file://")))
    experiments.timings(docs, ("pairs",), runs=1)
    assert set(os.listdir(root.removeprefix("file://"))) == seen
    assert spark.conf.get(experiments.CLEANUP) != "true"


ODD = [None, "", " .,;", "abc ABC a", "x", "Straße STRASSE İstanbul ΑΣ ΑΣ. ǅ", "été á", "中文字 한국어 ไทย हिन्दी", "𐐀𐐨 𝟘𝟙 😀x😀 a\U0001f600b", "x²½ Ⅷ ٣٤ a_b a-b a b", "﻿a​b­c\x00d", "a", "end é", "é start", "tail中", "文head", "ab " * 300]


@pytest.mark.parametrize("text", [1, 40, coded.TEXT])
def test_store_splits_like_spark(spark, text):
    """Once words went from Spark to Python one by one, and back as lists of codes for each timed run."""
    ids = [7 - 101 * i for i in range(len(ODD))]
    docs = spark.createDataFrame([*zip(ids, ODD, strict=True), (None, "a b c")], "doc_id long, text string")
    words = {r["doc_id"] % 100: r["tokens"] for r in textprep.token_table(docs).where("doc_id IS NOT NULL").collect()}
    blocks, bits = coded.store(docs, part_tokens=50, part_words=20, text=text)
    got = {}
    for r in blocks.collect():
        own, ends = coded._unpack(r["data"])[0].tolist(), np.cumsum(r["lengths"])
        got |= {d: own[end - n : end] for d, n, end in zip(r["draw"], r["lengths"], ends, strict=True)}
    assert set(got) == set(words)
    codes = {}
    for draw, want in words.items():
        assert len(got[draw]) == len(want)
        assert all(codes.setdefault(w, c) == c for w, c in zip(want, got[draw], strict=True))
    assert len(set(codes.values())) == len(codes) and max(codes.values()) < 1 << bits
    name = {c: w for w, c in codes.items()}
    for pct in (0, 60, 100):
        part = textprep.token_table(fraction(docs, "doc_id", pct))
        for spec in (NeighbourSpec(2, 2), NeighbourSpec(0, 3)) if text == 40 else ():
            for form in coded.FORMS:
                have = {(name[r["w"]], name[r["u"]]): r["c"] for r in coded.cells(blocks, spec, form, bits, 64, pct).collect()}
                assert have == {(r["w"], r["u"]): r["c"] for r in pairs.count(part, spec).collect()}
        for m in (1, 4):
            assert experiments._emissions(blocks, (m,), (pct,)) == {(m, pct): measures.pair_emissions(part, NeighbourSpec.window(m)).first()[0]}
    scratch.discard(blocks)


def test_store_of_nothing(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    blocks, bits = coded.store(docs)
    assert bits == 1 and coded.cells(blocks, NeighbourSpec(), "pairs", bits).count() == 0
    assert experiments._emissions(blocks, (2,), (50, 100)) == {(2, 50): 0, (2, 100): 0}


@pytest.mark.parametrize("form", ["pairs", "stripes_buffered"])
def test_senders_hold_little(form):
    """Once a sender held five to six times the keys that it sorts, next to its whole chunk twice."""
    import tracemalloc

    import pyarrow as pa

    codes = np.random.default_rng(1).integers(0, 1 << 20, 1 << 19).astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(codes) + 1, 512), pa.int32()), pa.array(codes))
    batches = [pa.RecordBatch.from_arrays([lists.slice(k, 64)], names=["tokens"]) for k in range(0, len(lists), 64)]
    tracemalloc.start()
    sent = sum(b.num_rows for b in coded._send_cells(iter(batches), NeighbourSpec(), form, 20, 24, 1 << 20))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert sent == 24 and most < 4.5 * 8 * (1 << 20)
