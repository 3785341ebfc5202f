"""Worked examples, equivalence of methods, symmetry, conservation, edge cases."""

from collections import Counter

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from cooccur.functions import context, textprep
from cooccur.functions.context import NeighbourSpec
from cooccur.operators import baselines, estimate, pairs, stripes
from cooccur.plans import measures, strategy
from cooccur.sources.tables import load_table

from .conftest import SF

W2 = NeighbourSpec.window(2)


def frame(spark, docs):
    return spark.createDataFrame(list(enumerate(docs)), "doc_id long, tokens array<string>")


def cells_of(df):
    return Counter({(r["w"], r["u"]): r["c"] for r in df.collect()})


def loop(docs, spec):
    out = Counter()
    for words in docs:
        for i, w in enumerate(words or []):
            for k in spec.offsets:
                if 0 <= i + k < len(words):
                    out[w, words[i + k]] += 1
    return out


METHODS = {
    "pairs": lambda t, s: pairs.count(t, s),
    "pairs_uncombined": lambda t, s: pairs.count(t, s, combine="off"),
    "stripes": lambda t, s: stripes.count(t, s),
    "stripes_buffered": lambda t, s: stripes.merge(stripes.buffered(stripes.local(t, s), budget=3)),
    "stripes_task": lambda t, s: stripes.merge(stripes.local(t, s, "task", budget=3)),
    "stripes_combined": lambda t, s: stripes.count(t, s, combine="buffer"),
    "stripes_hot": lambda t, s: stripes.count(t, s, hot=["a", "c"]),
    "stripes_combined_hot": lambda t, s: stripes.count(t, s, combine="buffer", hot=["a", "zz"]),
    "stripes_document": lambda t, s: stripes.count(t, s, per="document"),
    "blocked": lambda t, s: stripes.count_blocked(t, s, 4).groupBy("w", "u").agg(F.sum("c").alias("c")),
    "self_join": lambda t, s: baselines.self_join(textprep.positions(t), s),
    "offset_join": lambda t, s: baselines.offset_join(textprep.positions(t), s),
    "auto": strategy.count,
}


@pytest.mark.parametrize("method", METHODS)
def test_worked_example(spark, method):
    got = cells_of(METHODS[method](frame(spark, [list("abca"), ["a"], [], None]), W2))
    assert got == {("a", "b"): 2, ("a", "c"): 2, ("b", "a"): 2, ("b", "c"): 1, ("c", "a"): 2, ("c", "b"): 1}


def test_diagonal_and_upper(spark):
    t = frame(spark, [["a", "a"]])
    assert cells_of(pairs.count(t, W2)) == {("a", "a"): 2}
    assert cells_of(pairs.count(t, W2, shape="upper")) == {("a", "a"): 1}
    assert cells_of(pairs.mirror(pairs.count(t, W2, shape="upper"))) == {("a", "a"): 2}


def test_directed(spark):
    assert cells_of(pairs.count(frame(spark, [list("abc")]), NeighbourSpec(0, 1))) == {("a", "b"): 1, ("b", "c"): 1}


def test_bad_arguments(spark):
    t = frame(spark, [list("ab")])
    with pytest.raises(ValueError):
        NeighbourSpec.window(0)
    with pytest.raises(ValueError):
        pairs.count(t, NeighbourSpec(0, 1), shape="upper")
    with pytest.raises(ValueError):
        pairs.count(t, W2, combine="maybe")
    with pytest.raises(MemoryError):
        baselines.in_memory_matrix(t, W2, max_cells=1)


def test_stopwords_leave_before_distance(spark):
    df = spark.createDataFrame([(1, "a the b")], "doc_id long, text string")
    t = textprep.token_table(df, stopwords=["the"])
    assert cells_of(pairs.count(t, NeighbourSpec.window(1))) == {("a", "b"): 1, ("b", "a"): 1}


def test_methods_agree_on_the_corpus(spark):
    t = textprep.token_table(load_table(spark, SF, "benchmark").select(F.col("item_id").alias("doc_id"), "text")).cache()
    want = cells_of(pairs.count(t, W2))
    assert want == baselines.in_memory_matrix(t, W2)
    for make in METHODS.values():
        assert cells_of(make(t, W2)) == want
    assert cells_of(baselines.lead_form(textprep.positions(t), 2)) == want
    assert all(want[u, w] == c for (w, u), c in want.items())
    assert all(c % 2 == 0 for (w, u), c in want.items() if w == u)
    assert sum(want.values()) == measures.pair_emissions(t, W2).first()[0] == measures.emitted_records(t, W2).first()[0]


def test_windows_are_prefix_sums(spark):
    t = frame(spark, [list("abcab"), list("ba")])
    rows = pairs.windows_from_offsets(pairs.count_by_offset(t, 3))
    for m in (1, 2, 3):
        want = loop([list("abcab"), list("ba")], NeighbourSpec.window(m))
        got = Counter()
        for r in rows.where(F.col("m") <= m).orderBy("m").collect():
            got[r["w"], r["u"]] = r["c"]
        assert got == want


def test_additivity(spark):
    a, b = [list("abca"), list("cab")], [list("bb"), list("acb")]
    both = cells_of(stripes.add(pairs.count(frame(spark, a), W2), pairs.count(frame(spark, b), W2)))
    assert both == loop(a + b, W2)
    assert stripes.same(pairs.count(frame(spark, a), W2), stripes.count(frame(spark, a), W2))
    assert not stripes.same(pairs.count(frame(spark, a), W2), pairs.count(frame(spark, b), W2))


def test_rows_and_cells(spark):
    cells = pairs.count(frame(spark, [list("abca")]), W2)
    rows = stripes.rows(cells)
    assert cells_of(stripes.to_cells(rows)) == cells_of(cells)
    assert stripes.rows(cells, most=1).count() == 0
    short, long_ = stripes.rows(cells, most=2), stripes.long_cells(cells, 2)
    assert cells_of(stripes.to_cells(short)) + cells_of(long_) == cells_of(cells)
    want = {(r["w"], r["u"]): r["p"] for r in estimate.mle_from_cells(cells).collect()}
    assert {(r["w"], r["u"]): r["p"] for r in estimate.mle_from_stripes(stripes.rows(cells, most=1), stripes.long_cells(cells, 1)).collect()} == want
    assert stripes.dense(cells, ["a", "b"]).orderBy("w").first().asDict() == {"w": "a", "a": 0, "b": 2}


def test_null_tokens_and_batches_of_one_buffer(spark):
    docs = [["a", None, "b", "a"], [None], ["b", "a", "b"]] * 3
    t = frame(spark, docs).coalesce(1)
    want = cells_of(pairs.count(t, W2))
    for per, budget in (("task", 2), ("task", 10**6), ("document", 2), ("occurrence", 2)):
        assert cells_of(stripes.merge(stripes.local(t, W2, per, budget))) == want
    assert cells_of(stripes.merge(stripes.buffered(stripes.local(t, W2), 4))) == want


def test_hot_words(spark, monkeypatch):
    t = frame(spark, [list("aaab"), list("ac")])
    assert stripes.hot_words(t) == []
    monkeypatch.setattr(stripes, "HOT_COUNT", 3)
    assert stripes.hot_words(t) == ["a"]


def test_units(spark):
    docs = spark.createDataFrame([(1, "a b. b a a\nc"), (2, None), (3, "")], "doc_id long, text string")
    units = textprep.unit_table(docs, "sentence")
    assert cells_of(context.unit_cells(units)) == {("a", "b"): 3, ("b", "a"): 3, ("a", "a"): 2}
    assert cells_of(context.unit_cells(units, "presence")) == {("a", "b"): 2, ("b", "a"): 2}


def test_one_exchange_for_stripes(spark):
    t = textprep.token_table(load_table(spark, SF, "documents").select("doc_id", "text"))
    plan = stripes.count(t, W2)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1
    off = pairs.count(t, W2, combine="off")._jdf.queryExecution().executedPlan().toString()
    assert off.count("Exchange hashpartitioning") == 1 and off.index("partial_count") < off.index("Exchange")
    assert "ReadSchema: struct<text:string>" in plan


@settings(max_examples=12, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.lists(st.sampled_from("abcd"), max_size=9), min_size=1, max_size=4), st.integers(0, 3), st.integers(0, 3))
def test_any_tokens(spark, docs, before, after):
    if before + after == 0:
        return
    spec = NeighbourSpec(before, after)
    t = frame(spark, docs)
    assert cells_of(pairs.count(t, spec)) == cells_of(stripes.count(t, spec)) == loop(docs, spec)
    assert measures.pair_emissions(t, spec).first()[0] == sum(loop(docs, spec).values())
