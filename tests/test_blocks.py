"""Cells exchanged as compressed blocks."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from cooccur import catalogue
from cooccur.functions import context, textprep
from cooccur.functions.context import NeighbourSpec
from cooccur.operators import baselines, blocks, pairs, stripes
from cooccur.plans import measures
from cooccur.sources.tables import load_table

from .conftest import SF
from .test_cells import cells_of, loop

DOCS = [list("aaab"), [], None, ["x"], ["é", None, "a", "b", "é"], list("abcabcab")]


def frame(spark, docs=DOCS):
    return spark.createDataFrame(list(enumerate(docs)), "doc_id long, tokens array<string>")


def sent(spark, df):
    return measures.shuffled(spark, lambda: df.write.format("noop").mode("overwrite").save())[1]


@pytest.mark.parametrize("budget", [1, 3, blocks.BUFFER])
@pytest.mark.parametrize("route", ["row", "cell", "block"])
def test_cells_by_blocks(spark, route, budget):
    spec = NeighbourSpec(1, 2)
    want = {k: c for k, c in loop(DOCS, spec).items() if None not in k}
    assert cells_of(blocks.cells(frame(spark), blocks.window(spec), route, blocks=3, budget=budget)) == want


def test_whole_bad_arguments(spark):
    for bad in ({"route": "cell", "result": "rows"}, {"route": "x"}, {"result": "x"}):
        with pytest.raises(ValueError):
            blocks.cells(frame(spark), blocks.window(NeighbourSpec()), **bad)


def test_blocked_stripes_send_little(spark):
    """Once all elements of all stripes went through one exchange, and all cells through another."""
    t = textprep.token_table(load_table(spark, SF, "documents").select("doc_id", "text"))
    got = stripes.count_blocked(t, NeighbourSpec(), 16)
    plan = catalogue.queries()["stripes_blocked_cells"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1
    assert got.select("w", "u").distinct().count() == got.count() and got.groupBy("u").agg(F.countDistinct("block").alias("n")).where("n > 1").count() == 0
    assert sent(spark, got) < 0.5 * sent(spark, stripes.count(t, NeighbourSpec()))


@pytest.mark.parametrize(("name", "spec"), [("pairs_w6", NeighbourSpec.window(6)), ("stripes_w6_cells", NeighbourSpec.window(6))])
def test_wide_windows_send_little(spark, name, spec):
    """Once the exchange was of a row of words for each combined cell, or for each position's stripe."""
    t = textprep.token_table(load_table(spark, SF, "documents").select("doc_id", "text"))
    got = catalogue.queries()[name](spark, SF)
    assert stripes.same(got, pairs.count(t, spec))
    before = {"pairs_w6": pairs, "stripes_w6_cells": stripes}[name].count
    assert sent(spark, before(t, spec, combine="blocks")) < 0.5 * sent(spark, before(t, spec))
    with pytest.raises(ValueError):
        before(t, spec, combine="blocks", partitions=3)


@pytest.mark.parametrize("presence", [False, True])
def test_rows_of_units(spark, presence, monkeypatch):
    """Pairs of a unit's words are made a few at a time, summed within tasks and never exchanged one by one."""
    units = frame(spark, [*DOCS, list("abcdefgh") * 3, list("ab")])
    want = context.unit_cells(frame(spark, [[t for t in d or [] if t] for d in [*DOCS, list("abcdefgh") * 3, list("ab")]]), "presence" if presence else "occurrence")
    assert stripes.same(blocks.cells(units, blocks.units(presence), budget=5), want)
    rows = want.groupBy("w").agg(F.count(F.lit(1)).alias("cells"), F.sum("c").alias("c"))
    assert sorted(blocks.cells(units, blocks.units(presence), result="rows").collect()) == sorted(rows.collect())
    codes, docs = np.array([3, 1, 2, 1, -1, 2, 7]), np.array([0, 0, 0, 0, 0, 1, 1])
    whole = sorted(k for keys, _ in blocks.units(presence)(codes, docs) for k in keys.tolist())
    monkeypatch.setattr(blocks, "PAIRS", 2)
    assert sorted(k for keys, _ in blocks.units(presence)(codes, docs) for k in keys.tolist()) == whole
    for name in ("sentence_rows", "line_presence_rows", "turn_rows"):
        assert "Generate explode(bag" not in (plan := catalogue.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()) and "MapInArrow" in plan


@pytest.mark.parametrize(("budget", "groups"), [(3, 1), (20, 3), (blocks.BUFFER, 8)])
def test_units_by_groups_of_words(spark, budget, groups, monkeypatch):
    """Words of units are exchanged, not their pairs, of which some pass makes each once."""
    docs = [*DOCS, list("abcdefgh") * 3, list("ab"), list("hgfa"), list("xyzabc")]
    want = context.unit_cells(frame(spark, [[t for t in d or [] if t] for d in docs]), "presence").groupBy("w").agg(F.count(F.lit(1)).alias("cells"), F.sum("c").alias("c"))
    assert sorted(blocks.cells(frame(spark, docs), blocks.units(True), "unit", "rows", blocks=groups, budget=budget).collect()) == sorted(want.collect())


def test_line_presence_sends_words(spark):
    t = textprep.unit_table(load_table(spark, SF, "documents").select("doc_id", "text"), "line")
    before, now = blocks.cells(t, blocks.units(True), result="rows"), catalogue.queries()["line_presence_rows"](spark, SF)
    assert stripes.same(now.select("w", F.col("cells").cast("string").alias("u"), "c"), before.select("w", F.col("cells").cast("string").alias("u"), "c"))
    assert sent(spark, now) < 0.8 * sent(spark, before)


def test_least_distances_send_little(spark):
    t = textprep.token_table(load_table(spark, SF, "documents").select("doc_id", "text"))
    rows = context.emit_offsets(t, 6).groupBy("w", "u").agg(F.min("k").alias("k"))
    want = {r["k"]: r["count"] for r in rows.groupBy("k").count().collect()}
    near = blocks.cells(t, blocks.distances(6), "cell", "values", least=True)
    got = {r["value"]: r["cells"] for r in near.groupBy("value").agg(F.sum("cells").alias("cells")).collect()}
    assert got == want and sent(spark, near) < 0.5 * sent(spark, rows)


@pytest.mark.parametrize("spec", [NeighbourSpec(2, 2), NeighbourSpec(1, 2), NeighbourSpec(0, 3)])
def test_offset_join_sends_little(spark, spec):
    """Once a row of words for each offset of each position was exchanged for the join, and spilled."""
    odd = spark.createDataFrame([(d, i, t) for d, doc in enumerate(DOCS) for i, t in enumerate(doc or [])] + [(0, 1, "z"), (None, 0, "a"), (None, 1, "b")], "doc_id long, pos int, term string").where("term IS NOT NULL")
    t = textprep.positions(textprep.token_table(load_table(spark, SF, "documents").select("doc_id", "text")))
    for rows in (odd, odd.select(F.col("doc_id").cast("string").alias("doc_id"), "pos", "term"), t):
        assert stripes.same(baselines.offset_join(rows, spec), baselines.self_join(rows, spec))
    assert sent(spark, baselines.offset_join(t, spec)) < 0.5 * sent(spark, baselines.self_join(t, spec))
    assert cells_of(blocks.joined(odd, spec, budget=3)) == cells_of(baselines.self_join(odd, spec))
