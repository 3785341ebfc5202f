"""Packed corpora, experiments, prices of data, stored matrices that streams keep up to date."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from cooccur import catalogue
from cooccur.functions import textprep
from cooccur.functions.context import NeighbourSpec
from cooccur.operators import estimate, pairs, relational, stripes
from cooccur.plans import cost, experiments, measures, scaling
from cooccur.plans.scratch import discard, materialize
from cooccur.sources import packed, tables
from cooccur.streaming import incremental

from .conftest import SF

W2 = NeighbourSpec.window(2)


def docs_of(spark, n=60):
    return tables.load_table(spark, SF, "documents").select("doc_id", "text").where(F.col("doc_id") < n)


def test_counting_on_codes(spark, tmp_path):
    t = textprep.token_table(docs_of(spark))
    known = packed.pack(t, str(tmp_path / "p"))
    codes = packed.coded_tokens(spark, str(tmp_path / "p"))
    assert codes.schema["tokens"].dataType.simpleString() == "array<int>"
    want = pairs.count(t, W2)
    for cells in (pairs.count(codes, W2), stripes.count(codes, W2), stripes.count(codes, W2, combine="buffer"), stripes.count(codes, W2, per="document")):
        assert stripes.same(packed.decoded_cells(cells, known), want)
    text, stored = docs_of(spark).agg(F.sum(F.octet_length("text"))).first()[0], packed.folder_bytes(spark, str(tmp_path / "p/documents"))
    assert 0 < stored < text


def test_merged_stripes_shrink_what_is_exchanged(spark):
    t = textprep.token_table(docs_of(spark, 200)).repartition(4)
    sent = {k: measures.shuffled(spark, lambda f=f: f(t).write.format("noop").mode("overwrite").save())[0] for k, f in {
        "pairs": lambda t: pairs.count(t, W2, combine="off"), "stripes": lambda t: stripes.count(t, W2), "buffered": lambda t: stripes.count(t, W2, combine="buffer"),
    }.items()}
    spread = measures.shuffled(spark, lambda: t.write.format("noop").mode("overwrite").save())[0]
    assert sent["pairs"] - spread == measures.pair_emissions(t, W2).first()[0]
    assert sent["stripes"] - spread == measures.stripe_emissions(t, W2).first()[0]
    assert sent["buffered"] < sent["stripes"] < sent["pairs"]


def test_intermediate_data(spark):
    t = spark.createDataFrame([(0, list("abab")), (1, list("ab")), (2, []), (3, None)], "doc_id long, tokens array<string>")
    rows = {r["form"]: r for r in experiments.intermediate_data(t, NeighbourSpec(0, 1), 2).collect()}
    assert {k: r["records"] for k, r in rows.items()} == {"pairs": 4, "pairs combined": 3, "stripes": 4, "stripes combined": 3}
    assert rows["pairs"]["bytes"] == measures.model_bytes(4) and rows["stripes"]["bytes"] == measures.model_bytes(4, 4)
    assert rows["stripes combined"]["bytes"] == measures.model_bytes(3, 3)
    assert rows["stripes"]["ratio"] == pytest.approx(measures.ratio(rows["stripes"]["bytes"], rows["pairs"]["bytes"]))


def test_timings_by_share_and_window(spark):
    runs = experiments.priced(experiments.timings(docs_of(spark), ("pairs", "stripes_buffered"), windows=(2, 3), pcts=(50, 100), runs=1), workers=4)
    rows = runs.collect()
    assert len(rows) == 8 and all(r["seconds"] > 0 and r["usd"] > 0 for r in rows)
    fits = scaling.linear_fit(runs, "emissions", "seconds", "algo").collect()
    assert {r["algo"] for r in fits} == {"pairs", "stripes_buffered"}


def test_prices(spark):
    sizes = spark.createDataFrame([("a", 2 * 10**9)], "source string, bytes long")
    row = cost.data_cost(sizes).first()
    assert (row["in_usd"], row["out_usd"], row["month_usd"]) == pytest.approx((cost.transfer_cost(2), cost.transfer_cost(0, 2), cost.storage_cost(2, 1)))


def test_larger_jobs_come_from_a_table(spark):
    df = catalogue.queries()["larger_job_price"](spark, SF)
    assert "lineitem.parquet" in df._jdf.queryExecution().executedPlan().toString()
    line = tables.load_table(spark, SF, "lineitem")
    assert df.count() == line.select("l_orderkey").distinct().count()
    for r in df.limit(20).collect():
        assert r["usd"] == pytest.approx(r["workers"] * 0.1 * r["seconds"] / 3600) and r["seconds"] % 28800 == 0


def test_trigrams_back_off(spark):
    t = spark.createDataFrame([(0, list("abcabd"))], "doc_id long, tokens array<string>")
    wanted = spark.createDataFrame([("a", "b", "c"), ("x", "b", "c"), ("x", "y", "a"), ("x", "y", "z")], "a string, w string, u string")
    got = {(r["a"], r["w"], r["u"]): r["score"] for r in estimate.backoff_trigrams(wanted, t).collect()}
    assert got == pytest.approx({("a", "b", "c"): 0.5, ("x", "b", "c"): 0.4 * 0.5, ("x", "y", "a"): 0.4 * 0.4 * 2 / 6, ("x", "y", "z"): 0.0})


def test_bands(spark):
    df = spark.createDataFrame([("x", float(i % 3), i) for i in range(8)], "g string, v double, k int")
    rows = df.select("k", *relational.bands("g", "v", "k", 2)).orderBy("k").collect()
    assert [r["band"] for r in rows] == [1, 1, 2, 1, 2, 2, 1, 2] and {r["second"] for r in rows[1:]} <= {3, None}


def test_stopwords_by_join(spark):
    t = textprep.token_table(spark.createDataFrame([(1, "the cat and the dog"), (2, None), (3, "the")], "doc_id long, text string"))
    words = spark.createDataFrame([("the",), ("and",)], "term string")
    got = textprep.drop_stopwords_join(textprep.positions(t), words)
    assert sorted((r["doc_id"], r["pos"], r["term"]) for r in got.collect()) == [(1, 1, "cat"), (1, 4, "dog")]


def test_stream_keeps_a_matrix_up_to_date(spark, tmp_path):
    docs_of(spark).repartition(3).write.parquet(str(tmp_path / "docs"))
    stream = incremental.read_stream(spark, str(tmp_path / "docs"), "doc_id long, text string")
    folder, mark = str(tmp_path / "cells"), str(tmp_path / "mark")
    got = incremental.merge_into(stream, W2, folder, mark)
    assert stripes.same(got, pairs.count(textprep.token_table(docs_of(spark)), W2))
    assert incremental.newest_version(spark, folder) == 2
    more = tables.load_table(spark, SF, "documents").select("doc_id", "text").where("doc_id BETWEEN 60 AND 80")
    more.coalesce(1).write.mode("append").parquet(str(tmp_path / "docs"))
    assert stripes.same(incremental.merge_into(stream, W2, folder, mark), pairs.count(textprep.token_table(docs_of(spark, 81)), W2))
    empty = tmp_path / "none"
    docs_of(spark, 0).write.parquet(str(empty))
    nothing = incremental.read_stream(spark, str(empty), "doc_id long, text string")
    assert incremental.merge_into(nothing, W2, str(tmp_path / "no-cells"), str(tmp_path / "no-mark")).count() == 0


def test_numbered_rows(spark, tmp_path):
    from pyspark.sql.streaming import StreamingQueryListener  # noqa: F401

    seen = []
    query = incremental.rate(spark, 7).writeStream.foreachBatch(lambda df, k: seen.append((k, df.count()))).option("checkpointLocation", str(tmp_path / "c")).trigger(processingTime="0 seconds").start()
    for _ in range(200):
        if len(seen) > 1:
            break
        query.awaitTermination(0.1)
    query.stop()
    assert len(seen) > 1 and {n for _, n in seen} == {7}


def test_superseded_tables_go(spark):
    import os

    table = materialize(spark.range(3).toDF("x"), "test")
    path = table.scratch_path.removeprefix("file://")
    assert os.path.exists(path)
    discard(table)
    assert not os.path.exists(path)


def test_missing_package_leaves_the_other_queries(monkeypatch):
    class Broken:
        @staticmethod
        def queries():
            raise ImportError("no such package")

        oracle_sql = queries

    monkeypatch.setattr(__spark_entry__, "_extra", Broken)
    with pytest.warns(UserWarning):
        assert "pairs_w2" in __spark_entry__.queries()
    with pytest.warns(UserWarning):
        assert "pairs_w2" in __spark_entry__.oracle_sql()
