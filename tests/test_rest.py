"""Probabilities, vocabulary, measures, prices, relational operators, streams, user code, SQL names, registry."""

import math
import os

import pytest
from pyspark.sql import functions as F

from cooccur import catalogue
from cooccur.functions import sqlsurface, textprep, udfs
from cooccur.functions.context import NeighbourSpec
from cooccur.operators import assoc, estimate, keyed, pairs, relational, stripes, vocab
from cooccur.plans import cost, experiments, measures, scaling, strategy
from cooccur.sources import packed, tables
from cooccur.streaming import incremental

from .conftest import SF

W2 = NeighbourSpec.window(2)


def frame(spark, docs):
    return spark.createDataFrame(list(enumerate(docs)), "doc_id long, tokens array<string>")


def test_probabilities(spark):
    cells = pairs.count(frame(spark, [list("abca")]), W2)
    p = {(r["w"], r["u"]): r["p"] for r in estimate.mle_from_cells(cells).collect()}
    q = {(r["w"], r["u"]): r["p"] for r in estimate.mle_from_stripes(stripes.rows(cells)).collect()}
    assert p == q and p["a", "b"] == 0.5
    for w in "abc":
        assert math.isclose(sum(v for (a, _), v in p.items() if a == w), 1)


def test_smoothing(spark):
    t = frame(spark, [list("abab"), list("ac")])
    big, uni = estimate.bigrams(t), estimate.unigrams(t)
    asked = spark.createDataFrame([("a", "b"), ("a", "a"), ("z", "b")], "w string, u string")
    got = {(r["w"], r["u"]): r["score"] for r in estimate.backoff_scores(asked, big, uni).collect()}
    assert math.isclose(got["a", "b"], 2 / 3) and math.isclose(got["a", "a"], 0.4 * 3 / 6) and math.isclose(got["z", "b"], 0.4 * 2 / 6)
    assert estimate.ngrams(t, 3).agg(F.sum("c")).first()[0] == 2
    assert all(0 < r["p"] < 1 for r in estimate.additive(big, 0.5, 3).collect())
    assert all(0 < r["p"] <= 1 for r in estimate.interpolated(big).collect())


def test_mle_of_any_columns(spark):
    df = spark.createDataFrame([("x", 1), ("x", 1), ("x", 2), (None, 1)], "k string, v int")
    got = {(r["a"], r["b"]): r["p"] for r in estimate.mle(df, F.col("k"), F.col("v")).collect()}
    assert got == {("x", 1): pytest.approx(2 / 3), ("x", 2): pytest.approx(1 / 3)}


def test_association(spark):
    cells = spark.createDataFrame([("a", "b", 3), ("b", "a", 3), ("a", "c", 1), ("c", "a", 1)], "w string, u string, c long")
    pmi = {(r["w"], r["u"]): r["pmi"] for r in assoc.pmi(cells).collect()}
    assert math.isclose(pmi["a", "b"], math.log2(3 * 8 / (4 * 3)))
    assert [r["u"] for r in assoc.topk(cells, 1).where("w = 'a'").collect()] == ["b"]
    near, wide = assoc.cosine_topk(cells, 2, most_degree=1)
    assert wide.count() == 1 and {(r["w"], r["v"]) for r in near.collect()} == set()
    near, wide = assoc.cosine_topk(cells, 2)
    assert {(r["w"], r["v"], r["cosine"]) for r in near.collect()} == {("b", "c", 1.0), ("c", "b", 1.0)}
    assert all(r["llr"] > -1e-9 for r in assoc.log_likelihood(cells).collect())


def test_cosine_over_wide_columns(spark):
    rows = [(f"w{i}", "all", 1 + i % 3) for i in range(1100)] + [("w0", "x", 2), ("w1", "x", 5), ("w2", "x", 1)]
    near, wide = assoc.cosine_topk(spark.createDataFrame(rows, "w string, u string, c long").where("w in ('w0', 'w1', 'w2') or c = 1"), 2, block=50)
    few, _ = assoc.cosine_topk(spark.createDataFrame(rows, "w string, u string, c long"), 1)
    got = {(r["w"], r["v"]): r["cosine"] for r in near.where("w in ('w0', 'w1', 'w2')").collect()}
    assert wide.count() == 0 and got["w0", "w1"] == pytest.approx(12 / math.sqrt(5 * 29))
    assert few.count() == 1100


def test_cosine_query_and_sql_take_wide_columns(spark, tmp_path):
    """The SQL once left out columns of more than 1,000 rows; here the word of all texts has 1,050."""
    duckdb = pytest.importorskip("duckdb")
    rows = [(i, f"all w{i}") for i in range(1050)] + [(2000, "w0 x"), (2001, "w1 x")]
    spark.createDataFrame(rows, "item_id long, text string").coalesce(1).write.parquet(str(tmp_path / "benchmark.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW benchmark AS SELECT * FROM read_parquet('{tmp_path}/benchmark.parquet/*.parquet')")
    want = sorted(con.execute(catalogue.oracle_sql()["cosine_topk"]).fetchall())
    got = sorted(tuple(r) for r in catalogue.queries()["cosine_topk"](spark, str(tmp_path)).collect())
    assert len(got) == len(want) == 3 * 1050 + 2 and [r[:2] + r[3:] for r in got] == [r[:2] + r[3:] for r in want]
    assert [r[2] for r in got] == pytest.approx([r[2] for r in want])


def test_vocabulary(spark, tmp_path):
    t = frame(spark, [list("abca"), list("bb"), []])
    v = vocab.build(t)
    assert [(r["term"], r["term_id"], r["freq"]) for r in v.orderBy("term_id").collect()] == [("b", 0, 3), ("a", 1, 2), ("c", 2, 1)]
    for how in ("auto", "broadcast", "merge", "shuffle_hash"):
        codes = vocab.encode(t, v, how)
        assert {r["doc_id"]: r["ids"] for r in codes.collect()} == {0: [1, 0, 2, 1], 1: [0, 0]}
    assert {r["doc_id"]: r["tokens"] for r in vocab.decode(codes, v).collect()} == {0: list("abca"), 1: list("bb")}
    assert {r["term"] for r in vocab.select(v, min_freq=2, max_share=0.4).collect()} == {"a"}
    packed.write_packed(codes, str(tmp_path / "packed"), 2)
    assert packed.read_packed(spark, str(tmp_path / "packed")).count() == 2
    packed.write_cells(pairs.count(t, W2), str(tmp_path / "cells"))
    assert {(r["u"], r["c"]) for r in packed.read_row(spark, str(tmp_path / "cells"), "c").collect()} == {("a", 2), ("b", 1)}
    assert vocab.coverage(v).orderBy(F.desc("band")).first()["covered"] == 1


def test_measures(spark):
    t = frame(spark, [["a", "b"], ["b", "a"]])
    assert measures.combined_pairs(t, W2, 1).first()[0] == 2 and measures.combined_pairs(t, W2, 2).first()[0] == 4
    assert measures.combined_stripes(t, W2, 1).first()[0] == 2 and measures.combined_stripes(t, W2, 2).first()[0] == 4
    assert measures.stripe_emissions(frame(spark, [list("abca"), ["a"], []]), W2).first()[0] == 4
    assert measures.model_bytes(10) == 120
    records, size = measures.shuffled(spark, lambda: pairs.count(t, W2, combine="off").collect())
    assert records == 4 and size > 0
    assert measures.sketch_counts(t, ["a", "b"]) == {"a": 2, "b": 2}
    assert measures.timed(lambda: t, 1) > 0
    assert all(0 < n < 50 for n in measures.code_lines(pairs.count, stripes.count, stripes.merge).values())
    assert measures.row_quantiles(pairs.count(t, W2)).first()["quantiles"] == [1, 1, 1]


def test_known_counts_of_the_corpus(spark):
    t = textprep.token_table(tables.load_table(spark, SF, "documents").select("doc_id", "text"))
    assert measures.pair_emissions(t, W2).first()[0] == 312_414
    assert measures.stripe_emissions(t, W2).first()[0] == 78_402
    assert (measures.combined_pairs(t, W2, 8).first()[0], measures.combined_stripes(t, W2, 8).first()[0]) == (258_623, 37_160)


def test_prices(spark):
    runs = spark.createDataFrame([(10, 36_000), (100, 3_600), (400, 28_800)], "workers int, seconds long")
    got = {r["workers"]: r["usd"] for r in cost.instance_cost(runs, masters=0).collect()}
    assert got == {10: 10.0, 100: 10.0, 400: 320.0}
    assert got == {r["workers"]: r["usd"] for r in cost.price_runs(runs, cost.price_card(spark), masters=0).collect()}
    part = spark.createDataFrame([(20, 3_700)], "workers int, seconds long")
    assert cost.instance_cost(part, "whole_hour").first()["usd"] >= cost.instance_cost(part).first()["usd"]
    jobs = spark.createDataFrame([(1.0, 2, 1), (1.0, 3, 1)], "gb double, runs int, months int")
    assert [r["choice"] for r in cost.placement(jobs).orderBy("runs").collect()] == ["send", "keep"]
    tiers = spark.createDataFrame([(0.0, 2.0, "short"), (2.0, 99.0, "long")], "from_hour double, to_hour double, tier string")
    assert {r["tier"] for r in cost.price_tiers(runs, tiers).collect()} == {"short", "long"}
    assert cost.transfer_cost(10) == pytest.approx(1.0) and cost.storage_cost(10, 2) == pytest.approx(3.0)


def test_scaling(spark):
    runs = spark.createDataFrame([(20, 100.0), (40, 50.0), (80, 25.0)], "workers int, seconds double")
    assert {r["speedup"] for r in scaling.speedup(runs).collect()} == {1.0, 2.0, 4.0}
    line = spark.createDataFrame([(float(x), 3.0 * x + 1) for x in range(5)], "x double, y double")
    fit = scaling.linear_fit(line, "x", "y").first()
    assert (round(fit["slope"], 9), round(fit["intercept"], 9), round(fit["r2"], 9)) == (3, 1, 1)


def test_strategy(spark):
    assert strategy.choose({"pairs": 400, "stripes": 100, "terms": 5}, W2) == "buffered"
    assert strategy.choose({"pairs": 400, "stripes": 100, "terms": 500}, W2) == "buffered"
    assert strategy.choose({"pairs": 200, "stripes": 200, "terms": 500}, NeighbourSpec(0, 1)) == "pairs"
    assert strategy.choose({"pairs": 0, "stripes": 0, "terms": 0}, W2) == "pairs"
    t = spark.createDataFrame([(1, ["a", "b", "a"]), (2, []), (3, None), (4, ["c"])], "doc_id long, tokens array<string>")
    assert strategy.estimate(t, W2) == {"pairs": measures.pair_emissions(t, W2).first()[0], "stripes": measures.stripe_emissions(t, W2).first()[0], "terms": 3}


def test_sweeps(spark):
    docs = spark.createDataFrame([(0, "a b a"), (50, "b c")], "doc_id long, text string")
    got = {r["pct"]: (r["docs"], r["tokens"], r["emissions"], r["cells"]) for r in experiments.corpus_sweep(docs, (10, 60)).collect()}
    assert got == {10: (1, 3, 6, 3), 60: (2, 5, 8, 5)}
    sizes = {r["m"]: (r["emissions"], r["cells"]) for r in experiments.window_sweep(textprep.token_table(docs), 2).collect()}
    assert sizes == {1: (6, 4), 2: (8, 5)}
    assert experiments.grid(spark, m=[1, 2], algo=["a"]).count() == 2


def test_relational(spark):
    ev = spark.createDataFrame([(1, "2024-01-01 00:00:00", 7, "a", 1.0), (2, "2024-01-01 00:00:10", 7, "b", 2.0), (3, "2024-01-01 00:01:00", 7, "a", 3.0)], "event_id long, t string, user_id long, event_type string, value double")
    ev = ev.withColumn("ts", F.to_timestamp("t"))
    assert {(r["a"], r["b"]): r["c"] for r in relational.transitions(ev, "user_id", ["ts"], "event_type").collect()} == {("a", "b"): 1, ("b", "a"): 1}
    near = relational.interval_join(ev, ev, "user_id", "ts", 30).select("l.event_id", F.col("r.event_id").alias("r")).collect()
    assert {tuple(r) for r in near} == {(1, 1), (1, 2), (2, 2), (3, 3)}
    last = relational.asof(ev.where("event_type = 'a'").select("event_id", "user_id", "ts"), ev.where("event_type = 'b'"), "user_id", "ts", "value")
    assert {r["event_id"]: r["asof_value"] for r in last.collect()} == {1: None, 3: 2.0}
    assert [r["recent"] for r in relational.events_within(ev, "user_id", "ts", 20).orderBy("event_id").collect()] == [1, 2, 1]


def test_keyed(spark):
    df = spark.createDataFrame([(1, "x y"), (2, "x")], "id long, s string")
    mapper = F.transform(F.split("s", " "), lambda w: F.struct(w.alias("key"), F.lit(1).alias("value")))
    for how in ("partial", "off"):
        assert {r["key"]: r["value"] for r in keyed.run(df, mapper, F.sum, how).collect()} == {"x": 2, "y": 1}
    got = keyed.run(df, mapper, lambda g: g.groupby("key", as_index=False)["value"].sum(), schema="key string, value long")
    assert {r["key"]: r["value"] for r in got.collect()} == {"x": 2, "y": 1}


def test_user_code_and_sql(spark):
    sqlsurface.register_all(spark, SF)
    assert spark.sql("SELECT w, u FROM neighbour_pairs(array('a', 'b', 'c'), 1)").count() == 4
    assert spark.sql("SELECT cooc_pmi(2, 2, 2, 4) AS p, cooc_tokens('Ab, c') AS t").first() == (1.0, ["ab", "c"])
    df = spark.createDataFrame([("a b",), (None,)], "s string")
    assert [r[0] for r in df.select(udfs.tokenizer(str.split)("s")).collect()] == [["a", "b"], []]
    maps = spark.createDataFrame([("k", {"a": 1}), ("k", {"a": 2, "b": 1})], "k string, h map<string,bigint>")
    assert maps.groupBy("k").agg(udfs.merge_maps("h").alias("h")).first()["h"] == {"a": 3, "b": 1}


def test_markup(spark):
    page = "<html><!-- x --><script>bad()</script><STYLE>b{}</STYLE><p>Tom &amp; <b>Jo</b>&nbsp;ok &lt;3</p>"
    df = spark.createDataFrame([(page,)], "h string")
    assert df.select(textprep.strip_markup(F.col("h"))).first()[0] == "Tom & Jo ok <3"


def test_sources(spark, tmp_path):
    (tmp_path / "a.txt").write_text("one two\nthree")
    assert tables.read_text(spark, str(tmp_path / "a.txt")).count() == 1
    assert tables.read_text(spark, str(tmp_path / "a.txt"), "line").count() == 2
    docs = tables.load_table(spark, SF, "documents")
    docs.limit(5).write.json(str(tmp_path / "j"))
    assert tables.read_corpus(spark, str(tmp_path / "j"), "json", "doc_id long, text string").count() == 5
    assert tables.fraction(docs, "doc_id", 10).where("doc_id % 100 >= 10").count() == 0
    assert tables.subcorpus(docs, lang="en").where("lang <> 'en'").count() == 0
    assert tables.sample(docs, 0.5, 1).count() < docs.count()
    assert textprep.unique(docs).count() == docs.select("text").distinct().count()


def test_streams(spark, tmp_path):
    docs = tables.load_table(spark, SF, "documents").select("doc_id", "text").where("doc_id < 40")
    docs.repartition(3).write.parquet(str(tmp_path / "docs"))
    stream = incremental.read_stream(spark, str(tmp_path / "docs"), "doc_id long, text string")
    got = incremental.drain(incremental.cells(stream, W2), "stream_cells", str(tmp_path / "c1"))
    assert stripes.same(got, pairs.count(textprep.token_table(docs), W2))
    events = tables.load_table(spark, SF, "events")
    schema = events.schema.simpleString()[7:-1].replace(":", " ")
    events.repartition(1).write.parquet(str(tmp_path / "ev"))
    own = lambda: incremental.read_stream(spark, str(tmp_path / "ev"), schema)
    spans = incremental.drain(incremental.windowed(own(), "1 day"), "stream_spans", str(tmp_path / "c2"))
    assert spans.agg(F.sum("n")).first()[0] == events.count()
    seen = incremental.drain(incremental.unique(own()), "stream_unique", str(tmp_path / "c3"), "append")
    assert seen.count() == events.select("event_id").distinct().count()
    moves = incremental.drain(incremental.transitions(own()), "stream_moves", str(tmp_path / "c4"), "append")
    want = relational.transitions(events, "user_id", ["ts", "event_id"], "event_type")
    assert moves.groupBy("a", "b").agg(F.sum("n").alias("c")).exceptAll(want).count() == 0


def test_registry():
    names = set(catalogue.queries())
    assert set(catalogue.oracle_sql()) <= names and len(names) > 70
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    rest = [os.path.join(d, f) for d, _, files in os.walk(os.path.join(root, "cooccur")) if "/llm" not in d for f in files if f.endswith(".py")]
    assert not [p for p in rest if "cooccur.llm" in open(p).read()]
