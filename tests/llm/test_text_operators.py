"""Operators 3, 4, 5, 6, 7 and 10 against the public libraries, round trips and held-out accuracy."""

import hashlib
import math
import random
import zlib

import numpy as np
from cooccur import _tokenizer_assets as vocabularies
import pytest
from pyspark.sql import functions as F

from cooccur.llm import avi_media, language_id, lossless_jpeg, repair_store, string_kernel, token_counts, toxicity, transducer
from tests.conftest import SF

LONG = "Größe don't 🙂 " * 4000
TEXTS = [None, "", "a", "A b́ c", "it's <|endoftext|> <|endoftext|>x", "  \n\n\t ", "漢字かな交じり文 и текст", "\x1c\x85a　b", LONG, "1234567890 !!!...,,", "a", "İΣς"]


def odd_rows(spark, kind="string"):
    """Null and repeated ids, null and empty texts, a long text, and extra columns with the operators' own names."""
    rows = [(None if i == 3 else i % 9, t, "x", 1.0, 5) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, n_tokens string, score double, size int")


def by_text(df, docs):
    """Output rows by text, through position-free equality of ids: every input row has one."""
    assert df.count() == docs.count()
    return df.collect()


def test_counts_as_the_library(spark):
    from tokenizers import Tokenizer

    path = vocabularies.path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    docs = odd_rows(spark)
    got = token_counts.count_tokens(docs, path, vocabularies.PATTERN)
    texts = [r["text"] or "" for r in docs.collect()]
    want = sorted((len(t.encode()), len(library.encode(t, add_special_tokens=False).ids)) for t in texts)
    rows = by_text(got, docs)
    assert sorted((r["n_bytes"], r["n_tokens"]) for r in rows) == want
    assert all(r["over_limit"] == (r["n_tokens"] > 1024) for r in rows)
    assert token_counts.count_tokens(docs.limit(0), path, vocabularies.PATTERN).count() == 0
    counter = token_counts.TokenCounter(open(path, "rb").read(), vocabularies.PATTERN)
    draw = random.Random(5)
    for _ in range(1500):
        t = "".join(draw.choice("abcdeéñ漢🙂 \n\t'st,.!0 ") for _ in range(draw.randrange(40)))
        assert counter.count(t) == len(library.encode(t, add_special_tokens=False).ids)


def test_transducer_as_the_library(spark):
    import tiktoken

    path = vocabularies.path("byte_bpe_multi_50k.tiktoken")
    data = open(path, "rb").read()
    library = tiktoken.Encoding("own", pat_str=vocabularies.PATTERN, mergeable_ranks=transducer.parse_ranks(data), special_tokens={})
    docs = odd_rows(spark)
    rows = by_text(transducer.round_trip(docs, path, vocabularies.PATTERN), docs)
    want = []
    for r in docs.collect():
        ids = np.array(library.encode_ordinary(r["text"] or ""), "<u4")
        want.append((len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((r["text"] or "").encode()).hexdigest()))
    assert sorted((r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in rows) == sorted(want)
    coded = transducer.encode(docs, path, vocabularies.PATTERN)
    assert sorted(r["text"] for r in transducer.decode(coded, path, vocabularies.PATTERN).collect()) == sorted(r["text"] or "" for r in docs.collect())
    assert transducer.round_trip(docs.limit(0), path, vocabularies.PATTERN).count() == 0
    own = transducer.Codec(data, vocabularies.PATTERN)
    draw = random.Random(6)
    for _ in range(1500):
        t = "".join(draw.choice("abcdeéñ漢🙂 \n\t'st,.!0 ") for _ in range(draw.randrange(40)))
        assert np.frombuffer(own.encode(t), "<u4").tolist() == library.encode_ordinary(t)


def test_lookahead_is_bounded():
    ranks = {bytes([b]): b for b in range(256)} | {b"ab": 256, b"abc": 257, b"cd": 258}
    own = transducer.Transducer(ranks)
    assert own.encode(b"abcd") == [257, ord("d")] and own.encode(b"abxcd") == [256, ord("x"), 258]
    out = []
    for n, token in enumerate(own.stream(iter(b"ab" * 50)), 1):
        out.append(token)
    assert out == [256] * 50


def test_utf8_in_parts():
    data = "a£漢🙂é".encode() + b"\xff\xe2\x82" + "z".encode()
    for size in (1, 2, 3, 5):
        stream = transducer.Utf8Stream()
        parts = [stream.feed(data[i : i + size]) for i in range(0, len(data), size)]
        assert "".join([*parts, stream.close()]) == data.decode("utf-8", "replace")
    draw = random.Random(3)
    heads = [0x41, 0x7F, 0x80, 0x9F, 0xA0, 0xBF, 0xC1, 0xC2, 0xDF, 0xE0, 0xE1, 0xED, 0xEF, 0xF0, 0xF1, 0xF4, 0xF5, 0xFF]
    for _ in range(3000):
        data = bytes(draw.choice(heads) for _ in range(draw.randrange(9)))
        stream = transducer.Utf8Stream()
        assert "".join([*(stream.feed(bytes([b])) for b in data), stream.close()]) == data.decode("utf-8", "replace")
        try:
            whole = data.decode() is not None
        except UnicodeDecodeError:
            whole = False
        assert (transducer.Utf8Stream.state(data) == 0) == whole


def test_digest_is_of_the_bytes_that_ids_stand_for():
    own = transducer.Codec(open(vocabularies.path("byte_bpe_multi_50k.tiktoken"), "rb").read(), vocabularies.PATTERN)
    broken = np.array([own.table.index(bytes([b])) for b in b"a\xff\xe2b"], "<u4").tobytes()
    digest = hashlib.sha256()
    assert own.decode(broken, digest) == b"a\xff\xe2b".decode("utf-8", "replace")
    assert digest.hexdigest() == hashlib.sha256(b"a\xff\xe2b").hexdigest()


def test_repair_store(spark, tmp_path):
    from tokenizers import Tokenizer

    path = vocabularies.path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    docs = odd_rows(spark)
    shards = repair_store.write_shards(docs, path, str(tmp_path / "shards"))
    rows = sorted(repair_store.digest(shards).collect(), key=lambda r: r["start"])
    ids = [r["doc_id"] for r in rows]
    assert ids == sorted(ids, key=lambda i: (i is not None, i or 0))
    assert [r["start"] for r in rows] == np.cumsum([0, *[r["n_tokens"] for r in rows]])[:-1].tolist()
    want = [np.array([*library.encode(r["text"] or "", add_special_tokens=False).ids, 2], "<u4").tobytes() for r in docs.collect()]
    assert sorted((r["n_tokens"], r["ids_crc32"]) for r in rows) == sorted((len(w) // 4, zlib.crc32(w)) for w in want)
    assert sorted(r["ids"] for r in repair_store.read_documents(shards).collect()) == sorted(want)
    empty = repair_store.digest(repair_store.write_shards(docs.limit(0), path))
    assert empty.count() == 0
    ordered = spark.createDataFrame([(i, f"word{i % 7} and") for i in range(500)], "doc_id long, text string")
    out = repair_store.digest(repair_store.write_shards(ordered, path)).orderBy("start").collect()
    assert [r["doc_id"] for r in out] == list(range(500))


def test_grammar_round_trip():
    draw = np.random.default_rng(3)
    docs = [draw.integers(3, 9, draw.integers(0, 400)).astype(np.uint16).tobytes() for _ in range(60)]
    shard = repair_store.Shard(repair_store.pack(0, 0, list(range(60)), docs, 49_408))
    assert len(shard.rules) > 0 and len(shard.symbols) < sum(len(d) // 2 + 1 for d in docs)
    for i in (0, 7, 59):
        assert shard.document(i).tolist() == [*np.frombuffer(docs[i], np.uint16).tolist(), 2]
    assert (shard.expansions == [len(e) for e in repair_store._expansions(shard.rules, shard.base)]).all()


def test_lossless_frames():
    draw = np.random.default_rng(1)
    x = draw.integers(0, 256, (40, 24, 24)).astype(np.uint8)
    x[0], x[1], x[2, ::2] = 255, 0, 255
    assert (lossless_jpeg.decode(lossless_jpeg.encode(x)) == x).all()
    with pytest.raises(ValueError):
        lossless_jpeg.parse(b"nothing")


def test_media(spark):
    docs = odd_rows(spark)
    rows = by_text(avi_media.media_digest(docs), docs)
    want = []
    for r in docs.collect():
        payload, n = avi_media.pad(r["text"] or "")
        want.append((n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:])))
    assert sorted((r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in rows) == sorted(want)
    same = [r for r in rows if r["n_bytes"] == 1]
    assert len({(r["media_sha256"], r["feature"]) for r in same}) == 1
    media = avi_media.encode_texts(docs.where("doc_id = 8"))
    clips = avi_media.clips(media).orderBy("clip_no").collect()
    assert clips[0]["start_ms"] == 0 and clips[-1]["last_frame"] == -(-len(LONG.encode()) // 576) - 1
    assert all(a["last_frame"] + 1 == b["first_frame"] for a, b in zip(clips, clips[1:]))
    assert avi_media.media_digest(docs.limit(0)).count() == 0


def test_shots_are_found():
    flat = np.zeros((30, 24, 24), np.uint8)
    flat[10:20], flat[20:] = 120, 250
    assert avi_media.shots(flat) == [(0, 9), (10, 19), (20, 29)]
    frames, us = avi_media.read_avi(avi_media.write_avi(lossless_jpeg.encode(flat)))
    assert len(frames) == 30 and us == avi_media.FRAME_US and (lossless_jpeg.decode(frames) == flat).all()
    with pytest.raises(ValueError):
        avi_media.read_avi(b"RIFF")


def plain_shots(frames):
    """Shots told frame by frame: a cut where the histogram moves by LEAST and by half as much again as around it."""
    counts = [[sum(int(v) >> 4 == b for v in f.ravel()) for b in range(avi_media.BINS)] for f in frames]
    moves = [sum(abs(a - b) for a, b in zip(x, y)) for x, y in zip(counts, counts[1:])]
    cuts = []
    for i, d in enumerate(moves):
        near = [m for j, m in enumerate(moves) if j != i and abs(j - i) <= avi_media.AROUND]
        if d >= avi_media.LEAST and d > 1.5 * sum(near) / max(1, len(near)):
            cuts.append(i + 1)
    bounds = [0, *cuts, len(frames)]
    return [(a, b - 1) for a, b in zip(bounds, bounds[1:])] if len(frames) else []


def test_shots_against_plain_python():
    draw = np.random.default_rng(7)
    side = avi_media.SIDE
    for n in (0, 1, 2, 3, 9, 24):
        for _ in range(6):
            level = np.repeat(draw.integers(0, 200, n), 1)
            level[draw.random(n) < 0.6] = 90
            frames = (level[:, None, None] + draw.integers(0, 55, (n, side, side))).astype(np.uint8)
            assert avi_media.shots(frames) == plain_shots(frames)


@pytest.mark.parametrize("from_start", [False, True])
def test_a_file_of_another_writer(spark, from_start):
    """Unknown chunks, an audio stream, chunks of odd size, and an index that counts from the list or from the file's start."""
    import struct

    def chunk(name, data):
        return name + struct.pack("<I", len(data)) + data + b"\0" * (len(data) % 2)

    side = avi_media.SIDE
    samples = np.stack([np.full((side, side), v, np.uint8) for v in (10, 10, 10, 200, 200, 200)])
    frames = lossless_jpeg.encode(samples)
    head = chunk(b"LIST", b"hdrl" + chunk(b"avih", struct.pack("<I", 20_000) + b"\0" * 52)) + chunk(b"JUNK", b"x" * 7)
    movi, places = b"movi", []
    for frame in frames:
        places.append((b"00dc", len(movi), len(frame)))
        movi += chunk(b"00dc", frame)
        places.append((b"01wb", len(movi), 3))
        movi += chunk(b"01wb", b"abc")
    base = 12 + len(head) + 8 if from_start else 0
    index = b"".join(name + struct.pack("<III", 16, at + base, n) for name, at, n in places)
    body = b"AVI " + head + chunk(b"LIST", movi) + chunk(b"idx1", index)
    data = b"RIFF" + struct.pack("<I", len(body)) + body
    read, us = avi_media.read_avi(data)
    assert read == frames and us == 20_000
    df = spark.createDataFrame([(1, bytearray(data)), (2, None)], "doc_id long, media binary")
    got = [tuple(r) for r in avi_media.clips(df).collect()]
    assert got == [(1, 0, 0, 2, 0, 60, 10.0), (1, 1, 3, 5, 60, 120, 200.0)]


def test_language(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    held = language_id.fold_of(F.col("doc_id"), 3) == 1
    model = language_id.train(docs.where(~held))
    got = language_id.identify(docs.where(held), model).join(docs.select("doc_id", "lang"), "doc_id")
    assert got.where("lang = lang_pred").count() >= 0.97 * got.count()
    rows = language_id.identify(odd_rows(spark), model).collect()
    assert len(rows) == len(TEXTS) and all(0 <= r["score"] <= 1 for r in rows)
    assert sum(r["lang_pred"] == "und" for r in rows) == 4
    nothing = language_id.train(docs.where("false"))
    assert nothing is None and {r["lang_pred"] for r in language_id.identify(odd_rows(spark), nothing).collect()} == {"und"}


def plain_matcher(training, text):
    """Bits of a text by prediction by partial matching, told byte by byte with dictionaries."""
    order, folded = language_id.ORDER, lambda t: bytes(language_id.fold()[b] for b in b" " * language_id.ORDER + t.encode())
    counts = {}
    for t in map(folded, training):
        for i in range(order, len(t)):
            for k in range(order + 1):
                own = counts.setdefault(t[i - k : i], {})
                own[t[i]] = own.get(t[i], 0) + 1
    data, bits = folded(text), 0.0
    for i in range(order, len(data)):
        for k in range(order, -1, -1):
            own = counts.get(data[i - k : i])
            if own is None:
                continue
            total = sum(own.values()) + len(own)
            if data[i] in own:
                bits -= math.log2(own[data[i]] / total)
                break
            bits -= math.log2(len(own) / total)
        else:
            bits += 8
    return bits


def tree_of(training):
    codes = np.concatenate([c for c, _ in language_id.grams(training)])
    return language_id.Tree(*np.unique(codes, return_counts=True))


@pytest.mark.parametrize("block", [16, 1 << 20])
def test_code_lengths_against_a_plain_matcher(monkeypatch, block):
    monkeypatch.setattr(language_id, "BLOCK", block)
    draw = random.Random(4)
    made = lambda letters, n: ["".join(draw.choice(letters) for _ in range(draw.randrange(60))) for _ in range(n)]
    training = [made("abcABC 12\n", 12), made("абвéz ", 9), ["", "a"]]
    model = language_id.CodeLengths(["x", "y", "z"], [tree_of(t) for t in training])
    texts = ["", "a", "é漢🙂", *made("abcабвé 1漢", 40), "abc " * 60]
    got = model.lengths(texts)
    for text, row in zip(texts, got, strict=True):
        assert np.allclose(row, [plain_matcher(t, text) for t in training])
    names, scores = model.predict(texts)
    for text, name, score in zip(texts, names, scores, strict=True):
        want = [plain_matcher(t, text) for t in training]
        if any(map(str.isalpha, text)):
            assert want["xyz".index(name)] == pytest.approx(min(want)) and score == pytest.approx(1 / sum(2.0 ** (min(want) - w) for w in want))
        else:
            assert (name, score) == ("und", 0.0)
    assert model.predict([]) == ([], [])


def test_code_lengths_are_probabilities():
    tree = tree_of(["the cat sat on the mat", "тот кот"])
    for context in (b"the", b"he ", b"zzz", "от".encode()[:3]):
        number = int.from_bytes(context, "big")
        codes = np.array([number << 8 | b for b in range(256)], np.uint64)
        assert 0.2 < np.exp2(-tree.bits(codes)).sum() <= 1 + 1e-9


def test_languages_of_many_scripts_stay_apart(spark):
    """Forty made languages, more bytes than any one alphabet, each learned from a few texts; null languages, repeated rows and a long text."""
    draw = random.Random(8)
    letters = [chr(c) for c in range(0x400, 0x1000) if chr(c).isalpha()]
    alphabets = ["".join(letters[i : i + 20]) for i in range(0, 800, 20)]
    rows = [(i * 40 + j, " ".join("".join(draw.choice(letters) for _ in range(5)) for _ in range(30)), f"l{j:02d}") for i in range(6) for j, letters in enumerate(alphabets)]
    rows += [(9000, "no language", None), (9001, None, "l00")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language_id.train(docs)
    assert len(model.trees) == 40
    new = [(j, " ".join("".join(draw.choice(letters) for _ in range(5)) for _ in range(6)), f"l{j:02d}") for j, letters in enumerate(alphabets)]
    new += [(100, (alphabets[7] + " ") * 60_000, "l07"), new[0], new[0]]
    got = language_id.identify(spark.createDataFrame(new, "doc_id long, text string, lang string"), model).collect()
    want = {i: lang for i, _, lang in new}
    assert len(got) == len(new) and [(r["doc_id"], r["lang_pred"]) for r in got if r["lang_pred"] != want[r["doc_id"]]] == []
    assert language_id.identify(docs.limit(0), model).count() == 0


def test_kernel_against_enumeration():
    from itertools import combinations

    def slow(s, t):
        total = 0.0
        for a in combinations(range(len(s)), string_kernel.LENGTH):
            for b in combinations(range(len(t)), string_kernel.LENGTH):
                if [s[i] for i in a] == [t[j] for j in b]:
                    total += string_kernel.DECAY ** (a[-1] - a[0] + b[-1] - b[0] + 2)
        return total

    words = [("moron", "moron"), ("idiot", "idxiot"), ("clown", "clwon"), ("abc", "xyz"), ("aaaa", "aaa")]
    got = string_kernel.kernel(*[string_kernel.matrix([w[k] for w in words])[0] for k in (0, 1)])
    assert np.allclose(got, [slow(a, b) for a, b in words])


def test_kernel_of_short_words_gaps_and_scripts():
    marks = string_kernel.Landmarks(["ass", "scum", "дурак"])
    got = marks.values(["ass", "asses", "scxxum", "дурак", "китов", "ab", ""])
    assert np.isclose(got[0, 0], 1) and got[1, 0] > 0 and got[2, 1] > 0 and np.isclose(got[3, 2], 1)
    assert not got[4:].any()
    alphabet = [chr(c) for c in range(0x430, 0x450) if chr(c) != "й"]
    assert len(set(map(string_kernel.letter_code, alphabet))) == len(alphabet)
    assert toxicity.LEAST_LETTERS == string_kernel.LENGTH


def plain_values(word, mark):
    """Normalised kernel of a word of up to WIDTH letters and a landmark, by enumeration; 0 where too few close triples are shared."""
    from itertools import combinations

    def places(w):
        return [(p, tuple(map(string_kernel.letter_code, (w[i] for i in p)))) for p in combinations(range(len(w)), string_kernel.LENGTH)]

    def close(w):
        return [t for p, t in places(w) if all(b - a <= string_kernel.GAP + 1 for a, b in zip(p, p[1:]))]

    def product(s, t):
        return sum(string_kernel.DECAY ** (p[-1] - p[0] + q[-1] - q[0] + 2) for p, a in places(s) for q, b in places(t) if a == b)

    a, b = close(word), set(close(mark))
    shared = sum(t in b for t in a)
    need = min(len(b), max(string_kernel.COMMON, len(b) // string_kernel.SHARE))
    if not shared or shared < (len(a) if len(a) < string_kernel.COMMON else need):
        return 0.0
    return product(word, mark) / math.sqrt(product(word, word) * product(mark, mark))


def test_sentence_kernels_against_enumeration():
    draw = random.Random(6)
    names = ["moron", "scum", "дурак"]
    marks = string_kernel.Landmarks(names)
    texts = ["You mo-ron! A clean line\nand the sc_um of. it", "", "дуррак, s c u m", "nothing here"]
    assert toxicity.sentences("aa bb. cc\ndd! ee") == [["aa", "bb."], ["cc"], ["dd!"], ["ee"]]
    texts += ["".join(draw.choice("scumordn") for _ in range(draw.randrange(9))) for _ in range(300)]
    got, of = toxicity.pooled(marks, texts)
    want = []
    for i, text in enumerate(texts):
        for sentence in toxicity.sentences(text):
            row = [max((plain_values(w, m) for w in map(toxicity.plain, sentence) if w), default=0.0) for m in names]
            if any(row):
                want.append((i, row))
    assert of == [i for i, _ in want] and np.allclose(got, [row for _, row in want], atol=1e-6)
    whiten = toxicity.nystrom(marks)
    assert np.allclose(whiten.T @ marks.values(names) @ whiten, np.eye(whiten.shape[1]))


def test_machine_learns_from_sentences_of_toxic_documents():
    """Each toxic document has one bad sentence among many others; the machine finds which."""
    draw = random.Random(1)
    names = ["blockhead", "nitwit", "gardener"]
    marks = string_kernel.Landmarks(names)
    rows, bag = [], []
    for d in range(60):
        toxic = d % 2
        for k in range(6):
            word = draw.choice(["blockhead", "nitwit"]) if toxic and k == 2 else draw.choice(["garden", "gardens", "window"])
            values, _ = toxicity.pooled(marks, [word])
            rows += list(values)
            bag += [d if toxic else -1] * len(values)
    machine = toxicity.fit(names, np.array(rows), np.array(bag), 30)
    good, bad = machine.margins(["garden", "window"]), machine.margins(["blockhead", "nitwit", "nittwit"])
    assert (good < 0).all() and (bad > 0).all()


def test_toxicity_of_odd_tables(spark):
    docs = spark.createDataFrame([(i, f"page{'abcdefgh'[i % 8]}{'klmnopqrst'[i // 8]} " + ("nasty " if i % 2 else "kind ") + "end.", "x") for i in range(80)], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(80)] + [(1, None), (3, 1), (None, 1)], "doc_id long, toxic int")
    machine = toxicity.train(docs, labels)
    new = spark.createDataFrame([(1, "nasty " * 60_000), (2, "kind " * 60_000), (1, "nasty."), (1, "nasty."), (None, "nasty word")], "doc_id long, text string")
    assert sorted(r["predicted"] for r in toxicity.score(new, machine).collect()) == [0, 1, 1, 1, 1]
    assert toxicity.score(docs.limit(0), machine).count() == 0 and toxicity.clean(docs.limit(0), machine).count() == 0
    assert toxicity.train(docs.limit(0), labels) is None and toxicity.train(docs, labels.limit(0)) is None


def test_toxicity(spark):
    draw = random.Random(2)
    plain = ["table river stone window garden paper music letter".split()[draw.randrange(8)] + draw.choice("aeiou") for _ in range(60)]

    def text(bad):
        words = [draw.choice(plain) for _ in range(30)]
        for w in bad:
            words.insert(draw.randrange(30), w)
        return " ".join(words) + "."

    insults = ["blockhead", "nitwit", "dunderhead"]
    rows = [(i, text([draw.choice(insults) for _ in range(3)] if i % 3 == 0 else []), int(i % 3 == 0)) for i in range(300)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, x) for i, _, x in rows], "doc_id long, toxic int")
    machine = toxicity.train(docs, labels)
    new = [(1, text(["n.i.t.w.i.t", "block-head"])), (2, text([])), (3, text(["nit1wit", "blockhe4d"])), (4, text(["d u n d e r h e a d", "nitwit"])), (5, None), (6, "")]
    got = {r["doc_id"]: r for r in toxicity.score(spark.createDataFrame(new, "doc_id long, text string"), machine).collect()}
    assert [got[i]["predicted"] for i in range(1, 7)] == [1, 0, 1, 1, 0, 0]
    assert len(by_text(toxicity.score(odd_rows(spark), machine), odd_rows(spark))) == len(TEXTS)
    assert toxicity.clean(odd_rows(spark), machine).columns == odd_rows(spark).columns
    assert toxicity.clean(docs, machine).count() == 200
    assert toxicity.train(docs, labels.where("toxic = 0")) is None
    assert {r["score"] for r in toxicity.score(docs, None).collect()} == {0.0}
