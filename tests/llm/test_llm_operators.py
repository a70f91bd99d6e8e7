"""The corpus operators against brute force, exact round trips and SQL, on small and on awkward tables."""

import hashlib
import random
import zlib
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from grovejoin.llm import chat, licenses, media, packing, pieces, quality, queries, sharding, simhash, toxicity, warc
from tests.conftest import TINY, rows_of, same_as_sql

SMALL = "/root/testdata/sf0.01"
DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{TINY}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls anywhere, empty and long texts, ties, repeated rows, and columns that clash with the operators' own."""
    long = " ".join(f"word{k % 977} is" for k in range(6000)) + "."
    rows = [(1, "One two three four.", "en", "a", 4), (1, "One two three four.", "en", "a", 4), (2, None, None, None, None), (3, "", "en", "a", 0), (None, "no id at all", "en", "a", 1), (4, long, "en", "b", 9), (5, long + " x", "en", "b", 9), (6, " \n\t ", "en", "b", 9), (4, "other text same id", "en", None, 1)]
    made = spark.createDataFrame(rows, DOC)
    for name in ("score", "shard", "n", "size", "bucket", "row_key", "range", "fp", "_doc", "digest", "labels"):
        made = made.withColumn(name, F.lit("clash"))
    return made.cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOC)


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_equals_its_sql(spark, duck, name):
    same_as_sql(spark, duck, queries.queries()[name], queries.oracle_sql()[name])


# 1 packing


def test_cuts_cost_the_least():
    r = random.Random(1)
    for _ in range(200):
        places = sorted(r.sample(range(1, 60), r.randint(1, 12)))
        places = sorted({*places, *range(8, places[-1], 8)})
        cost = [r.choice((0, 3, 9)) for _ in places]
        cuts = packing.best_cuts(places, cost, 10)
        window = lambda n: (0 if n in (1, 2, 4, 8) else 10 - n) + packing.WINDOW_COST
        at, best = [0, *places], [0]
        for j in range(1, len(at)):
            best.append(min(best[i] + window(at[j] - at[i]) + cost[j - 1] for i in range(j) if at[j] - at[i] <= 10))
        spent = sum(window(b - a) + cost[places.index(b)] for a, b in zip([0, *cuts], cuts, strict=False))
        assert spent == best[-1] and cuts[-1] == places[-1]


def test_packing_holds_each_id_once(spark, docs, odd, none):
    path = queries.tokenizer_file()
    tokenizer = packing.Tokenizer(path)
    for table in (docs, odd):
        want = {}
        for r in table.select("doc_id", "text").collect():
            ids = [*tokenizer.loaded.encode(r["text"] or "", add_special_tokens=False).ids, packing.CLOSING]
            want.setdefault(r["doc_id"], []).append(ids)
        found = packing.pack_documents(table, path, run_tokens=50_000).collect()
        by_doc, by_window = {}, {}
        for p in found:
            by_doc.setdefault(p["doc_id"], []).append(p)
            by_window.setdefault(p["sequence_id"], []).append(p)
        assert by_doc.keys() == want.keys()
        for doc, texts in want.items():
            assert sum(p["length"] for p in by_doc[doc]) == sum(map(len, texts))
            if len(texts) == 1:
                at = 0
                for p in sorted(by_doc[doc], key=lambda p: p["start"]):
                    part = texts[0][at : at + p["length"]]
                    assert (p["start"], p["doc_tokens"], p["ids_crc32"]) == (at, len(texts[0]), zlib.crc32(np.array(part, "<u4").tobytes()))
                    at += p["length"]
        for window in by_window.values():
            at = 0
            for p in sorted(window, key=lambda p: p["offset"]):
                assert p["offset"] == at
                at += p["length"]
            assert at <= packing.WIDTH
    assert packing.pack_documents(none, path).count() == 0
    report = packing.window_report(packing.pack_documents(spark.read.parquet(f"{SMALL}/documents.parquet"), path)).first()
    assert report["padding"] < 0.002 * report["tokens"] and report["windows"] < 1.3 * report["tokens"] / packing.WIDTH


def test_packing_query_against_brute_force(spark, docs):
    """The registered query's rows: each document's ids, told by the library, lie in its pieces once and in order."""
    tokenizer = packing.Tokenizer(queries.tokenizer_file())
    found = {}
    for p in queries.op1_monotone_packing(spark, TINY).collect():
        found.setdefault(p["doc_id"], []).append((p["start"], p["length"], p["ids_crc32"], p["doc_tokens"]))
    rows = docs.select("doc_id", "text").collect()
    assert found.keys() == {r["doc_id"] for r in rows}
    for r in rows:
        ids = [*tokenizer.loaded.encode(r["text"] or "", add_special_tokens=False).ids, packing.CLOSING]
        at = 0
        for start, length, crc, total in sorted(found[r["doc_id"]]):
            assert (start, total, crc) == (at, len(ids), zlib.crc32(np.array(ids[at : at + length], "<u4").tobytes()))
            at += length
        assert at == len(ids)


def test_tokenizer_agrees_with_the_library():
    tokenizer = packing.Tokenizer(queries.tokenizer_file())
    texts = ["", "  ", "a\x1cb c\x1d", "Ünïcode É ﬁ ǅ İstanbul ΣΑΣ é <|endoftext|> don't I'LL 12ab <|startoftext|>z", "日本語 🙂 ½ x²", "Å K", "ab. cd, ef.\ngh,\nij.", "a!!. b", "x _. y", "a.. b", ". ,", "3. 4,5 6,", "it's. we'll, x", "a.\tb"]
    assert [np.frombuffer(x, "<u2").tolist() for x in tokenizer.encode_all(texts)] == [tokenizer.loaded.encode(t, add_special_tokens=False).ids for t in texts]


# 2 archive


def test_archive_gives_records_back(spark, tmp_path):
    rows = [(1, "u\r\n1", "<p>same</p>"), (7, "u2", "<p>same</p>"), (3, None, None), (4, "u4", ""), (5, "u5", "é WARC/1.1\r\n\r\n" * 3), (5, "u5", "é WARC/1.1\r\n\r\n" * 3), (None, "u6", "<p>same</p>")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("clash"))
    archive = warc.write_archive(pages)
    assert archive.blobs.count() == 3
    index = {(r["page_id"], r["record_type"]): r["refers_to"] for r in warc.read_index(archive).collect()}
    assert index == {(7, "response"): None, (1, "revisit"): 7, (None, "revisit"): 7, (4, "response"): None, (3, "revisit"): 4, (5, "response"): None, (5, "revisit"): 5}
    raw = warc.reconstruct(archive).collect()
    assert sorted((r["page_id"] or 0, bytes(r["raw"]).split(b"\r\n\r\n", 2)[2][:-4].decode()) for r in raw) == sorted((i or 0, h or "") for i, _, h in rows)
    warc.export_files(archive, str(tmp_path / "out"), records_per_file=2)
    back = warc.read_files(spark, str(tmp_path / "out"))
    want = sorted(bytes(r["raw"]) for r in warc.reconstruct(archive, full_payloads=False).collect())
    assert sorted(bytes(r["header"]) + bytes(r["block"]) + b"\r\n\r\n" for r in back.collect()) == want
    spoiled = archive.blobs.withColumn("payload", F.concat("payload", F.lit(b"!")))
    with pytest.raises(Exception, match="doesn't match its digest"):
        warc.verified_blobs(spoiled).collect()
    for wrong in (F.regexp_replace("header", "\\r\\nContent-Length: (\\d)", "\r\nContent-Length: 1$1"), F.regexp_replace("header", "sha1:.", "sha1:!")):
        with pytest.raises(Exception, match="a header and its payload disagree"):
            warc.read_index(warc.Archive(archive.headers.withColumn("header", wrong), archive.blobs)).collect()
    with pytest.raises(ValueError, match="isn't in the archive"):
        warc.read_index(warc.Archive(archive.headers, archive.blobs.limit(1)))
    ids = [r[0] for r in archive.headers.select(F.regexp_extract("header", "WARC-Record-ID: (.*?)\r", 1)).collect()]
    assert len(set(ids)) == len(ids) == len(rows)
    assert warc.read_index(warc.write_archive(pages.limit(0))).count() == 0


# 3 licenses


def test_templates_accept_what_their_pattern_does(spark, odd, none):
    import re

    r = random.Random(2)
    markup = "a {? b {*2} c ?} {d|e} {*1} f"
    auto, pattern = licenses.compile_template(markup), re.compile(licenses.template_regex(markup))
    for _ in range(3000):
        words = [r.choice("abcdef") for _ in range(r.randint(0, 9))]
        line = "".join(f"{w} " for w in words)
        want = any(pattern.match(line, k * 2) for k in range(len(words)))
        assert want == any(w in {x.decode() for x in auto.first_words} and auto.ends([x.encode() for x in words], k) is not None for k, w in enumerate(words)), words
    for bad in ("{*2} a", "{? a ?}", "{? a"):
        with pytest.raises(ValueError):
            licenses.compile_template(bad)
    found = licenses.Scanner(licenses.TEMPLATES).scan("(c) Permission is hereby granted, free of charge, to any person obtaining a copy of THIS software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:")
    assert found["labels"] == "mit" and found["score"] == 1.0
    assert licenses.Scanner(licenses.TEMPLATES).scan("permission is hereby granted to any person")["labels"] == ""
    for text, label in (
        ("This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.", "gpl,gpl-3.0"),
        ("This work is licensed under a Creative Commons Attribution 4.0 International License.", "cc-by-4.0"),
        ("Licensed under the Creative Commons Attribution-NonCommercial 4.0 licence", "cc-by-nc-4.0"), ("licensed under a creative commons attribution license", ""),
        ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "mpl-2.0"),
    ):
        assert licenses.Scanner(licenses.TEMPLATES).scan(text)["labels"] == label
    assert licenses.scan_documents(none).count() == 0


def plain_licenses(text):
    """The base columns by looking at every place of every phrase."""
    words = "".join(c.lower() if c.isascii() and c.isalpha() else c if c.isdigit() and c.isascii() or c > "\x7f" else " " for c in text or "").split(" ")
    words = [w for w in words if w]
    hits = [(k, label) for k in range(len(words)) for p, label in licenses.BASE.items() if words[k : k + len(p.split())] == p.split()]
    places = [k for k, _ in hits]
    return len(words), len(hits), min(places, default=None), max(places, default=None), ",".join(sorted({x for _, x in hits}))


def test_base_places_against_brute_force(spark, docs, odd):
    extra = spark.createDataFrame([(None, "CC BY cc by"), (70, "cc by " * 3 + "all rights reserved general public license\x00cc\tby"), (70, None)], "doc_id long, text string")
    for table in (docs.select("doc_id", "text"), odd.select("doc_id", "text"), extra):
        got = sorted(map(str, licenses.scan_documents(table).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels").collect()))
        keys = ("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")
        from pyspark.sql import Row

        assert got == sorted(str(Row(**dict(zip(keys, (r["doc_id"], *plain_licenses(r["text"])), strict=True)))) for r in table.collect())


def test_a_million_base_places_take_seconds():
    import time

    began = time.time()
    found = licenses.Scanner(licenses.TEMPLATES).scan("cc by " * 1_000_000)
    assert (found["n_base"], found["first_word"], found["last_word"]) == (1_000_000, 0, 1_999_998) and time.time() - began < 20


# 4 pieces


def test_lattice_finds_the_best_path_and_decodes(spark, docs, odd, none):
    import sentencepiece

    file = queries.tokenizer_file("piece_bpe_32k.model")
    held = pieces.Pieces(pieces.load_pieces(file))
    extra = spark.createDataFrame([(901, "Hello  world\n\nx\ty a.b c, d!! 日本 🙂 é ﬁ"), (902, "x" * 500 + " " + "ab" * 300), (903, " ")], "doc_id long, text string")
    table = docs.select("doc_id", "text").limit(40).unionByName(extra).unionByName(odd.filter("doc_id in (2, 3, 6)").select((F.col("doc_id") + 5000).alias("doc_id"), "text"))
    words = pieces.encode_vocabulary(table, file).collect()
    model = sentencepiece.SentencePieceProcessor(model_file=file)
    for r in words:
        assert r["ids"] == held.best(r["word"]) and r["decoded"] == r["word"].replace(pieces.SPACE, " ")
    texts = {r["doc_id"]: r["text"] or "" for r in table.collect()}
    for r in pieces.encode_documents(table, file).collect():
        assert model.decode(r["ids"]) == texts[r["doc_id"]]
    from sentencepiece import sentencepiece_model_pb2

    proto = sentencepiece_model_pb2.ModelProto()
    proto.ParseFromString(open(file, "rb").read())
    proto.trainer_spec.model_type = 1
    unigram = sentencepiece.SentencePieceProcessor(model_proto=proto.SerializeToString())
    some = [r for r in words if r["word"].lstrip(pieces.SPACE).isascii() and r["word"].startswith(pieces.SPACE) and 2 < len(r["word"]) < 20 and min(r["ids"]) > 260][:300]
    score = lambda ids: sum(unigram.get_score(i) for i in ids)
    assert all(score(r["ids"]) == score(unigram.nbest_encode(r["word"][1:], nbest_size=1)[0]) for r in some) and len(some) == 300
    assert pieces.encode_vocabulary(none, file).count() == 0


def test_long_words_are_folded_like_short_ones(spark):
    """Words around the chunks' and blocks' borders and one of 60,000 characters, by the plain segmentation."""
    import time

    file = queries.tokenizer_file("piece_bpe_32k.model")
    held = pieces.Pieces(pieces.load_pieces(file))
    r = random.Random(8)
    texts = ["".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(n)) for n in (399, 400, 401, 447, 448, 449, 512, 1030)]
    texts += ["日本語x🙂" * 200, "internationalization" * 60, "a" * 1000, "".join(r.choice("etaoinshrdlu") for _ in range(60_000))]
    table = spark.createDataFrame([(k, t) for k, t in enumerate(texts)] + [(50, texts[4])], "doc_id long, text string")
    began = time.time()
    got = {x["word"]: x for x in pieces.encode_vocabulary(table, file).collect()}
    assert time.time() - began < 120 and set(got) >= {pieces.SPACE + t for t in texts[:8]}
    for word, x in got.items():
        assert x["ids"] == held.best(word) and x["decoded"] == word.replace(pieces.SPACE, " ")
    assert got[pieces.SPACE + texts[4]]["occurrences"] == 2 and sum(len(w) > pieces.FOLD_CHARS for w in got) >= 9


def test_documents_are_encoded_and_read_back(spark, docs, odd, none):
    """Per row: the ids of its words in order, by the plain segmentation, and a decoding that gives its text back."""
    import sentencepiece

    file = queries.tokenizer_file("piece_bpe_32k.model")
    held = pieces.Pieces(pieces.load_pieces(file))
    model = sentencepiece.SentencePieceProcessor(model_file=file)
    extra = spark.createDataFrame([(901, "Hello  world\n\nx\ty a.b c, d!! 日本 🙂 é"), (901, "Hello  world\n\nx\ty a.b c, d!! 日本 🙂 é"), (902, "y x"), (903, "x y"), (904, None), (905, ""), (None, "no id")], "doc_id long, text string")
    table = docs.select("doc_id", "text").limit(30).unionByName(extra).cache()
    got = sorted((r["doc_id"] or -1, r["n_ids"], r["ids_sha256"], r["round_trip"]) for r in pieces.document_digests(table, file).collect())
    want = []
    for r in table.select("doc_id", "text", pieces.words_column(F.col("text"), held).alias("words")).collect():
        ids = [i for w in r["words"] or [] for i in held.best(w)]
        assert model.decode(ids) == (r["text"] or "")
        want.append((r["doc_id"] or -1, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), True))
    assert got == sorted(want)
    assert pieces.document_digests(odd, file).count() == odd.count() and pieces.document_digests(none, file).count() == 0
    assert "op4_document_ids" in queries.queries()


# 5 toxicity


def test_gradients_are_those_of_the_loss():
    rng = np.random.default_rng(0)
    net = toxicity.Network({"a": 1}, np.zeros(2), np.zeros(toxicity.RUNS))
    for k in net.p:
        net.p[k] = net.p[k].astype(np.float64)
    x = rng.normal(size=(5, 3, toxicity.INPUTS))
    filled = np.array([[1, 1, 1], [1, 1, 1], [1, 1, 0], [1, 0, 0], [1, 0, 0]], bool)
    target = np.array([1.0, 0.0, 1.0])

    def loss():
        g, _ = None, None
        t, n, _ = x.shape
        states = np.zeros((t, n, 2 * toxicity.HIDDEN))
        for d, order, at in (("f", range(t), 0), ("b", range(t - 1, -1, -1), toxicity.HIDDEN)):
            now = np.zeros((n, toxicity.HIDDEN))
            for k in order:
                s, w = now @ net.p[f"wh{d}"], x[k] @ net.p[f"wx{d}"] + net.p[f"b{d}"]
                h = toxicity.HIDDEN
                r, z = 1 / (1 + np.exp(-(w[:, :h] + s[:, :h]))), 1 / (1 + np.exp(-(w[:, h : 2 * h] + s[:, h : 2 * h])))
                c = np.tanh(w[:, 2 * h :] + r * s[:, 2 * h :])
                now = np.where(filled[k, :, None], c + z * (now - c), now)
                states[k, :, at : at + h] = now
        p = net.attend(states, filled)[0]
        return -np.mean(target * np.log(p) + (1 - target) * np.log(1 - p))

    g, _ = net.gradients(x, filled, target)
    for name in ("wxf", "whb", "bf", "wa", "va", "wo", "bo", "whf"):
        spot = tuple(rng.integers(0, s) for s in net.p[name].shape)
        kept = net.p[name][spot]
        net.p[name][spot] = kept + 1e-4
        up = loss()
        net.p[name][spot] = kept - 1e-4
        down = loss()
        net.p[name][spot] = kept
        assert abs((up - down) / 2e-4 - g[name][spot]) < 1e-3 * max(1, abs(g[name][spot])), name


def test_windows_overlap_and_the_scorer_equals_the_plain_network():
    """Every two words less than 18 apart share a window; scores of the fast path are those of a step-by-step network over each window."""
    for n in (0, 1, 24, 25, 100, 1000):
        first = toxicity.windows(n)
        assert first[0] == 0 and (np.diff(first) == toxicity.STRIDE).all() and first[-1] + toxicity.WINDOW >= n
        if n:
            ends = first + toxicity.WINDOW
            assert all(((first <= a) & (ends > min(a + 17, n - 1))).any() for a in range(n))
    rng = np.random.default_rng(1)
    vocabulary = {f"w{k}": k + 1 for k in range(50)}
    net = toxicity.Network(vocabulary, rng.normal(size=51), rng.normal(size=toxicity.RUNS))
    h = toxicity.HIDDEN
    sigmoid = lambda x: 1 / (1 + np.exp(-x))
    texts = [[f"w{k}" for k in rng.integers(0, 70, n)] for n in (0, 3, 24, 61)]
    for text, got in zip(texts, toxicity.Scorer(net).window_scores(texts), strict=True):
        for f, score in zip(toxicity.windows(len(text)), got, strict=True):
            part = text[f : f + toxicity.WINDOW]
            states = np.zeros((len(part), 2 * h))
            x = net.inputs(net.lookup(part)) if part else np.zeros((0, toxicity.INPUTS))
            for d, order, at in (("f", range(len(part)), 0), ("b", range(len(part) - 1, -1, -1), h)):
                now = np.zeros(h)
                for k in order:
                    w, s = x[k] @ net.p[f"wx{d}"] + net.p[f"b{d}"], now @ net.p[f"wh{d}"]
                    r, z = sigmoid(w[:h] + s[:h]), sigmoid(w[h : 2 * h] + s[h : 2 * h])
                    now = (1 - z) * np.tanh(w[2 * h :] + r * s[2 * h :]) + z * now
                    states[k, at : at + h] = now
            weight = np.exp(np.tanh(states @ net.p["wa"]) @ net.p["va"])
            pooled = (weight / max(weight.sum(), 1e-9)) @ states if part else np.zeros(2 * h)
            assert abs(sigmoid(pooled @ net.p["wo"] + net.p["bo"][0]) - score) < 1e-4


def test_toxicity_learns_held_out_rows_and_bears_anything(spark, odd, none):
    rng, plain = random.Random(3), [f"w{k}" for k in range(300)]
    rows, labels = [], []
    for k in range(500):
        words = [rng.choice(plain) for _ in range(rng.randint(20, 120))]
        if k % 4 == 0:
            for _ in range(3):
                words[rng.randrange(len(words))] = rng.choice(("nastyfool", "nastybrute", "nastyrogue"))
        rows.append((k, " ".join(words)))
        labels.append((k, int(k % 4 == 0)))
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    got = toxicity.toxicity(docs, marks).collect()
    held = [r for r in got if r["held_out"]]
    assert len(got) == 500 and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got)
    assert np.mean([r["predicted"] == (r["doc_id"] % 4 == 0) for r in held]) >= 0.95
    wild = toxicity.toxicity(odd, marks.unionByName(spark.createDataFrame([(None, 1), (1, None)], "doc_id long, toxic int"))).collect()
    assert len(wild) == odd.count() and all(0 <= r["score"] <= 1 for r in wild)
    assert {r["score"] for r in toxicity.toxicity(docs, marks.limit(0)).collect()} == {0.0}
    kept = toxicity.filter_documents(odd, marks.limit(0))
    assert kept.columns == odd.columns and kept.count() == odd.count() and toxicity.toxicity(none, marks).count() == 0


# 6 media


def test_media_round_trip_and_resync(spark, odd, none):
    for raw in (b"", b"a", b"x" * 576, b"\xff\xf2\xd8\xc0" * 1000):
        data = media.encode_media(raw)
        found = media.parse_media(data)
        assert media.decode_media(data, found) == media.padded(raw) and found.skipped == 0 and found.bad_checksums == 0
        assert found.table["frames"] == len(found.frames) and found.seconds == Fraction(576 * len(found.frames), 16000)
    data = media.encode_media(b"q" * 5760)
    hurt = media.parse_media(data[:1000] + b"junk" + data[1000:])
    assert len(hurt.frames) == 10 and hurt.skipped == 4  # the header and checksum of the frame around the junk still hold
    broken = bytearray(data)
    broken[media.parse_media(data).offsets[3] + 5] ^= 1
    assert media.parse_media(bytes(broken)).bad_checksums >= 1 and len(media.parse_media(bytes(broken)).frames) == 9
    assert media.crc16(b"123456789") == 0xAEE7
    assert media.parse_header(bytes([0xFF, 0xFB, 0x90, 0x00])).size == 417 and media.parse_header(b"\xff\xff\xff\xff") is None
    assert media.media_features(odd).count() == odd.count() and media.media_features(none).count() == 0
    kept = media.media_column(odd.filter("doc_id = 1")).first()
    assert media.parse_media(bytes(kept["media"])).offsets == kept["seek_offsets"]


def test_media_columns_against_plain_calculation(spark, docs, odd):
    """The registered query's columns told again from the texts alone."""
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"], r["duration_numerator"] * 16000 // r["duration_denominator"]) for r in queries.op6_mpeg_frames(spark, TINY).collect())
    more = [(str(r["doc_id"]), r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"], r["duration_numerator"] * 16000 // r["duration_denominator"]) for r in media.media_features(odd).collect()]
    for found, table in ((got, docs), (sorted(more), odd)):
        want = []
        for r in table.select("doc_id", "text").collect():
            raw = (r["text"] or "").encode()
            units = max(1, (len(raw) + 575) // 576)
            payload = raw + b"\xff" * (units * 576 - len(raw))
            want.append((str(r["doc_id"]), len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), 576 * units))
        assert found == sorted(want)
    for r in media.media_column(docs.limit(20)).join(docs, "doc_id").join(media.media_features(docs).select("doc_id", "media_bytes", "media_sha256"), "doc_id").collect():
        assert len(r["media"]) == r["media_bytes"] and hashlib.sha256(r["media"]).hexdigest() == r["media_sha256"]


def framed(head, body, size):
    """A protected frame with its checksum set right."""
    frame = media.parse_header(head)
    covered = media.protected_bits(body, frame)
    return (head + media.crc16(head[2:] + body, 16 + covered).to_bytes(2, "big") + body).ljust(size, b"\0")


def test_other_layers_tables_and_tags_are_read():
    assert media.crc16(b"123456789", 72) == media.crc16(b"123456789")
    value = 0xFFFF
    for bit in [int(x) for x in f"{0xA5C31F:024b}"][:19]:  # the register bit by bit
        value = (value << 1 ^ 0x8005 * (value >> 15 ^ bit)) & 0xFFFF
    assert media.crc16(bytes([0xA5, 0xC3, 0x1F]), 19) == value
    # layer I at 128 kbit/s and 44.1 kHz, layer II at 192 kbit/s stereo, joint stereo with a bound of 8
    for head, bits in ((bytes([0xFF, 0xFE, 0x40, 0x00]), 256), (bytes([0xFF, 0xFE, 0x40, 0xC0]), 128), (bytes([0xFF, 0xFE, 0x40, 0x50]), 4 * (16 + 24)), (bytes([0xFF, 0xFC, 0xA0, 0x00]), 2 * (44 + 36 + 14))):
        frame = media.parse_header(head)
        assert frame.protected and media.protected_bits(bytes(64), frame) == bits
        one = framed(head, bytes(range(64)), frame.size)
        found = media.parse_media(one * 4)
        assert len(found.frames) == 4 and found.bad_checksums == 0 and found.seconds == Fraction(4 * frame.samples, frame.rate)
        for spoiled in (4, 7):
            hurt = bytearray(one * 4)
            hurt[2 * frame.size + spoiled] ^= 0x10
            again = media.parse_media(bytes(hurt))
            assert len(again.frames) == 3 and again.bad_checksums >= 1
    # with every allocation filled a layer II frame has a selector for each
    stereo = media.parse_header(bytes([0xFF, 0xFC, 0xA0, 0x00]))
    assert media.protected_bits(b"\xff" * 64, stereo) == 2 * (44 + 36 + 14) + 2 * 60
    # free format: no bitrate, frames of 300 bytes, one padded
    free = bytes([0xFF, 0xFB, 0x00, 0xC0])
    body = b"".join((free[:2] + bytes([2 * (k == 2)]) + free[3:]).ljust(300 + (k == 2), b"\1") for k in range(5))
    found = media.parse_media(body)
    assert found.offsets == [0, 300, 600, 901, 1201] and found.skipped == 0
    # the second kind of table
    head = bytes([0xFF, 0xFB, 0x90, 0x00])
    table = b"VBRI" + b"".join(n.to_bytes(s, "big") for n, s in ((1, 2), (0, 2), (75, 2), (4170, 4), (9, 4), (3, 2), (2, 2), (2, 2), (3, 2), (600, 2), (625, 2), (700, 2)))
    data = (head + bytes(32) + table).ljust(417, b"\0") + head.ljust(417, b"\0") * 9
    assert media.parse_media(data).table == {"quality": 75, "bytes": 4170, "frames": 9, "frames_a_step": 3, "steps": [1200, 1250, 1400]}
    # tags: 2.2, 2.3 unsynchronised with UTF-16, and the old one at the end
    old = b"TAG" + b"a title".ljust(30, b"\0") + b"someone".ljust(30, b" ") + bytes(30) + b"1999" + b"hello".ljust(28, b"\0") + b"\0\7" + b"\x11"
    v22 = b"TT2" + (6).to_bytes(3, "big") + b"\0title"
    tag22 = b"ID3\2\0\0" + media._syncsafe(len(v22)) + v22
    found = media.parse_media(tag22 + head.ljust(417, b"\0") * 3 + old)
    assert found.tags == {"TT2": "title", "title": "a title", "artist": "someone", "year": "1999", "comment": "hello", "track": "7", "genre": "17"} and len(found.frames) == 3
    value = b"\1" + "ÿé".encode("utf-16")
    v23 = b"TPE1" + len(value).to_bytes(4, "big") + b"\0\0" + value
    raw = v23.replace(b"\xff", b"\xff\0")
    assert media.read_tag(b"ID3\3\0\x80" + media._syncsafe(len(raw)) + raw) == ({"TPE1": "ÿé"}, 10 + len(raw))


# 7 quality


def plain_base(text):
    """The base columns of a text none of whose lines is common, by looking at every word and window."""
    words = (text or "").encode().split()
    lines = [x for x in (text or "").encode().split(b"\n") if x.split()]
    grams = [tuple(words[k : k + 3]) for k in range(len(words) - 2)]
    seen = {g for g in set(grams) if len(grams) < 200 and grams.count(g) > 1} if len(grams) < 200 else {g for g, n in __import__("collections").Counter(grams).items() if n > 1}
    repeats = len({k + d for k, g in enumerate(grams) if g in seen for d in range(3)})
    failed = len(words) < 50 or 100 * repeats > 50 * len(words)
    return len(words), sum(len(w.decode()) for w in words), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), repeats, 0, not failed


def test_lines_above_their_limit_go(spark, odd, none):
    letters = lambda k: "".join(chr(97 + int(c)) for c in str(k))  # noqa: E731  digits would be set to 0
    body = lambda k: " ".join(f"t{letters(k)}x{letters(j)}" for j in range(60))
    rows = [(k, f"Shared Line {k}\n{body(k)}", "s") for k in range(80)] + [(100 + k, "short common bit\n" * 1 + "shared line 7\n" + " ".join(["shared line"] * 0), "s") for k in range(2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r["doc_id"]: r for r in quality.verdicts(docs, limit_documents=None, limit_texts=50, limit_share=0.1).collect()}
    # "shared line 0" for one digit, "shared line 00" for two: the first has 10 + 2 holders, the second 70
    assert all(got[k]["removed_words"] == 0 and got[k]["kept"] for k in range(11))
    assert all(got[k]["removed_words"] == 3 and got[k]["kept"] for k in range(11, 80)) and not got[100]["kept"]
    copies = spark.createDataFrame([(k, body(1), "s") for k in range(200)], "doc_id long, text string, source string")
    assert quality.filter_documents(copies, limit_documents=None).count() == 200 and [r["doc_id"] for r in quality.filter_documents(copies).collect()] == [0]
    assert quality.filter_documents(odd).columns == odd.columns
    told = sorted((str(r["doc_id"]), r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["removed_words"], r["kept"]) for r in quality.verdicts(odd).collect())
    assert told == sorted((str(r["doc_id"]), *plain_base(r["text"])) for r in odd.collect())
    assert quality.verdicts(none).count() == 0
    r = random.Random(4)
    for _ in range(300):
        words = [r.choice("abcd").encode() for _ in range(r.randint(0, 30))]
        grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
        want = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(3)}
        assert quality.repeat_words(words) == len(want)


def counted_lines(rows):
    """(source, normalised line): the documents that hold it, counted plainly."""
    held = {}
    for r in rows:
        for line in (r["text"] or "").split("\n"):
            if parts := line.encode().split():
                held.setdefault((r["source"], b" ".join(parts).translate(quality._NORMAL)), set()).add(r["doc_id"])
    return held


def test_lines_are_counted_by_document_in_small_hosts(spark, duck):
    """sf0.01's hosts hold 50 documents: lines above the limit are there, and SQL finds the same verdicts."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    above = {k: v for k, v in counted_lines(docs.collect()).items() if len(v) > quality.LIMIT_DOCUMENTS}
    got = quality.boilerplate_by_documents(quality.measured(docs)).collect()
    assert len(got) == len(above) > 0 and sorted((r["source"], r["documents"], r["first_doc"]) for r in got) == sorted((k[0], len(v), min(v)) for k, v in above.items())
    duck.sql(f"CREATE SCHEMA IF NOT EXISTS small; CREATE OR REPLACE VIEW small.documents AS SELECT * FROM '{SMALL}/documents.parquet'")
    same_as_sql(spark, duck, queries.op7_line_frequency, quality.document_oracle_sql().replace("FROM documents", "FROM small.documents"), SMALL)
    assert queries.op7_line_frequency(spark, SMALL).filter("removed_words > 0").count() > 0


def test_copies_count_as_documents_and_large_hosts_have_the_same_limit(spark):
    body = lambda k: " ".join(f"w{chr(97 + k % 26)}{chr(97 + k // 26 % 26)}{chr(97 + k // 676)}{chr(97 + j // 26)}{chr(97 + j % 26)}" for j in range(60))
    rows = [(k, body(1), "copies") for k in range(6)] + [(100 + k, body(2), "few") for k in range(5)] + [(1000 + k, ("common line here\n" if k < 6 else "") + body(k), "large") for k in range(900)]
    got = {r["doc_id"]: r for r in quality.verdicts(spark.createDataFrame(rows, "doc_id long, text string, source string"), limit_documents=5).collect()}
    assert [got[k]["kept"] for k in range(6)] == [True] + [False] * 5 and all(got[100 + k]["kept"] for k in range(5))
    assert [got[1000 + k]["removed_words"] for k in range(7)] == [0, 3, 3, 3, 3, 3, 0]


def test_common_lines_are_joined_alike_by_shuffle(spark, monkeypatch):
    from grovejoin.llm import common

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    want = sorted(map(str, quality.verdicts(docs).collect()))
    monkeypatch.setattr(quality, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(common, "HOT_ROWS", 8)
    assert sorted(map(str, quality.verdicts(docs).collect())) == want


def test_lines_above_limits_leave_the_texts(spark, duck, odd, none):
    body = lambda k: " ".join(f"b{chr(97 + k)}{chr(97 + j // 26)}{chr(97 + j % 26)}" for j in range(60))
    rows = [(k, f"Same  Head {k}\n\n{body(k)}\nsame head 9\nown tail {chr(97 + k)}", "s", k) for k in range(8)] + [(50, body(20), "s", 1), (51, "too short", "s", 2), (52, "same head 3\n" * 40 + body(21)[:60], "s", 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, other int")
    got = {r["doc_id"]: r for r in quality.clean_documents(docs, removed_column="gone").collect()}
    assert sorted(got) == [*range(8), 50] and got[0]["text"] == rows[0][1] and got[0]["gone"] == 0 and got[50]["text"] == rows[8][1]
    assert all(got[k]["text"] == f"\n{body(k)}\nown tail {chr(97 + k)}" and got[k]["gone"] == 6 and got[k]["other"] == k for k in range(1, 8))
    assert quality.clean_documents(odd).columns == odd.columns and quality.clean_documents(none).count() == 0
    judged = {r["doc_id"]: r["removed_words"] for r in quality.verdicts(docs, limit_documents=5).filter("kept").collect()}
    assert judged == {k: r["gone"] for k, r in got.items()}
    duck.sql(f"CREATE SCHEMA IF NOT EXISTS small; CREATE OR REPLACE VIEW small.documents AS SELECT * FROM '{SMALL}/documents.parquet'")
    same_as_sql(spark, duck, queries.op7_clean_texts, quality.clean_oracle_sql().replace("FROM documents", "FROM small.documents"), SMALL)


# 8 simhash


def plain_components(ids, codes, distance=4):
    parent = list(range(len(codes)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(codes)):
        for j in range(i):
            if (codes[i] ^ codes[j]).bit_count() <= distance:
                parent[root(i)] = root(j)
    least = {}
    for i, doc in enumerate(ids):
        if doc is not None:
            least[root(i)] = min(least.get(root(i), doc), doc)
    return [least.get(root(i)) for i in range(len(ids))]


def slow_fingerprint(text):
    import xxhash

    words = [w.decode() for w in (text or "").encode().translate(simhash._LOWER).split()]
    shingles = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))] if words else []
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash_components_match_brute_force(spark, docs, odd, none):
    for table in (docs, odd):
        rows = [(r["doc_id"], r["text"]) for r in table.select("doc_id", "text").collect()]
        codes = [slow_fingerprint(t) for _, t in rows]
        want = sorted((str(i), c, str(x)) for (i, _), c, x in zip(rows, codes, plain_components([i for i, _ in rows], codes), strict=True))
        got = sorted((str(r["doc_id"]), r["fp"] % (1 << 64), str(r["component_id"])) for r in simhash.near_duplicates(table).collect())
        assert got == want
    assert simhash.near_duplicates(none).count() == 0
    kept = simhash.keep_one(odd)
    assert kept.columns == odd.columns and len({r["component"] for r in simhash.near_duplicates(odd).collect()}) == kept.count()


def test_links_survive_small_shards(spark):
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**63, 30, dtype=np.uint64)
    codes = {int(b) for b in base} | {int(b) ^ sum(1 << int(k) for k in rng.choice(64, rng.integers(1, 5), replace=False)) for b in base[:20] for _ in range(25)}
    codes = sorted(codes)
    table = spark.createDataFrame([(simhash._signed(c),) for c in codes], "fp long")
    want = plain_components(codes, codes)
    groups = lambda label: {frozenset(c for c in codes if label(c) == x) for x in {label(c) for c in codes}}
    ends = (0, 22, 36, 50, 64)
    with_boundaries = [((1 << b) - (1 << a), int(a == 0)) for a, b in zip(ends[:-1], ends[1:], strict=True)]
    for blocks in (None, simhash.blocks_for(10_000_000), with_boundaries):
        if blocks and len(blocks) > 5:
            edges = simhash.shards(table, blocks).groupBy("shard").agg(F.collect_set("fp").alias("held")).filter(F.size("held") > 1).collect()
            met = {frozenset((a, b)) for r in edges for a in r["held"] for b in r["held"] if a != b}
            assert all(frozenset((simhash._signed(a), simhash._signed(b))) in met for k, a in enumerate(codes) for b in codes[:k] if (a ^ b).bit_count() <= 4)
            continue
        edges = simhash.links(table, blocks=blocks, shard_rows=8)
        found = {r["node"]: r["root"] for r in simhash.components(edges).collect()}
        assert groups(lambda c: found.get(simhash._signed(c), simhash._signed(c))) == groups(dict(zip(codes, want, strict=True)).get)  # noqa: B023
    for wrong in ([(1, 0)], [((1 << 40) - 1, 3), ((1 << 41) - 1, 3)]):
        with pytest.raises(ValueError):
            simhash.links(table, blocks=wrong)


def test_a_hot_component_is_dealt_over_tasks(spark, monkeypatch):
    """A star of 400 nodes, a chain and a null key, with keys hot from 10 rows on."""
    from grovejoin.llm import common

    monkeypatch.setattr(common, "HOT_ROWS", 10)
    edges = spark.createDataFrame([(0, k) for k in range(1, 400)] + [(1000 + k, 1001 + k) for k in range(30)], "a long, b long")
    assert {r["node"]: r["root"] for r in simhash.components(edges).collect()} == {k: 0 for k in range(1, 400)} | {1001 + k: 1000 for k in range(30)}
    many = spark.createDataFrame([(None if k % 3 == 0 else k % 7, k) for k in range(300)], "key long, x long")
    few = spark.createDataFrame([(None, "none")] + [(k, str(k)) for k in range(7)], "key long, y string")
    hot = common.hot_keys(many.groupBy("key").agg(F.count(F.lit(1)).alias("rows")), "key", 300)
    assert hot.count() == 8 and hot.agg(F.max("parts")).first()[0] == 10
    got = common.spread_join(many, few, "key", hot, F.xxhash64("x")).collect()
    assert sorted(r["x"] for r in got) == list(range(300)) and all(r["y"] == ("none" if r["key"] is None else str(r["key"])) for r in got)


# 9 chat


def test_chat_escapes_reverse(spark, none):
    r = random.Random(6)
    parts = ["\\", "<", "|", "<|turn|>", "<s>", "</s>", "[INST]", "[/INST]", "[", "s>", "a", "\n", "<|end|>", "\\<|", "é", "$1"]
    texts = ["".join(r.choice(parts) for _ in range(r.randint(0, 8))) for _ in range(400)]
    rows = [(k, j, ("user", "assistant", None, "<|x")[(k + j) % 4], t if k % 7 else None) for k in range(80) for j, t in enumerate(texts[5 * k : 5 * k + 5])]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("rendered", F.lit("clash"))
    rendered = chat.render(table)
    for row in rendered.withColumn("parsed", chat.parse(F.col("rendered"))).collect():
        want = [(role or "", text or "") for c, _, role, text in rows if c == row["conv_id"]]
        assert [tuple(t) for t in row["parsed"]] == want
        for e in row["examples"]:
            assert row["rendered"][e["context_chars"] :].startswith(e["target"] + chat.END)
        inner = row["rendered"].replace(chat.TURN, "").replace(chat.BODY, "").replace(chat.END, "")
        assert not any(x in inner for x in ("<s>", "</s>", "[INST]", "[/INST]"))
    examples = chat.full_examples(rendered).collect()
    assert len(examples) == sum(role == "assistant" for _, _, role, _ in rows) == chat.expand(rendered).count()
    assert chat.digests(chat.render(table.limit(0))).count() == 0


def test_wrong_contexts_change_the_digest(spark):
    rows = [(1, 0, "user", "ask <s>"), (1, 1, "assistant", "reply é"), (1, 2, "user", "more"), (1, 3, "assistant", "<|end|>last"), (2, 0, "user", "alone")]
    rendered = chat.render(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    loss = lambda df: {r["conv_id"]: r["loss_sha256"] for r in chat.digests(df).collect()}
    right = loss(rendered)
    assert right[1] == hashlib.sha256("reply é<|end|>last".encode()).hexdigest()
    for shift in (-1, 1):
        moved = rendered.withColumn("examples", F.transform("examples", lambda e: e.withField("context_chars", e["context_chars"] + shift)))  # noqa: B023
        assert loss(moved)[1] != right[1] and loss(moved)[2] == right[2]


# 10 shards


def test_shards_are_contiguous_and_even(spark, docs, odd, none):
    # a key and null that hold a third of all rows each
    hot = spark.createDataFrame([(5 if k % 3 == 0 else None if k % 3 == 1 else k, "x" * (k * 7 % 50), "en", "a", 1) for k in range(600)], DOC)
    ranges = sharding.sized(hot).withColumn("at", sharding.ordered_ranges(sharding.sized(hot), 16)).groupBy("at").count().collect()
    assert max(r["count"] for r in ranges) <= 2 * 600 // 16
    for table, n in ((docs, 8), (odd, 3), (docs, 1), (hot, 4)):
        got = sharding.shard_documents(table, n, ranges=16).collect()
        order = sorted(got, key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0, r["size"], r["text_crc32"]))
        assert [(r["size"], r["text_crc32"]) for r in order] == [(s, c) for _, s, c in sorted(((r["doc_id"] is not None, r["doc_id"] or 0), len((r["text"] or "").encode()) + 1, zlib.crc32((r["text"] or "").encode())) for r in table.collect())]
        total, before, slots = sum(r["size"] for r in got), 0, {}
        for r in order:
            assert r["shard"] == min(n - 1, (2 * before + r["size"]) * n // (2 * total))
            before += r["size"]
        for r in got:
            slots.setdefault(r["shard"], []).append(r["slot"])
        assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.shard_documents(none).count() == 0
    cut = sharding.split_by_cuts(docs, sharding.shard_documents(docs))
    want = {r["doc_id"]: r["shard"] for r in sharding.shard_documents(docs).collect()}
    assert {r["doc_id"]: r["shard"] for r in cut.select("doc_id", "shard").collect()} == want


# the pipeline


def test_pipeline_keeps_what_each_stage_keeps(spark, docs):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "quality", "near duplicates", "packing"]
    now = docs
    for _, stage in corpus_pipeline.STAGES[:3]:
        after = stage(spark, now, TINY).cache()
        assert after.columns == docs.columns
        if stage is corpus_pipeline.drop_poor:  # rows lose their common lines, and nothing else
            assert after.drop("text", "n_chars").join(now, ["doc_id", "lang", "source"], "left_anti").count() == 0
            above = {k: min(v) for k, v in counted_lines(now.collect()).items() if len(v) > quality.LIMIT_DOCUMENTS}
            before = {r["doc_id"]: r for r in now.collect()}
            for r in after.collect():
                own = before[r["doc_id"]]
                left = [x for x in own["text"].split("\n") if above.get((own["source"], b" ".join(x.encode().split()).translate(quality._NORMAL)), r["doc_id"]) == r["doc_id"]]
                assert r["text"] == "\n".join(left) and r["n_chars"] == (len(r["text"]) if r["text"] != own["text"] else own["n_chars"])
        else:
            assert after.join(now, docs.columns, "left_anti").count() == 0
        if stage is corpus_pipeline.drop_toxic:
            bad = toxicity.toxicity(now, spark.read.parquet(f"{TINY}/labels.parquet")).filter("predicted = 1").select("doc_id")
            assert after.count() == now.count() - bad.count()
        if stage is corpus_pipeline.drop_poor:
            assert {r["doc_id"] for r in after.collect()} == {r["doc_id"] for r in quality.verdicts(now).filter("kept").collect()}
        if stage is corpus_pipeline.keep_one_of_near_copies:
            rows = now.select("doc_id", "text").collect()
            least = plain_components([r["doc_id"] for r in rows], [slow_fingerprint(r["text"]) for r in rows])
            assert {r["doc_id"] for r in after.collect()} == set(least)
        now = after
    pieces_found = corpus_pipeline.run(spark, TINY)
    assert {r["doc_id"] for r in pieces_found.collect()} == {r["doc_id"] for r in now.collect()}
    cols, rows = rows_of(pieces_found.toPandas())
    assert len(rows) == pieces_found.count() and "ids_crc32" in cols


def test_features_tell_all_that_was_read_back(monkeypatch):
    import pytest

    from grovejoin.llm import media

    told = dict(x.split("=", 1) for x in media.describe("a" * 1500)["feature"].split(";")[1:])
    assert (told["kbits"], told["protected"], told["tags"], told["table_frames"], told["table_bytes"]) == ("144", "3", "payload_bytes:1500", "3", str(4 * 648))
    # payload bytes that spell a tag at its place before the end are no tag
    tail = "x" * (576 - 71) + "TAG" + "y" * 68
    data = media.encode_media(tail.encode())
    assert data[-128:-125] == b"TAG" and media.parse_media(data).tags == {"payload_bytes": "576"}
    assert media.parse_media(data + b"TAG" + b"a title".ljust(125, b"\0")).tags["title"] == "a title"
    # a table whose points lead elsewhere is noticed
    plain = media.encode_media

    def wrong(raw):
        data = bytearray(plain(raw))
        data[data.index(b"Xing") + 16 + 50] ^= 1
        return bytes(data)

    monkeypatch.setattr(media, "encode_media", wrong)
    with pytest.raises(ValueError, match="table"):
        media.describe("a" * 1500)
