"""Toxicity, secrets, packing, lines, licences and languages: brute force, round trips, accuracy, odd rows."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from llm_frames import frame, none, odd, prose  # noqa: F401
from pyspark.sql import functions as F

from joinsize.llm import boilerplate, language, licenses, packing, queries, secrets, toxicity

D = "/root/testdata/sf0.1"


# Toxicity


def test_toxicity_on_held_out_documents(spark):
    out = queries.op1_noisy_or_toxicity(spark, D).cache()
    assert out.where("n_offending <> size(filter(split(spans, ','), x -> x <> ''))").count() == 0 and out.where("spans <> ''").count() > 0
    labels = spark.read.parquet(f"{D}/labels.parquet").select("doc_id", "toxic")
    rows = out.where("held_out").join(labels, "doc_id").select("toxic", "predicted").collect()
    right = sum(r["toxic"] == r["predicted"] for r in rows)
    caught = sum(r["predicted"] for r in rows if r["toxic"])
    # Some 350 toxic documents are left to learn from here; with the full sample more are caught.
    assert right / len(rows) > 0.97 and caught / sum(r["toxic"] for r in rows) > 0.8


def test_noisy_or_by_hand_and_location():
    m = toxicity.SentenceModel(-4.0, {"bad": 6.0, "^wors": 5.0})
    text = "All is well. You are BAD! It gets worser\nfine"
    import math

    p = [1 / (1 + math.exp(-z)) for z in (-4, 2, 1, -4)]
    score, n = m.score(text)
    assert n == 4 and score == pytest.approx(1 - math.prod(1 - x for x in p))
    assert [text[a:b].strip() for a, b, _ in m.locate(text)] == ["You are BAD", "It gets worser"]
    assert m.score(None) == (0.0, 0) and m.score("") == (0.0, 0) and m.locate("") == []


def test_fit_by_hand():
    """The same steps, sentence by sentence and feature by feature, on a handful of documents."""
    import math

    texts = ["bad words here. fine day", "a fine day. good", "fine words", "so bad. a day", "", "good day. fine"]
    labels, weights = [1, 0, 0, 1, 0, 0], [1.0, 0.5, 0.5, 1.0, 0.5, 0.5]
    bounds = toxicity.TrainingBounds(least_documents=1, steps=25)
    got = toxicity.fit(texts, labels, weights, bounds)
    bags = [[sorted({f for w in toxicity.WORD.findall(s) for f in toxicity.traits(w)}) for s in toxicity.SENTENCE_END.split(t) if toxicity.WORD.findall(s)] for t in texts]
    names = sorted({f for bag in bags for s in bag for f in s})
    share = sum(y * c for y, c in zip(labels, weights)) / sum(weights)
    w, b = dict.fromkeys(names, 0.0), math.log(share / max(1.0, sum(map(len, bags)) / len(texts)))
    m1, m2 = dict.fromkeys([*names, None], 0.0), dict.fromkeys([*names, None], 0.0)
    for step in range(1, bounds.steps + 1):
        slope = {f: bounds.shrink * w[f] + bounds.sparse * math.tanh(10 * w[f]) for f in names} | {None: 0.0}
        for bag, y, c in zip(bags, labels, weights):
            z = [b + sum(w[f] for f in s) for s in bag]
            clean = math.prod(1 - 1 / (1 + math.exp(-x)) for x in z)
            for s, x in zip(bag, z):
                g = (1 / (1 + math.exp(-x))) * (-clean / (1 - clean) if y else 1.0) * c / sum(weights)
                for f in [*s, None]:
                    slope[f] += g
        for f, g in slope.items():
            m1[f], m2[f] = 0.9 * m1[f] + 0.1 * g, 0.99 * m2[f] + 0.01 * g * g
            move = bounds.rate * (m1[f] / (1 - 0.9**step)) / (math.sqrt(m2[f] / (1 - 0.99**step)) + 1e-7)
            if f is None:
                b -= move
            else:
                w[f] -= move
    assert got.bias == pytest.approx(b, abs=1e-6)
    assert got.weights == pytest.approx({f: x for f, x in w.items() if abs(x) > 1e-3}, abs=1e-6)


def test_toxicity_fits_on_all_that_the_bounds_allow(spark, monkeypatch):
    seen = {}
    monkeypatch.setattr(toxicity, "fit", lambda texts, labels, weights, bounds: seen.update(Counter(labels)))
    ids = spark.range(9_000).withColumnRenamed("id", "doc_id")
    toxicity.train(ids.withColumn("text", F.lit("some text")), ids.withColumn("toxic", (F.col("doc_id") % 3 == 0).cast("int")))
    assert seen == {0: 4000, 1: 2000}


def test_toxicity_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(i, None, i % 2) for i in range(1, 10)] + [(None, 1, 1), (3, 1, None)], "doc_id long, quality int, toxic int")
    for docs in (odd, none):
        for marks in (labels, labels.where("false")):
            model = toxicity.train(docs, marks)
            rows = toxicity.score(docs, model).collect()
            assert len(rows) == docs.count() and all(0 <= r["score"] <= 1 for r in rows)
            assert toxicity.keep_clean(docs, model).columns == docs.columns


# Secrets


def spans_of(text):
    kinds = [("assign", re.compile(r"""(?:(?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A), 1, 6), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20), ("hex", re.compile("[0-9a-f]+"), 0, 24)]
    out = [(m.start(), k, m.end(), name) for k, (name, p, g, least) in enumerate(kinds) for m in p.finditer(text or "") if len(m[g]) >= least]
    return ",".join(f"{name}:{a}:{b}" for a, _, b, name in sorted(out))


def test_secrets_by_brute_force(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet").where("doc_id % 3 = 0")
    want = {r["doc_id"]: spans_of(r["text"]) for r in docs.collect()}
    for r in secrets.report(*secrets.scan(docs)).collect():
        assert r["base_sha256"] == hashlib.sha256(want[r["doc_id"]].encode()).hexdigest()
        assert set(filter(None, want[r["doc_id"]].split(","))) <= set(r["spans"].split(","))


def test_ownership_tells_examples_from_live(spark):
    token = "ghp_" + "aB3" * 12
    other = "xoxb-" + "Zz9" * 12
    rows = [(i, f"ünï key {token} end", None, f"s{i}") for i in range(4)] + [(9, f"mine {other}, PassWord : 'abcdef12' token=key", None, "s1"), (10, f"token=abc secret: {token}", None, None)]
    got = {r["doc_id"]: r for r in secrets.report(*secrets.scan(frame(spark, rows, clash=True))).collect()}
    assert got[0]["n_other"] == 0 and got[0]["spans"] == ""
    assert got[9]["n_other"] == 1 and got[9]["spans"].startswith("other:5:") and got[9]["n_assign"] == 1
    assert got[10]["n_assign"] == 1 and got[10]["n_live"] == 0 and got[10]["n_copied"] == 1
    assert (got[10]["most_repositories"], got[10]["most_owners"], got[9]["most_owners"]) == (5, 5, 1)


def test_an_example_of_one_owner_is_copied_in_many_repositories(spark):
    token, live = "ghp_" + "aB3" * 12, "xoxb-" + "Zz9" * 12
    rows = [(i, f"key {token} end", None, "s") for i in range(12)] + [(20 + i, f"key {live} end", None, "s") for i in range(3)] + [(20, f"key {live} end", None, "s")] * 9
    got = {r["doc_id"]: r for r in secrets.report(*secrets.scan(frame(spark, rows))).collect()}
    assert got[0]["n_other"] == 0 and got[20]["n_other"] == got[20]["n_live"] == 1 and got[20]["most_repositories"] == 3


def test_secrets_odd_rows(spark, odd, none):
    assert secrets.report(*secrets.scan(odd)).count() == odd.count()
    assert secrets.report(*secrets.scan(none)).count() == 0


# Packing


def test_pieces_are_binary_and_whole(spark, odd, none):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path()
    tok = Tokenizer.from_file(path)
    for docs in (odd, spark.read.parquet(f"{D}/documents.parquet").where("doc_id % 20 = 0")):
        rows = packing.pack(docs, path).collect()
        assert len({r["sequence_id"] for r in rows}) == len(rows)
        by = {}
        for r in rows:
            by.setdefault((r["doc_id"], r["doc_tokens"]), []).append(r)
            assert r["length"] & (r["length"] - 1) == 0 and r["length"] <= 2048 and r["offset"] == 0 and zlib.crc32(r["ids"]) == r["ids_crc32"]
        for d in docs.select("doc_id", "text").distinct().collect():
            ids = [*tok.encode(d["text"] or "", add_special_tokens=False).ids, 1]
            want = b"".join(i.to_bytes(4, "little") for i in ids)
            parts = {r["start"]: r["ids"] for r in by[d["doc_id"], len(ids)]}
            assert b"".join(parts[k] for k in sorted(parts)) == want
    assert packing.pack(none, path).count() == 0


def test_encoder_equals_the_library():
    path = queries.tokenizer_path()
    e, plain = packing.ChunkEncoder(path), packing.ChunkEncoder(path, cached=False)
    texts = ["It's we'll O'Neil's 'tis don't", "<|endoftext|> x", "a\x1cb", "İstanbul ΑΣ ß ²3½", "x_y--z...!? 12345", "", "  ", "é" * 50, "naïve œuvre Ĳ", "tab\tnbsp\xa0nel\x85end", "cómbine", "<|start of"]
    assert e(texts) == plain(texts) == e(texts)


def test_piece_lengths():
    for n in range(1, 5000, 37):
        parts = packing.piece_lengths(n)
        assert sum(parts) == n and parts == sorted(parts, reverse=True) and len({x for x in parts if x < 2048}) == len([x for x in parts if x < 2048])


def test_buckets_on_disk(spark, tmp_path):
    packed = packing.pack(frame(spark, [(i, prose(40 * i, i), None, None) for i in range(6)]), queries.tokenizer_path())
    packing.write_buckets(packed, str(tmp_path / "b"))
    assert spark.read.parquet(str(tmp_path / "b")).where("bucket <> length").count() == 0


# Lines


def test_lines_by_brute_force(spark, odd):
    rule = boilerplate.Boilerplate(ratio=0.3, least_pages=2)
    rows = [(i, f"menu home\nbody of page {i}\n\n  menu home \nlast {i % 2}", None, "s" if i < 6 else None) for i in range(9)] + [(20, "menu home\nbody of page 0\n\n  menu home \nlast 0", None, "s")]
    got = {r["doc_id"]: r for r in boilerplate.drop_lines(frame(spark, rows, clash=True), rule=rule).collect()}
    # "last 0" and "last 1" are on 3 of 6 pages of s; the repeated page 20 is page 0 again.
    assert got[0]["text"] == "body of page 0\n" and got[20]["text"] == got[0]["text"]
    assert got[6]["text"].startswith("body of page 6") and got[6]["__dropped"] >= 2
    out = boilerplate.drop_lines(odd)
    assert out.count() == odd.count() and set(odd.columns) <= set(out.columns)
    assert out.where("doc_id = 2").collect()[0]["text"] is None


def test_long_lines_go_by_the_ratio_alone(spark):
    footer = " ".join(f"word{i}" for i in range(400))
    rows = [(i, f"page {i}\n {footer}\nend of {i} {prose(40, i)}", None, "s") for i in range(6)] + [(9, footer, None, "t")]
    got = {r["doc_id"]: r for r in boilerplate.drop_lines(frame(spark, rows)).collect()}
    for i in range(6):
        assert got[i]["text"] == f"page {i}\nend of {i} {prose(40, i)}" and got[i]["__dropped"] == 1
    assert got[9]["text"] == footer


def test_lines_of_no_documents(spark, none):
    assert boilerplate.drop_lines(none).count() == 0


# Licences


def test_licences(spark, odd, none):
    mit = licenses.KNOWN[0][2]
    rows = [(1, mit, None, None), (2, "Copyright (c) 2020 Someone\n" + mit.upper().replace("sublicense", "sub-license"), None, None), (3, mit + " more", None, None), (4, "text\nReleased under the MIT Licence\nmore", None, None), (5, None, None, None)]
    got = {r["doc_id"]: r for r in licenses.scan(frame(spark, rows, clash=True)).collect()}
    assert got[1]["license"] == "MIT" and got[2]["license"] == "MIT" and got[3]["license"] is None
    assert got[4]["license"] is None and got[4]["notices"] == ["MIT"] and got[5]["notices"] == []
    assert licenses.scan(odd).count() == odd.count() and licenses.scan(none).count() == 0


def test_wrapped_licences(spark):
    """Every known text at every width, its paragraphs wrapped anew, with or without a copyright line."""
    import textwrap

    def wrapped(text, width, hyphens):
        return "\n\n".join(textwrap.fill(p, width, break_long_words=False, break_on_hyphens=hyphens) for p in text.split("\n\n"))

    rows, want = [], {}
    for n, (name, kind, text) in enumerate(licenses.KNOWN):
        if kind == "text":
            for width in range(40, 121):
                i = n * 1000 + width
                want[i] = name
                rows.append((i, f"Copyright (c) 2019, 2020 Someone & Co. <a@b.org>\nAll rights reserved.\n\n{wrapped(text, width, width % 2 == 0)}\n", None, None))
    got = {r["doc_id"]: r["license"] for r in licenses.scan(frame(spark, rows)).collect()}
    assert got == want and len(set(want.values())) >= 8


def test_whole_texts_of_long_licences(spark):
    """Where the machine has the published texts."""
    import os

    files = {"Apache-2.0": "Apache-2.0", "CC0-1.0": "CC0-1.0", "GPL-2": "GPL-2.0", "GPL-3": "GPL-3.0", "LGPL-2.1": "LGPL-2.1", "LGPL-3": "LGPL-3.0", "MPL-2.0": "MPL-2.0"}
    folder = "/usr/share/common-licenses"
    there = {f: n for f, n in files.items() if os.path.exists(f"{folder}/{f}")}
    rows = [(i, open(f"{folder}/{f}", encoding="utf-8").read().replace("\n", "\n  ").replace("license", "licence"), None, None) for i, f in enumerate(there)]
    if rows:
        got = {r["doc_id"]: r["license"] for r in licenses.scan(frame(spark, rows)).collect()}
        assert [got[i] for i in range(len(rows))] == list(there.values())
    assert len({n for n, _ in licenses.WHOLE_TEXTS} | {n for n, k, _ in licenses.KNOWN if k == "text"}) >= 20


def test_a_table_of_licences_may_repeat_digests(spark):
    digest = hashlib.sha256(b"some text").hexdigest()
    table = spark.createDataFrame([("B", "text", digest), ("A", "text", digest), ("A", "text", digest)], "license string, kind string, digest string")
    rows = licenses.scan(frame(spark, [(1, "Some, text!", None, None), (2, "other", None, None)]), licenses=table).collect()
    assert sorted((r["doc_id"], r["license"]) for r in rows) == [(1, "A"), (2, None)]


# Languages


def test_languages_of_held_out_documents(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet").select("doc_id", "lang")
    rows = queries.op8_cross_parsing_language(spark, D).where("held_out").join(docs, "doc_id").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in rows) / len(rows) > 0.97


def phrases_by_search(symbols, body):
    """Longest matches one after another, found by searching the labelled text."""
    at, n, body = 0, 0, "".join(map(chr, body))
    s = "".join(map(chr, symbols))
    while at < len(s):
        length = 1
        while at + length < len(s) and s[at : at + length + 1] in body:
            length += 1
        at, n = at + length, n + 1
    return n


def test_phrases_by_brute_force():
    """Texts of many segments, with letters that no language has and letters that only one has."""
    learnt = {"aa": prose(300, 5), "bb": prose(300, 6)[::-1] + " çà"}
    learnt["cc"] = learnt["aa"] * 3
    p = language.CrossParser(learnt)
    texts = [prose(400, 7) + " ñandú xyz ççç", "ññ", "a", learnt["aa"], prose(900, 8).replace("s", "ß"), (learnt["aa"] + " ") * 4]
    parts = [p.symbols(t) for t in texts]
    assert max(map(len, parts)) > 6 * language.SEGMENT
    got = p.phrases(parts)
    for i, x in enumerate(parts):
        assert got[i].tolist() == [phrases_by_search(x.tolist(), p.symbols(learnt[n]).tolist()) for n in p.names]


def test_languages_of_large_scripts(spark):
    """Three languages of 1500 letters each, most of them shared; every letter learnt takes part."""
    import random

    rnd = random.Random(3)
    letters = [chr(0x4E00 + i) for i in range(2500)]
    words = {name: ["".join(rnd.choices(letters[lo : lo + 1500], k=2)) for _ in range(800)] for name, lo in (("ja", 0), ("ko", 500), ("zh", 1000))}
    make = lambda name, n: "".join(rnd.choice(words[name]) for _ in range(n))
    p = language.CrossParser({name: make(name, 4000) for name in words})
    assert p.symbols.size < 512 and len(np.unique(p.symbols(make("ja", 4000) + make("zh", 4000)))) > 250
    texts = [(name, make(name, 60)) for name in words for _ in range(20)]
    assert [x for x, _ in p.predict([t for _, t in texts])] == [name for name, _ in texts]
    parts = [p.symbols(t) for _, t in texts[:3]]
    body = make("zh", 500)
    q = language.CrossParser({"zh": body})
    parts = [q.symbols(t) for _, t in texts[:3]]
    assert q.phrases(parts)[:, 0].tolist() == [phrases_by_search(x.tolist(), q.symbols(body).tolist()) for x in parts]


def test_many_languages_keep_the_bound():
    bounds = language.LabelledBounds(table_bytes=2_000_000)
    p = language.CrossParser({f"l{i:02d}": prose(400, i) for i in range(60)}, bounds)
    assert sum(t.nbytes for t in p.tables) <= bounds.table_bytes and len(p.names) == 60


def test_languages_odd_rows(spark, odd, none):
    rows = language.identify(odd, language.train(odd)).collect()
    assert len(rows) == odd.count()
    by = {r["doc_id"]: r for r in rows}
    assert by[1]["lang_pred"] == by[2]["lang_pred"] == by[7]["lang_pred"] == "und" and by[2]["score"] == 0
    assert all(0 <= r["score"] <= 1 for r in rows)
    assert language.identify(none, language.train(none)).count() == 0
    assert all(r["lang_pred"] == "und" for r in language.identify(odd, language.train(none)).collect())
