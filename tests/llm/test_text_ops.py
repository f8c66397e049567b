"""Operators on single texts: URL filter, chat, quality, language, licences, tokens."""

import collections
import hashlib
import random
import re
import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from taxomine.llm import chat, language, licenses, quality, textkit, token_store, url_filter
from taxomine.llm.registry import URL_RULES

WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD_TEXTS = [None, "", " \n\t", "x", "a b c d", "ß é\u00a0b  c", "1234 55", "word " * 30_000, "a\x00b"]


# ---- words


@given(st.lists(st.text(alphabet=" \t\n\x0bAaB\u00a0é漢-", max_size=30), max_size=6))
@settings(max_examples=60, deadline=None)
def test_words_and_shingles(texts):
    t = textkit.texts_of(pa.array(texts, pa.string()))
    w = textkit.words_of(t)
    fold = lambda x: x.encode().lower().decode()
    want = [WORD.findall(fold(x)) for x in texts]
    assert np.diff(w.first).tolist() == [len(x) for x in want]
    names = collections.defaultdict(set)
    for h, x in zip(w.hash.tolist(), [y for x in want for y in x], strict=True):
        names[h].add(x)
    assert all(len(v) == 1 for v in names.values()) and len(names) == len({y for x in want for y in x})
    h, first = textkit.shingles_of(w, len(texts))
    sets = [{tuple(x[i : i + 5]) for i in range(len(x) - 4)} if len(x) >= 5 else ({tuple(x)} if x else set()) for x in want]
    assert [len(set(h[a:b].tolist())) for a, b in zip(first[:-1], first[1:], strict=True)] == [len(s) for s in sets]


# ---- URL filter


def brute_url(url):
    rest = url.split("://", 1)[1] if url and "://" in url else ""
    host = re.match(r"[^/?#]*", rest)[0]
    host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    fits = [r for r in URL_RULES if (host == r["host"] or host.endswith("." + r["host"])) and path.startswith(r["path"])]
    best = max(fits, key=lambda r: len(r["host"] + r["path"]), default=None)
    return host, path, best


URLS = ["http://a.Example.ORG/es/x", "http://example.org/en/12?q", "http://example.org", "http://b.com/de/1", "http://x.com/fr/", "http://l.net/p/", "http://www.l.net/p", "http://m.l.net/p#f", "http://l.net/q", None, "", "nothing", "a://", "ftp://u@h:8/p;x?://y", "http://com/de/"]


def test_urls(spark):
    pages = spark.createDataFrame([(i, u, "html") for i, u in enumerate(URLS * 2)], "page_id long, url string, rule string")
    listed = spark.createDataFrame([("http://l.net/p",), ("x://c.com/fr/",), (None,)], "url string")
    got = {r["page_id"]: r for r in url_filter.judge(pages, listed, URL_RULES).collect()}
    assert len(got) == len(URLS) * 2
    for i, u in enumerate(URLS * 2):
        host, path, rule = brute_url(u)
        black = re.sub(r"^(www\.|m\.)", "", host) + path.rstrip("/") == "l.net/p"
        assert (got[i]["host"], got[i]["path"], got[i]["rule"]) == (host, path, rule and rule["host"] + rule["path"])
        assert got[i]["verdict"] == (rule["verdict"] if rule else "block" if black else "allow")
    assert url_filter.judge(pages.limit(0), listed.limit(0), URL_RULES).count() == 0


def test_bloom_false_positives_are_removed(spark):
    keys = spark.range(2000).selectExpr("concat('k', id) AS k")
    rows = spark.range(6000).selectExpr("id", "concat('k', id) AS k")
    bloom, n = url_filter.blocked_bloom(keys, "k", bits_per_key=2)
    maybe = url_filter.possible_hits(rows, "k", bloom, n).where("maybe").count()
    assert maybe >= 2000 and url_filter.on_list(rows, keys, "k").where("listed").count() == 2000


# ---- chat


@given(st.lists(st.tuples(st.text(alphabet="<|>[]/INSTs␛turend:\n ", max_size=12), st.text(alphabet="<|>[]/INSTs␛turend:\n ", max_size=20)), max_size=5))
@settings(max_examples=150, deadline=None)
def test_chat_round_trip(turns):
    text, spans = chat.format_turns(turns)
    assert chat.parse_turns(text) == turns and not re.search(r"\[INST\]|</s>", text)
    assert [chat.unescape(text[a:b]) for a, b in zip(spans[::2], spans[1::2], strict=True)] == [x for r, x in turns if r == "assistant"]


def test_branches_are_ranked(spark):
    rows = [(1, 1, None, "user", "q", 0.0), (1, 2, 1, "assistant", "bad", 1.0), (1, 3, 1, "assistant", "good", 2.0), (1, 4, 3, "user", "thanks", 0.0), (1, 5, 2, "user", "no", 0.5),
            (None, 1, None, "user", None, None), (2, 7, 99, "user", "orphan", 0.0), (3, 1, 2, "user", "cycle", 0.0), (3, 2, 1, "user", "cycle", 0.0)]
    trees = spark.createDataFrame(rows, "tree_id long, msg_id long, parent_id long, role string, text string, score double")
    got = {(r["tree_id"], r["branch"]): [x for _, x in chat.parse_turns(r["formatted"])] for r in chat.format_trees(trees, top=2).collect()}
    assert got == {(1, 1): ["q", "good", "thanks"], (1, 2): ["q", "bad", "no"], (None, 1): [""], (2, 1): ["orphan"]}
    assert chat.format_trees(trees.limit(0)).count() == 0


def test_repeated_messages_and_other_tree_ids(spark):
    rows = [("t", 1, None, "user", "q", 0.0), ("t", 2, 1, "assistant", "b", 1.0), ("t", 2, 1, "assistant", "a", 1.0), ("t", 2, 1, "assistant", "less", 0.5), ("t", 2, 1, "assistant", None, 1.0),
            ("t", 3, 2, "user", "end", None), ("u", None, None, "user", "no number", 2.0), (None, 1, None, None, "x" * 200_000, 0.0)]
    trees = spark.createDataFrame(rows, "tree_id string, msg_id long, parent_id long, role string, text string, score double").withColumn("branch", F.lit("own"))
    got = {r["tree_id"]: chat.parse_turns(r["formatted"]) for r in chat.format_trees(trees).collect()}
    assert got == {"t": [("user", "q"), ("assistant", "a"), ("user", "end")], "u": [("user", "no number")], None: [("", "x" * 200_000)]}


def test_long_and_repeated_turns(spark):
    rows = [(1, i, "user" if i % 2 else "assistant", f"t{i}") for i in range(70)] + [(2, 1, "user", "same"), (2, 1, "user", "same"), (None, None, None, None)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.digest(chat.format_trees(chat.linear_messages(df))).collect()}
    assert got[1]["n_turns"] == 70 and got[2]["n_turns"] == 2 and got[None]["n_turns"] == 1
    assert got[1]["loss_sha256"] == hashlib.sha256("".join(f"t{i}" for i in range(0, 70, 2)).encode()).hexdigest()


# ---- quality


def brute_quality(text):
    words = WORD.findall(text or "")
    seen, dup = set(), 0
    for line in (text or "").split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    grams = list(zip(words, words[1:], words[2:], strict=False))
    often, cover = collections.Counter(grams), set()
    for i, x in enumerate(grams):
        if often[x] > 1:
            cover |= {i, i + 1, i + 2}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(cover)


def test_quality_measures(docs_of):
    r = random.Random(5)
    texts = ODD_TEXTS + ["".join(r.choice(["a ", "b ", "é# ", "\n", "x|y ", "a b c\n"]) for _ in range(r.randint(0, 120))) for _ in range(60)]
    got = {x["doc_id"]: x for x in quality.judge(docs_of(texts)).collect()}
    assert len(got) == len(texts)
    for i, text in enumerate(texts):
        want = brute_quality(text)
        x = got[i]
        assert (x["n_words"], x["word_chars"], x["n_symbols"], x["n_dup_lines"], x["n_repeat_words"]) == want
        assert x["base_failed"] == (want[0] < 50 or 100 * want[4] > 50 * want[0]) and not (x["base_failed"] and x["kept"])
    assert quality.judge(docs_of([])).count() == 0


def test_label_model_finds_accuracies():
    r = np.random.default_rng(1)
    good = r.random(20_000) < 0.8
    acc = [0.9, 0.8, 0.7, 0.95]
    votes = np.stack([np.where(r.random(20_000) < a, np.where(good, 1, -1), np.where(good, -1, 1)) for a in acc], 1)
    votes[r.random(votes.shape) < 0.2] = 0
    rows, at, n = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    m = quality.fit_label_model(rows, n.astype(float))
    assert ((m["posterior"][at.ravel()] >= 0.5) == good).mean() > 0.95 and abs(m["prior"] - 0.8) < 0.05


# ---- language


def test_language_mixture(docs_of):
    r = random.Random(2)
    say = {"en": "the and with that from thing house over under ring", "xx": "quo zed vrou kwix zaal pft quux zorg vlek kwal"}
    make = lambda l, n: " ".join(r.choice(say[l].split()) for _ in range(n))
    texts = [make("en" if i % 3 else "xx", 60) for i in range(300)]
    langs = ["en" if i % 3 else "xx" for i in range(300)]
    texts += [make("en", 60) + " " + make("xx", 30), *ODD_TEXTS]
    langs += ["en"] * (len(texts) - 300)
    docs = docs_of(texts, langs)
    got = {x["doc_id"]: x for x in language.identify(docs).collect()}
    held = [i for i in range(300) if got[i]["held_out"]]
    assert held and all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i in got)
    assert all(got[i]["lang_pred"] == langs[i] and got[i]["score"] > 0.9 for i in held)
    assert set(got[300]["langs"]) == {"en", "xx"} and 0.5 < got[300]["score"] < 0.85
    for i, text in enumerate(ODD_TEXTS, 301):
        letters = any(c.isalpha() for c in text or "")
        assert (got[i]["lang_pred"] == "und") == (not letters) and 0 <= got[i]["score"] <= 1
    kept = language.keep_identified(docs)
    assert kept.columns == docs.columns and kept.count() == 301 + sum(any(c.isalpha() for c in x or "") for x in ODD_TEXTS)
    none = language.identify(docs.withColumn("lang", F.lit(None).cast("string")))
    assert {x["lang_pred"] for x in none.collect()} == {"und"} and language.identify(docs.limit(0)).count() == 0


def test_every_label_is_learned_and_rows_without_id_are_drawn_apart(spark):
    r = random.Random(3)
    words = {f"l{k}": ["".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(7)) for _ in range(6)] for k in range(30)}
    rows = [(None, " ".join(r.choice(w) for _ in range(40)), name) for name, w in words.items() for _ in range(1 if name == "l0" else 40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("_lang", F.lit(7)).withColumn("_SHARE", F.lit("own"))
    model = language.fit(docs, fit_docs=20)
    assert model.langs == sorted(words)
    share, _ = model.mixtures(pa.array([x for _, x, _ in rows]))
    right = [model.langs[j] == lang for j, (_, _, lang) in zip(share.argmax(1), rows, strict=True)]
    assert np.mean(right) > 0.99 and right[0]
    kept = language.keep_identified(docs)
    assert kept.columns == docs.columns and {tuple(x)[3:] for x in kept.collect()} == {(7, "own")}
    # About 20 of 40 rows of a label are drawn although none has an id.
    drawn = docs.where(F.pmod(F.xxhash64("doc_id", "text", F.lit(3)), F.lit(2)) == 0).count()
    assert 300 < drawn < 900


# ---- licences


def test_any_template_is_found_in_plain_text(spark):
    texts = [t for ts in licenses.TEMPLATES.values() for t in ts]
    filler = " ".join(f"zq{i}" for i in range(400))
    rows = [(i, f"d{i}/f", x) for i, x in enumerate(texts)] + [(1000 + i, f"e{i}/f", f"{filler}\n\n{x}\n\n{filler}") for i, x in enumerate(texts)]
    rows += [(5000, "n/a", filler), (5001, "n/b", "the work may be used by any person without conditions for a purpose"), (5002, "n/c", "word " * 200_000)]
    got = {r["doc_id"]: r for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, path string, text string")).collect()}
    known = licenses.Templates()
    for i, x in enumerate(texts):
        want = known.best(x)[0]
        assert got[i]["own_license"] == want and got[i]["license_file"] and got[i]["n_headers"] >= 1
        assert got[1000 + i]["own_license"] == want and not got[1000 + i]["license_file"]
    assert all(got[i]["own_license"] is None for i in (5000, 5001, 5002))
    # No text without telling words can reach the threshold.
    common = " ".join(set(known.idf) - known.telling())
    assert known.best(common)[1] < licenses.THRESHOLD


def test_licences(spark):
    rows = [(0, "a/LICENSE", "Licensed under the Apache License, Version 2.0."), (1, "a/b/c.txt", "no notice"), (2, "a/b/d.txt", "text\nReleased under the MIT License.\nmore " + "word " * 200), (3, "x.txt", "plain"), (4, None, "plain"),
            (5, "a/b/c.txt", None), (6, "z/y/x/f", "Licensed under CC BY-NC 4.0."), (7, "z/y/x/w/v/g", ""), (8, "z/g", "license of a kind unknown to all")]
    got = {r["doc_id"]: (r["license"], r["origin"], r["from_dir"]) for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, path string, text string")).collect()}
    assert got == {0: ("Apache-2.0", "own", None), 1: ("Apache-2.0", "inherited", "a"), 2: ("MIT", "own", None), 3: (None, "none", None), 4: (None, "none", None), 5: ("Apache-2.0", "inherited", "a"),
                   6: ("CC-BY-NC-4.0", "own", None), 7: ("CC-BY-NC-4.0", "inherited", "z/y/x"), 8: (None, "none", None)}
    assert licenses.scan(spark.createDataFrame([], "doc_id long, path string, text string")).count() == 0


def test_full_licence_texts_and_notices_within_paragraphs(spark):
    texts = {x.stem: x.read_text() for x in (Path(licenses.__file__).parent / "license_texts").glob("*.txt")}
    rows, want = [], {}
    for i, (name, text) in enumerate(sorted(texts.items())):
        body = f"Copyright (c) 2020 The Authors of Something\n\nSPDX-License-Identifier: {name}\n\n" + text
        rows += [(2 * i, f"{name}/LICENSE", body.replace("\n  ", "\n") if i % 2 else body), (2 * i + 1, f"{name}/src/x.c", "int x;")]
        want |= {2 * i: (name, "own", True), 2 * i + 1: (name, "inherited", False)}
    isc = "Permission to use, copy, modify, and distribute this software for any purpose\nwith or without fee is hereby granted\nif the copyright"
    mit = "Licensed to whom it may concern\n" + "Permission is hereby granted, free of charge, to any person obtaining a copy of this\n" + "\n" * 0 + "software and associated documentation files, to deal in the Software without restriction"
    slow = "copyright\n" + "\n".join(licenses.TEMPLATES["Apache-2.0"][2].split() * 4)
    rows += [(100, "isc.c", f"{isc}\n\n" + "word " * 300), (101, "mit.c", f"{mit}\n\n" + "word " * 300), (102, "lines.c", f"{slow}\n\n" + "word " * 500), (103, "code.c", texts["MIT"] + "\n" + " ".join(f"name{i} = {i}" for i in range(2000)))]
    want |= {100: ("ISC", "own", False), 101: ("MIT", "own", False), 102: ("Apache-2.0", "own", False), 103: ("MIT", "own", False)}
    got = {r["doc_id"]: (r["license"], r["origin"], r["license_file"]) for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, path string, text string")).collect()}
    assert got == want


def test_licence_cosine_by_brute_force():
    known = licenses.Templates()
    import math

    def vec(text):
        bag = collections.Counter(licenses.words(text))
        v = {w: n * known.idf.get(w, known.unseen) for w, n in bag.items()}
        size = math.sqrt(sum(x * x for x in v.values()))
        return {w: x / size for w, x in v.items()}

    for text in ("Licensed under the MIT license terms", "GNU General Public License, version 3", "copyright of nobody"):
        a = vec(text)
        best = max(sum(x * b.get(w, 0) for w, x in a.items()) for ts in licenses.TEMPLATES.values() for b in map(vec, ts))
        assert known.best(text)[1] == pytest.approx(min(1, best))


# ---- tokens


def plain_ids(texts):
    from taxomine import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    return [x.ids for x in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


@given(st.lists(st.text(alphabet=" a\n\t'sd9é漢!.,\x00\x0b\x1c\u00a0\u3000", max_size=25), max_size=8))
@settings(max_examples=100, deadline=None)
def test_chunked_encoding_is_the_library_encoding(texts):
    from taxomine import _tokenizer_assets

    e = token_store.encoder_of(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids, counts = e.encode(pa.array(texts, pa.string()))
    assert [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])] == plain_ids(texts) if texts else not len(ids)


def test_other_vocabularies_are_not_cut():
    from taxomine import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    texts = ["Hello World, this is it. A b", None, "", "don't  stop", "a.b c,d"]
    ids, counts = token_store.ChunkEncoder(path).encode(pa.array(texts))
    want = [x.ids for x in Tokenizer.from_file(path).encode_batch([x or "" for x in texts], add_special_tokens=False)]
    assert counts.tolist() == list(map(len, want)) and ids.tolist() == [i for x in want for i in x]
    assert token_store.encoder_of(_tokenizer_assets.path("byte_bpe_50k.json")).cuts and not token_store.ChunkEncoder(path).cuts


def test_minimal_perfect_hash():
    for n in (0, 1, 2, 5, 3000):
        keys = np.random.default_rng(n).choice(10**12, n, replace=False) - 5 * 10**11
        index = token_store.Index(token_store.pack_index(keys, np.arange(n), np.arange(n) + 3))
        found, at, size = index.find(keys)
        assert found.all() and at.tolist() == list(range(n)) and size.tolist() == list(range(3, n + 3))
        if n > 100:
            assert len(set(token_store.mph_slots(keys, index.seeds, n).tolist())) == n and index.find(keys + 10**13)[0].mean() < 0.01


def test_store(spark, docs_of):
    from taxomine import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    texts = [*ODD_TEXTS, "<|endoftext|> x", "same", "same"]
    ids = [7, 3, -4, 100, None, 12, 13, 1, 2, 50, 60, 60]
    folder, manifest = token_store.write_store(docs_of(texts, ids=ids), path, shards=3)
    got = token_store.read_store(folder, manifest).collect()
    order = sorted(range(len(ids)), key=lambda i: (ids[i] is not None, ids[i] or 0))
    start, want = 0, []
    for i in order:
        row = plain_ids([texts[i]])[0] + [0]
        want.append((ids[i], start, len(row), zlib.crc32(np.array(row, "<u4").tobytes())))
        start += len(row)
    key = lambda r: (r[0] is not None, r[0] or 0, r[1])
    assert sorted(map(tuple, got), key=key) == sorted(want, key=key)
    store = token_store.TokenStore(folder, manifest)
    assert store.get(100).tolist() == plain_ids(["x"])[0] + [0] and store.get(101) is None and store.get(-99) is None
    empty = token_store.write_store(docs_of([]), path)
    assert token_store.read_store(*empty).count() == 0
