"""Operators on whole corpora: near-duplicates, repeats, decontamination, mixing, pipeline."""

import collections
import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from taxomine.llm import decontaminate, mixing, near_dup, repeats

SYLLABLES = ["ka", "lo", "mi", "ter", "on", "sha", "ble", "ing", "th", "er", "u", "pra"]


def prose(r, n):
    return [("".join(r.choice(SYLLABLES) for _ in range(r.randint(1, 4)))) for _ in range(n)]


def edited(r, words, share):
    return [r.choice(SYLLABLES) + w if r.random() < share else w for w in words]


def shingles(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute_components(texts):
    sets, up = [shingles(x) for x in texts], list(range(len(texts)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * len(sets[i] | sets[j]):
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    return [len(s) for s in sets], [root(i) for i in range(len(texts))]


def test_near_duplicates(docs_of, monkeypatch):
    monkeypatch.setattr(near_dup, "BLOCK", 8)
    r = random.Random(7)
    texts = [None, "", " ", "one two", "ONE two", "one two three four five six"]
    for _ in range(6):
        base = prose(r, 90)
        texts += [" ".join(edited(r, base, r.choice([0, 0.01, 0.03, 0.05, 0.08]))) for _ in range(25)]
    texts += [" ".join(prose(r, 40)) for _ in range(40)]
    sizes, comps = brute_components(texts)
    got = {x["doc_id"]: x for x in near_dup.near_duplicates(docs_of(texts)).collect()}
    assert len(got) == len(texts)
    for i in got:
        assert (got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) == (sizes[i], comps[i], comps[i] == i)
    kept = near_dup.keep_one(docs_of(texts))
    assert sorted(x["doc_id"] for x in kept.collect()) == sorted(set(comps))


def test_large_buckets_repeat_only_what_is_apart(spark, monkeypatch):
    monkeypatch.setattr(near_dup, "BLOCK", 8)
    few, many = 11, 90
    comps = {n: 0 if n < many else n for n in range(many + few)}
    bands = spark.createDataFrame([(7, n, 10, 1) for n in comps], "band bigint, nid bigint, size bigint, rank int")
    comp = spark.createDataFrame([(n, c) for n, c in comps.items() if not c], "nid bigint, comp bigint")
    rows = near_dup._mixed_blocks(bands, comp).collect()
    # Blocks of equal chunks made a row of each member for each of 13 chunks.
    assert len(rows) <= 2 * many + few * (12 + 2) < 13 * len(comps) / 3
    blocks = collections.defaultdict(list)
    for r in rows:
        blocks[r["x"], r["y"]].append((r["nid"], r["comp"], r["side"]))
    met = collections.Counter()
    for b in blocks.values():
        met.update((min(n, m), max(n, m)) for n, c, s in b if s != 1 for m, d, t in b if t != 0 and c != d and (s == 0 or n < m))
    assert met == {(n, m): 1 for n in comps for m in comps if n < m and comps[n] != comps[m]}


def test_workers_give_memory_back(monkeypatch):
    from taxomine.llm import textkit

    seen = []
    monkeypatch.setattr(textkit, "trim", lambda: seen.append(1))
    assert list(textkit.tidied(iter)([1, 2])) == [1, 2] and seen == [1]


def test_near_duplicate_edges(docs_of):
    assert near_dup.near_duplicates(docs_of([])).count() == 0
    same = "a b c d e f g"
    rows = near_dup.near_duplicates(docs_of([same, same, same, None, None], ids=[5, 5, None, None, None])).collect()
    assert collections.Counter((x["doc_id"], x["component_id"]) for x in rows) == {(5, 5): 2, (None, 5): 1, (None, None): 2}
    assert near_dup.keep_one(docs_of([same, same, same, same], ids=[5, 5, None, 9])).count() == 1


def test_posterior_bounds():
    least = near_dup.least_matches()
    assert len(least) == near_dup.HASHES // near_dup.BATCH and least == sorted(least)
    r = np.random.default_rng(0)
    a = r.integers(0, 2**32, (4000, near_dup.HASHES), dtype=np.uint32)
    b = np.where(r.random(a.shape) < 0.75, a, a + 1).astype(np.uint32)
    assert len(near_dup.promising(a, b, least)[0]) == 4000
    far = np.where(r.random(a.shape) < 0.3, a, a + 1).astype(np.uint32)
    assert len(near_dup.promising(a, far, least)[0]) == 0


def brute_repeats(texts, width=200):
    raw = [(x or "").encode() for x in texts]
    seen = collections.Counter(x[i : i + width] for x in raw for i in range(len(x) - width + 1))
    out = []
    for x in raw:
        gone = np.zeros(len(x) + 1, bool)
        for i in range(len(x) - width + 1):
            if seen[x[i : i + width]] > 1:
                gone[i : i + width] = True
        gone = gone[:-1]
        left = bytes(np.frombuffer(x, np.uint8)[~gone])
        out.append((len(x), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), hashlib.sha256(left).hexdigest()))
    return out


@pytest.mark.parametrize("hot", [20_000, 3, 1])
def test_repeats(docs_of, hot, monkeypatch):
    monkeypatch.setattr(repeats, "CHUNK", 600)
    r = random.Random(9)
    passages = [" ".join(prose(r, n)) for n in (30, 60, 90, 200)]
    texts = [None, "", "short", "a" * 199, "b" * 450, "xy" * 300, "é" * 250, "\0" * 260]
    for _ in range(30):
        x = " ".join(prose(r, r.randint(0, 120)))
        for _ in range(r.randint(0, 2)):
            p = r.choice(passages)
            a = r.randint(0, len(p) // 3)
            x += p[a : len(p) - r.randint(0, 60)] + " ".join(prose(r, r.randint(0, 30)))
        texts.append(x)
    texts += [texts[-1], texts[-2][:500], "b" * 450]
    got = {x["doc_id"]: tuple(x)[1:] for x in repeats.remove_repeats(docs_of(texts), hot).collect()}
    assert [got[i] for i in range(len(texts))] == brute_repeats(texts)


def brute_groups(texts, width=200):
    """{string: all its places} of every maximal repeat: the common prefixes of all pairs of places with different bytes before."""
    raw = [(x or "").encode() for x in texts]
    by = collections.defaultdict(list)
    for d, x in enumerate(raw):
        for i in range(len(x) - width + 1):
            by[x[i : i + width]].append((d, i))
    before = lambda d, i: raw[d][i - 1] if i else (d, "start")
    strings = set()
    for places in by.values():
        for k, (d, i) in enumerate(places):
            for e, j in places[:k]:
                n = width
                while i + n < len(raw[d]) and j + n < len(raw[e]) and raw[d][i + n] == raw[e][j + n]:
                    n += 1
                strings.add(raw[d][i : i + n])
    out = {}
    for w in strings:
        places = [(d, i) for d, i in by[w[:width]] if raw[d][i : i + len(w)] == w]
        if len({before(d, i) for d, i in places}) > 1:
            out[w] = set(places)
    return out


@pytest.mark.parametrize("hot", [20_000, 2])
def test_maximal_groups_by_brute_force(docs_of, hot, monkeypatch):
    monkeypatch.setattr(repeats, "STRETCH", 256)
    r = random.Random(14)
    say = lambda n: " ".join(prose(r, n))
    p, q, long = say(80)[:250], say(90), say(700)
    a, b = (say(60) + p + say(60) for _ in range(2))
    texts = [a, a, b, b, "x" + long, "y" + long + q, long[:1500], long, say(20) + long[300:2000] + say(5) + q, q, q[5:], None, "", "b" * 230, "z" + "b" * 215, q + p, "ab" * 130, say(300), say(50) + long + say(3)]
    assert len(long) > 3000
    got = collections.defaultdict(set)
    raw = [(x or "").encode() for x in texts]
    names = {}
    for x in repeats.find_repeats(docs_of(texts), hot, groups=True).groups().collect():
        w = raw[x["doc_id"]][x["start"] : x["start"] + x["length"]]
        assert names.setdefault(x["repeat"], w) == w
        assert (x["doc_id"], x["start"]) not in got[w]
        got[w].add((x["doc_id"], x["start"]))
    want = brute_groups(texts)
    assert set(got) == set(want) and all(got[w] == want[w] for w in want) and max(map(len, want)) >= len(long.encode())
    assert len(set(names.values())) == len(names)


def test_repeat_groups_edges(docs_of):
    assert repeats.find_repeats(docs_of([]), groups=True).groups().count() == 0
    x = "q r " * 70
    rows = repeats.find_repeats(docs_of([x, x], ids=[None, 1]), groups=True).groups()
    assert {r["doc_id"] for r in rows.collect()} == {None, 1} and rows.agg(F.max("length")).first()[0] == len(x)
    with pytest.raises(ValueError):
        repeats.find_repeats(docs_of([x])).groups()


def test_repeat_edges(docs_of):
    assert repeats.remove_repeats(docs_of([])).count() == 0
    x = "q " * 150
    rows = repeats.remove_repeats(docs_of([x, x, x], ids=[1, 1, None])).collect()
    assert len(rows) == 3 and all(r["n_removed"] == 300 for r in rows)


def lcs(a, b):
    t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
    return t[-1][-1]


def test_lcs_by_table():
    r = random.Random(3)
    for _ in range(100):
        a, b = ([r.randint(0, 6) for _ in range(r.randint(1, 40))] for _ in range(2))
        assert decontaminate.lcs_length(np.array(a), np.array(b)) == lcs(a, b)


def test_decontamination(spark, docs_of):
    r = random.Random(6)
    items = [" ".join(prose(r, r.randint(15, 60))) + "." for _ in range(30)]
    bench = spark.createDataFrame([*enumerate(items), (None, None), (99, "")], "item_id long, text string")
    clean = [" ".join(prose(r, r.randint(20, 400))) for _ in range(60)]
    texts, want = [None, "", *clean], {}
    for i, x in enumerate(items):
        pre, post = " ".join(prose(r, r.randint(0, 100))), " ".join(prose(r, r.randint(0, 100)))
        changed = [x, x.upper(), x.replace(" ", " ! "), " ".join(edited(r, x.split(), 0.12))][i % 4]
        want[len(texts)] = i
        texts.append(f"{pre} {changed} {post}")
    got = {x["doc_id"]: x for x in decontaminate.decontaminate(docs_of(texts), bench).collect()}
    assert [i for i in got if got[i]["contaminated"]] and {i: got[i]["item_ids"] for i in got if got[i]["contaminated"]} == {i: [k] for i, k in want.items()}
    assert decontaminate.decontaminate(docs_of([]), bench).count() == 0
    assert not any(x["contaminated"] for x in decontaminate.decontaminate(docs_of(texts), bench.limit(0)).collect())
    assert decontaminate.keep_clean(docs_of(texts), bench).columns == docs_of([]).columns


def test_reworded_items_against_an_exhaustive_check(spark, docs_of):
    """Every fifth to third word is another one and some neighbours change places; all pairs are compared by the full check."""
    r = random.Random(21)
    vocabulary = prose(r, 900)
    say = lambda n: [r.choice(vocabulary) for _ in range(n)]
    items = [say(r.randint(24, 60)) for _ in range(120)]
    texts = []
    for k, x in enumerate(items):
        share = r.choice([0.2, 0.25, 0.3, 0.35])
        x = [r.choice(vocabulary) if r.random() < share else w for w in x]
        for i in range(0, len(x) - 1, 9):
            if r.random() < 0.3:
                x[i], x[i + 1] = x[i + 1], x[i]
        texts.append(" ".join(say(r.randint(0, 80)) + x + say(r.randint(0, 80))) if k % 4 else " ".join(say(150)))
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)], "item_id long, text string")
    got = {x["doc_id"]: set(x["item_ids"]) for x in decontaminate.decontaminate(docs_of(texts), bench).collect()}
    hashes = lambda rows: [(w := decontaminate.words_in(pa.array([x]))[1]).hash for x in rows]
    docs, words = hashes(texts), hashes([" ".join(x) for x in items])
    want = {(d, i) for d, x in enumerate(docs) for i, y in enumerate(words) if decontaminate.Benchmark.share(y, x) >= decontaminate.LCS}
    found = {(d, i) for d, ids in got.items() for i in ids}
    assert len(want) > 50 and len(found & want) >= 0.9 * len(want) and len(found - want) <= 0.1 * len(want)


def test_decontamination_by_more_items_than_the_rank(spark, docs_of):
    r = random.Random(12)
    items = [" ".join(prose(r, r.randint(15, 59))) for _ in range(1100)]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    texts = [f"{' '.join(prose(r, 60))} {x if i % 2 else ' '.join(edited(r, x.split(), 0.1))} {' '.join(prose(r, 60))}" for i, x in enumerate(items)]
    clean = [" ".join(prose(r, 150)) for _ in range(100)]
    got = {x["doc_id"]: x["item_ids"] for x in decontaminate.decontaminate(docs_of(texts + clean), bench).collect()}
    assert got == {i: [i] if i < len(items) else [] for i in range(len(texts + clean))}


def test_decontamination_by_short_and_spaceless_items(spark, docs_of):
    r = random.Random(13)
    rare = lambda n: " ".join("".join(r.choice("abcdefghij") for _ in range(12)) for _ in range(n))
    items = ["Paris", "Who was it?", "le chat noir", "the and of to in the and of", "機械学習の評価用問題です。", "สวัสดีครับ", "What\u2014then\u3000now?", "日本", "42", "ну да"]
    bench = spark.createDataFrame([*enumerate(items), (50, "!?"), (51, "\u3002")], "item_id long, text string")
    inside = ["in paris, once", "so who was it", "Le chat\u00a0noir dort", f"{rare(16)} the and of to in the and of {rare(16)}", "今日は機械学習の評価用問題です、と言う", "คนสวัสดีครับนะ", "what then now", "今は日本語", "is \u201c42\u201d", "Ну, да!"]
    common = [f"the and of to in {rare(3)}" for _ in range(200)]
    other = ["parison", "who it was", "le chat", "習学械機", "日 x 本", "421", None, "of the and", "\u3002", "ну\u0434а"]
    texts = inside + other + common
    got = {x["doc_id"]: x["item_ids"] for x in decontaminate.decontaminate(docs_of(texts), bench).collect()}
    assert got == {i: [i] if i < len(inside) else [] for i in range(len(texts))}
    assert decontaminate.words_in(pa.array(["あ\U00020000b", "é\u2019ß", "", None, "x日"]))[1].first.tolist() == [0, 3, 5, 5, 5, 7]


def test_latent_space_spans_the_items(spark):
    r = random.Random(8)
    items = spark.createDataFrame([(" ".join(prose(r, 30)),) for _ in range(12)], "text string")
    idf = np.ones(decontaminate.FEATURES, np.float32)
    row, f, w = decontaminate._vectors(pa.array([x["text"] for x in items.collect()]), idf)
    full = np.zeros((12, decontaminate.FEATURES), np.float32)
    full[row, f] = w

    def held(features, rows):
        assert np.allclose(rows.T @ rows, np.eye(rows.shape[1]), atol=1e-3)
        return ((full[:, features] @ rows) ** 2).sum(1)

    assert np.allclose(held(*decontaminate.latent_space(items, idf, energy=1.0)), 1, atol=1e-3)
    # Fewer directions than items, and no others hold more.
    features, rows = decontaminate.latent_space(items, idf)
    exact = np.linalg.svd(full[:, features], compute_uv=False) ** 2
    k = rows.shape[1]
    assert k < 12 and exact[:k].sum() >= 0.9 * 12 > exact[: k - 1].sum() and held(features, rows).sum() == pytest.approx(exact[:k].sum(), rel=1e-3)


def sainte_lague(weights, seats):
    won = [0] * len(weights)
    for _ in range(seats):
        i = max(range(len(weights)), key=lambda i: (weights[i] / (2 * won[i] + 1), -i))
        won[i] += 1
    return won


def test_apportionment(spark):
    r = random.Random(1)
    for seats in (0, 1, 3, 17, 1000):
        w = [r.choice([0, 1, 5, 30, 500, 7.5]) for _ in range(9)]
        df = spark.createDataFrame([(i, float(x), seats) for i, x in enumerate(w)], "i int, w double, seats long")
        got = [x["quota"] for x in mixing.apportion(df, [], ["i"], "w", "seats").orderBy("i").collect()]
        assert got == (sainte_lague(w, seats) if sum(w) else [0] * 9)


def test_mix(docs_of):
    r = random.Random(2)
    texts = [" ".join(prose(r, r.randint(0, 60))) for _ in range(200)] + [None, None]
    sources = [r.choice(["a", "a", "a", "b", "c", None]) for _ in texts]
    rows = mixing.mix(docs_of(texts, sources=sources)).collect()
    size, target, taken = collections.Counter(), {}, collections.Counter()
    for x in rows:
        assert 0 <= x["taken"] <= 3 * x["size"]
        size[x["source"]] += x["size"]
        target[x["source"]], taken[x["source"]] = x["target"], taken[x["source"]] + x["taken"]
    total = sum(size.values())
    want = {k: w * total / 13 for k, w in zip(["a", "b", "c", None], [5, 2, 1, 5], strict=True)}
    for _ in range(5):
        over = {k for k in want if want[k] > 3 * size[k]}
        free = [k for k in want if k not in over and want[k] < 3 * size[k]]
        w = dict(zip(["a", "b", "c", None], [5, 2, 1, 5], strict=True))
        extra = sum(want[k] - 3 * size[k] for k in over)
        want = {k: 3 * size[k] if k in over else want[k] + (extra * w[k] / sum(w[f] for f in free) if k in free else 0) for k in want}
    for k in want:
        assert target[k] == pytest.approx(want[k]) and abs(taken[k] - target[k]) <= 2 * 16
    assert sorted(map(str, rows)) == sorted(map(str, mixing.mix(docs_of(texts, sources=sources).repartition(5)).collect()))
    assert mixing.mix(docs_of([])).count() == 0 and {x["taken"] for x in mixing.mix(docs_of([None, ""])).collect()} == {0}
    copies = mixing.mixed_rows(docs_of(texts, sources=sources))
    assert copies.columns == docs_of([]).columns and copies.groupBy("doc_id").count().agg(F.max("count")).first()[0] <= 3


def test_clashing_columns_pass_through(spark, docs_of):
    r = random.Random(5)
    texts = [" ".join(prose(r, 60)) for _ in range(12)] + [None, "", " ".join(prose(r, 40_000))]
    docs = docs_of(texts)
    for i, name in enumerate(("_d", "_TH", "_copies", "_copy", "_n_items", "_item_ids", "_best_share", "band", "kept", "component_id", "taken", "target")):
        docs = docs.withColumn(name, F.lit(i))
    own = {tuple(x) for x in docs.collect()}
    bench = spark.createDataFrame([(0, " ".join(prose(r, 30)))], "item_id long, text string")
    for out in (near_dup.keep_one(docs), decontaminate.keep_clean(docs, bench), mixing.mixed_rows(docs)):
        rows = [tuple(x) for x in out.collect()]
        assert out.columns == docs.columns and rows and set(rows) <= own
    assert len(near_dup.keep_one(docs).collect()) == len(texts) == len(decontaminate.keep_clean(docs, bench).collect())


def test_pipeline_on_an_empty_table(spark, docs_of, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([(0, "some item of the benchmark here")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = docs_of([])
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert (found := stage(spark, docs, str(tmp_path))).columns == docs.columns and found.count() == 0
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def brute_languages(docs):
    """Documents that the first stage keeps: the greatest share of its model is two fifths or more."""
    from taxomine.llm import language

    model = language.fit(docs)
    rows = docs.collect()
    p = language.predictions(model, pa.array([x["text"] for x in rows], pa.string()))
    return {x["doc_id"] for x, lang, share in zip(rows, p["lang_pred"].to_pylist(), p["score"].to_pylist(), strict=True) if lang != "und" and share >= 0.4}


def test_pipeline(spark, docs_of, tmp_path):
    """Stage by stage against brute force on a small corpus."""
    import corpus_pipeline

    r = random.Random(11)
    items = [" ".join(prose(r, 40)) for _ in range(5)]
    base = [" ".join(prose(r, 80)) for _ in range(40)]
    texts = base + [base[0], base[1] + " extra", "12 34", None, base[2] + " " + items[0]]
    spark.createDataFrame([*enumerate(items)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs_of(texts).select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    sizes, kept = [], brute_languages(docs)
    by_id = dict(enumerate(texts))
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs
        docs = stage(spark, docs, str(tmp_path))
        docs.write.parquet(f"{tmp_path}/{i}")
        docs = spark.read.parquet(f"{tmp_path}/{i}")
        sizes.append(docs.count())
        if i < 4:
            assert docs.columns == before.columns
        if i == 1:
            ids = sorted(kept)
            comp = brute_components([by_id[k] for k in ids])[1]
            kept = {ids[c] for c in set(comp)}
        if i == 2:
            kept = {k for k in kept if not any(x in by_id[k] for x in items)}
        if i < 3:
            assert sorted(x["doc_id"] for x in docs.collect()) == sorted(kept)
        if i == 3:
            plan = {x["doc_id"]: int(x["taken"] / x["size"] + 0.5) for x in mixing.mix(before).collect()}
            copies = collections.Counter(x["doc_id"] for x in docs.collect())
            assert copies == {k: n for k, n in plan.items() if n} and max(copies.values()) <= 3
        if i == 4:
            assert collections.Counter(x["doc_id"] for x in docs.collect()) == copies
            assert sum(x["n_tokens"] for x in docs.collect()) == max(x["start"] + x["n_tokens"] for x in docs.collect())
    assert sizes[:3] == [43, 41, 40] and sizes[3] == sizes[4]
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == sizes[4]
