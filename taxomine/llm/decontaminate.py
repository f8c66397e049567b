"""Benchmark decontamination by latent semantic retrieval.

Benchmark passages are TF-IDF vectors over hashed words, weighted by document frequencies of the whole corpus. A
distributed randomised SVD (range sketch, one power step, orthonormalisation by the Gram matrix, small eigenproblem) gives their
latent space: the fewest directions that hold ENERGY of the passages' squared length, at most RANK.
Every window of every document is screened by the share of its weight that lies in the space's words, which bounds
its cosine from above; those that can reach the threshold are projected and their cosine to all passages is taken. Passages that the
space does not wholly hold (it has RANK directions at most) are also compared outside it: an index of their words gives every window
whose cosine in all words reaches the threshold, however large the benchmark. Candidates of both ways are
checked: the longest common subsequence of words with the item, and for paraphrases also the item's answer, its last sentence.
Beside this, every item is looked up as a whole: a text that holds all words of an item in a row holds the item, however short it is
and whatever stands around it.

Edge cases: items of fewer than MIN_WORDS words match as a whole only, so one of a single word matches each text with that word; in scripts
without spaces each character is a word; items without letters and digits match nothing; null or empty text is clean; null or empty items match nothing; an empty benchmark leaves all clean;
repeated rows are judged one by one; repeated items each report; a null doc_id is a document like others; a null item_id
is reported as -1; very long texts are read whole, window by window; of stretches with equal shares any counts, as only the share is told;
an empty table gives an empty result. Extra columns, whatever their names, are ignored or passed through.
"""

from __future__ import annotations

import re
import unicodedata
import zlib
from collections.abc import Iterator
from functools import cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk

FEATURES = 1 << 18
RANK, OVERSAMPLE, ENERGY = 256, 16, 0.9
WINDOW, STRIDE = 32, 16
COSINE = 0.36
#: Length of the part of a passage that its index leaves out, of its lightest words; less than COSINE.
LIGHT = 0.1
#: Shares of an item's words in order: enough alone, and enough with the answer (of whose words ANSWER are found).
LCS, LCS_WITH_ANSWER, ANSWER = 0.65, 0.5, 0.8
MIN_WORDS = 6


def feature_of(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(46)).astype(np.int64)


#: Code points of scripts written without spaces between words.
SPACELESS = [(0xE00, 0xEFF), (0x1000, 0x109F), (0x1780, 0x17FF), (0x1950, 0x19DF), (0x1A20, 0x1AAF), (0x1B00, 0x1B7F), (0x2E80, 0x2FDF), (0x3005, 0x3007), (0x3021, 0x312F), (0x31A0, 0x31FF), (0x3400, 0x4DBF),
             (0x4E00, 0xA4CF), (0xA980, 0xA9DF), (0xA9E0, 0xA9FF), (0xAA60, 0xAADF), (0xF900, 0xFAFF), (0xFF66, 0xFF9F), (0x1B000, 0x1B16F), (0x20000, 0x3FFFF)]
LETTER, BETWEEN, ALONE = 0, 1, 2


@cache
def kinds() -> np.ndarray:
    """Kind of each code point: part of a word, punctuation or space between words, or a word of its own."""
    kind = np.array([BETWEEN if unicodedata.category(chr(i)) in BREAKS else LETTER for i in range(0x110000)], np.uint8)
    for a, b in SPACELESS:
        kind[a : b + 1] = np.where(kind[a : b + 1] == BETWEEN, BETWEEN, ALONE)
    return kind


BREAKS = {"Pc", "Pd", "Ps", "Pe", "Pi", "Pf", "Po", "Sm", "Sc", "Sk", "So", "Zs", "Zl", "Zp", "Cc", "Cf"}


def spread(t: tk.Texts) -> tk.Texts:
    """The texts with spaces for what is BETWEEN outside ASCII and around each character that is ALONE."""
    lead = np.flatnonzero(t.data >= 0xC2)
    if not len(lead):
        return t
    b = [t.data[np.minimum(lead + i, len(t.data) - 1)].astype(np.int64) for i in range(4)]
    low = [x & 0x3F for x in b]
    size = 2 + (b[0] >= 0xE0) + (b[0] >= 0xF0)
    code = np.select([size == 2, size == 3], [(b[0] & 0x1F) << 6 | low[1], (b[0] & 0xF) << 12 | low[1] << 6 | low[2]], (b[0] & 7) << 18 | low[1] << 12 | low[2] << 6 | low[3])
    kind = kinds()[code]
    data, between, alone = t.data, kind == BETWEEN, kind == ALONE
    if between.any():
        data = data.copy()
        for i in range(4):
            data[(lead + i)[between & (size > i)]] = 32
    if not alone.any():
        return tk.Texts(data, t.offsets)
    at = np.unique(np.concatenate([lead[alone], (lead + size)[alone]]))
    return tk.Texts(np.insert(data, at, 32), t.offsets + np.searchsorted(at, t.offsets))


def words_in(texts: pa.Array) -> tuple[int, tk.Words]:
    """(number of texts, words): letters and digits in lower case, so case and punctuation do not hide an item."""
    t = spread(tk.texts_of(pc.utf8_lower(texts.cast(pa.large_string()))))
    return len(t), tk.words_of(t, tk.BYTE_VALUE, tk.NOT_ALNUM)


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Document frequencies of one task, as one array."""
    df, docs = np.zeros(FEATURES, np.int64), 0
    for batch in batches:
        for part in tk.slices(batch):
            n, w = words_in(part["text"])
            key = np.sort(w.doc * FEATURES + feature_of(w.hash))
            new = np.ones(len(key), bool)
            new[1:] = key[1:] != key[:-1]
            df += np.bincount(key[new] % FEATURES, minlength=FEATURES)
            docs += n
    if docs:
        yield _packed(docs, df)


def _packed(docs: int, df: np.ndarray) -> pa.RecordBatch:
    """One row. Most counts are small, so they take a fraction of their size on the way, in the JVM of the driver above all."""
    return pa.RecordBatch.from_arrays([pa.array([docs], pa.int64()), pa.array([zlib.compress(df.tobytes(), 1)], pa.binary())], names=["docs", "df"])


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    df, docs = np.zeros(FEATURES, np.int64), 0
    for batch in batches:
        for n, raw in zip(batch["docs"].to_pylist(), batch["df"].to_pylist(), strict=True):
            docs += n
            df += np.frombuffer(zlib.decompress(raw), np.int64)
    if docs:
        yield _packed(docs, df)


def inverse_frequencies(docs: DataFrame) -> np.ndarray:
    """idf by feature over all documents. Sums go through 16 tasks, so at most 16 arrays reach the driver."""
    parts = tk.in_small_batches(docs.select("text")).mapInArrow(_counted, "docs bigint, df binary").repartition(16).mapInArrow(_summed, "docs bigint, df binary").collect()
    df, n = np.zeros(FEATURES, np.int64), 0
    for r in parts:
        n += r["docs"]
        df += np.frombuffer(zlib.decompress(r["df"]), np.int64)
    return np.log((1.0 + n) / (1.0 + df)).astype(np.float32) + np.float32(0.1)


def _vectors(texts: pa.Array, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, feature, weight) of TF-IDF vectors of unit length."""
    n, w = words_in(texts)
    key, count = np.unique(w.doc * FEATURES + feature_of(w.hash), return_counts=True)
    row, feature = key // FEATURES, key % FEATURES
    weight = count * idf[feature]
    norm = np.sqrt(np.bincount(row, weight**2, minlength=n))
    return row, feature, (weight / norm[row]).astype(np.float32)


def _gaussian(feature: np.ndarray, width: int) -> np.ndarray:
    """Rows of the seeded random matrix; any task makes the same row for a feature."""
    x = tk.mix64((feature.astype(np.uint64)[:, None] * np.uint64(1 << 20)) + np.arange(1, width + 1, dtype=np.uint64)[None, :])
    return ((x >> np.uint64(63)).astype(np.float32) * 2 - 1) / np.float32(np.sqrt(width))


Space = tuple[np.ndarray, np.ndarray]


def latent_space(items: DataFrame, idf: np.ndarray, rank: int = RANK, energy: float = ENERGY) -> Space:
    """(features, their rows of numbers): leading right singular vectors of the items' TF-IDF matrix; other rows are zero.

    The driver holds matrices of (rank + OVERSAMPLE) squared and a row of that many numbers for each feature of the items,
    never a matrix of all items.
    """
    width, idf_b = rank + OVERSAMPLE, items.sparkSession.sparkContext.broadcast(idf)
    items = items.select("text").where("text is not null")
    rows = _through(items, idf_b, width, None)
    if rows is not None:
        rows = _through(items, idf_b, rows[1].shape[1], rows)  # the power step: from the sketch's range once more through the items
    if rows is None:
        return np.zeros(0, np.int64), np.zeros((0, rank), np.float32)
    names, b = rows
    size, turn = np.linalg.eigh(b.T.astype(np.float64) @ b)
    best = np.argsort(-size)[:rank]
    best = best[size[best] > 1e-9]
    held = np.cumsum(size[best]) / items.count()  # items have unit length
    best = best[: int(np.searchsorted(held, energy)) + 1]
    return names, np.ascontiguousarray((b @ (turn[:, best] / np.sqrt(size[best]))).astype(np.float32))


def _through(items: DataFrame, idf_b, width: int, rows: Space | None) -> Space | None:
    """A'Q for an orthonormal basis Q of A times the given rows (None: the random matrix); None if A is empty."""
    rows_b = items.sparkSession.sparkContext.broadcast(rows)

    def multiplied(texts: pa.Array) -> tuple[np.ndarray, ...]:
        row, feature, weight = _vectors(texts, idf_b.value)
        names, table = rows_b.value or (None, None)
        y = np.zeros((len(texts), width), np.float32)
        for i in range(0, len(row), 4096):
            s = slice(i, i + 4096)
            right = _gaussian(feature[s], width) if names is None else table[np.searchsorted(names, feature[s])]
            np.add.at(y, row[s], weight[s, None] * right)
        return y, row, feature, weight

    def sketched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gram = np.zeros((width, width))
        for batch in batches:
            y, *_ = multiplied(batch["text"])
            gram += y.T.astype(np.float64) @ y
        yield pa.RecordBatch.from_arrays([pa.array([gram.tobytes()], pa.binary())], names=["gram"])

    grams = items.mapInArrow(sketched, "gram binary").repartition(8).mapInArrow(_adder(width * width), "gram binary").collect()
    gram = sum((np.frombuffer(r["gram"]) for r in grams), np.zeros(width * width)).reshape(width, width)
    # Y = QR, so R comes from the Gram matrix; directions without mass are left out.
    value, vector = np.linalg.eigh(gram)
    keep = value > 1e-6 * max(value.max(), 1e-30)
    if not keep.any() or value.max() <= 0:
        return None
    whiten = vector[:, keep] / np.sqrt(value[keep])

    def projected(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            y, row, feature, weight = multiplied(batch["text"])
            q = (y @ whiten).astype(np.float32)
            names, at = np.unique(feature, return_inverse=True)
            b = np.zeros((len(names), q.shape[1]), np.float32)
            np.add.at(b, at, weight[:, None] * q[row])
            yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([r.tobytes() for r in b], pa.binary())], names=["feature", "row"])

    def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for f, raw in zip(batch["feature"].to_pylist(), batch["row"].to_pylist(), strict=True):
                x = np.frombuffer(raw, np.float32)
                total[f] = total[f] + x if f in total else x
        if total:  # a task's features as one row
            yield pa.RecordBatch.from_arrays([pa.array([np.array(list(total), np.int64).tobytes()]), pa.array([np.array(list(total.values())).tobytes()])], names=["features", "rows"])

    parts = items.mapInArrow(projected, "feature bigint, row binary").repartition("feature").mapInArrow(merged, "features binary, rows binary").collect()  # FEATURES features at most
    names = np.concatenate([np.frombuffer(r["features"], np.int64) for r in parts])
    b = np.concatenate([np.frombuffer(r["rows"], np.float32).reshape(-1, int(keep.sum())) for r in parts])
    order = np.argsort(names)
    return names[order], b[order]


def _adder(n: int):
    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(n)
        for batch in batches:
            for raw in batch["gram"].to_pylist():
                total = total + np.frombuffer(raw)
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["gram"])

    return add


def lcs_length(item: np.ndarray, other: np.ndarray) -> int:
    """Longest common subsequence, a machine word of the item's positions at a time."""
    at: dict[int, int] = {}
    for i, x in enumerate(item.tolist()):
        at[x] = at.get(x, 0) | 1 << i
    full = (1 << len(item)) - 1
    v = full
    for x in other.tolist():
        if m := at.get(x):
            u = v & m
            v = ((v + u) | (v - u)) & full
    return len(item) - v.bit_count()


def sequence(words: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Hash of each words[start:stop]."""
    c = np.zeros(len(words) + 1, np.uint64)
    np.cumsum(words * tk.powers(len(words) + 1)[0][: len(words)], out=c[1:])
    return tk.range_hash(c, start, stop)


SENTENCE = re.compile(r"[.!?]\s+")


def answer_of(text: str) -> str:
    """The last sentence that has a few words."""
    parts = [p for p in SENTENCE.split(text.strip()) if len(p.split()) >= 2]
    return parts[-1] if parts else text


class Benchmark:
    """What a task needs of the benchmark: latent vectors, words and answers of all items."""

    def __init__(self, items: list[tuple[int, str]], idf: np.ndarray, space: tuple[np.ndarray, np.ndarray]):
        self.ids = [-1 if i is None else int(i) for i, _ in items]
        _, w = words_in(pa.array([x for _, x in items], pa.string()))
        self.words = [w.hash[a:b] for a, b in zip(w.first[:-1], w.first[1:], strict=True)]
        _, a = words_in(pa.array([answer_of(x) for _, x in items], pa.string()))
        self.answers = [a.hash[x:y] for x, y in zip(a.first[:-1], a.first[1:], strict=True)]
        features, rows = space
        self.idf, self.row = idf, np.zeros(FEATURES, np.int32)
        self.row[features] = np.arange(1, len(features) + 1)
        self.table = np.concatenate([np.zeros((1, rows.shape[1]), np.float32), idf[features][:, None] * rows])
        self.known = self.row > 0
        # An item is as many passages as windows fit into it, so long items are found by their parts.
        self.owner, vectors, outside = [], [], []
        for i, h in enumerate(self.words):
            for s in range(0, max(1, len(h) - WINDOW + STRIDE), STRIDE):
                f = feature_of(h[s : s + WINDOW])
                if len(f):
                    self.owner.append(i)
                    x = self.table[self.row[f]].sum(0)
                    vectors.append(x / max(1e-6, float(np.sqrt((idf[f] ** 2).sum()))))
                    name, n = np.unique(f, return_counts=True)
                    if (x**2).sum() < 0.998 * ((n * idf[name]) ** 2).sum():
                        outside.append((i, name, n))
        self.vectors = np.array(vectors, np.float32).reshape(len(vectors), rows.shape[1])
        self.owner = np.array(self.owner, np.int64)
        self.index(outside)
        # Each item by its rarest word.
        some = [i for i, h in enumerate(self.words) if len(h)]
        rare = [int(np.argmax(idf[feature_of(self.words[i])])) for i in some]
        feature = np.array([feature_of(self.words[i][j : j + 1])[0] for i, j in zip(some, rare, strict=True)], np.int64)
        order = np.argsort(feature, kind="stable")
        self.anchor = np.searchsorted(feature[order], np.arange(FEATURES + 1))
        self.anchored, self.before = np.array(some, np.int64)[order], np.array(rare, np.int64)[order]
        self.length = np.array([len(h) for h in self.words], np.int64)
        self.whole = np.array([sequence(h, np.array([0]), np.array([len(h)]))[0] for h in self.words], np.uint64)

    def whole_items(self, f: np.ndarray, w: tk.Words) -> Iterator[tuple[int, int]]:
        """(text, item) where all words of the item stand in a row."""
        at = np.flatnonzero((self.anchor[1:] > self.anchor[:-1])[f])
        for i in range(0, len(at), 1 << 14):
            some = at[i : i + (1 << 14)]
            n = self.anchor[f[some] + 1] - self.anchor[f[some]]
            row = np.repeat(self.anchor[f[some]] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            item, place = self.anchored[row], np.repeat(some, n)
            start, doc = place - self.before[row], w.doc[place]
            stop = start + self.length[item]
            fits = (start >= w.first[doc]) & (stop <= w.first[doc + 1])
            item, start, stop, doc = item[fits], start[fits], stop[fits], doc[fits]
            if not len(item):
                continue
            a, b = int(start.min()), int(stop.max())
            same = sequence(w.hash[a:b], start - a, stop - a) == self.whole[item]
            yield from zip(doc[same].tolist(), item[same].tolist(), strict=True)

    def index(self, passages: list[tuple[int, np.ndarray, np.ndarray]]) -> None:
        """Words of the passages (item, features, counts): all of them by passage, and those above LIGHT by feature."""
        self.outside = np.array([i for i, *_ in passages], np.int64)
        key, weight, heavy = [np.zeros(0, np.int64)], [np.zeros(0, np.float32)], [np.zeros(0, bool)]
        for k, (_, name, n) in enumerate(passages):
            x = n * self.idf[name]
            order = np.argsort(x)
            above = np.empty(len(x), bool)
            above[order] = np.cumsum(x[order] ** 2) > LIGHT**2 * (x**2).sum()
            key.append(k * FEATURES + name), heavy.append(above)
            weight.append((x / max(1e-6, float(np.sqrt((n * self.idf[name] ** 2).sum())))).astype(np.float32))
        self.key, self.weight, heavy = np.concatenate(key), np.concatenate(weight), np.concatenate(heavy)
        feature = self.key[heavy] % FEATURES
        order = np.argsort(feature, kind="stable")
        self.posted, self.posted_weight = self.key[heavy][order] // FEATURES, self.weight[heavy][order]
        self.post = np.searchsorted(feature[order], np.arange(FEATURES + 1))

    def outside_pairs(self, f: np.ndarray, first: np.ndarray, cosine: float) -> Iterator[tuple[int, int, int]]:
        """(text, first word, item) of windows and passages outside the space whose cosine in all words is that high."""
        count, wide = np.diff(first), len(self.outside)
        n_blocks = -(-count // STRIDE)
        doc = np.repeat(np.arange(len(count)), n_blocks)
        base = np.cumsum(n_blocks) - n_blocks
        start = first[:-1][doc] + (np.arange(len(doc)) - base[doc]) * STRIDE
        stop = np.minimum(start + WINDOW, first[1:][doc])
        square = np.concatenate([[0], np.cumsum(self.idf[f].astype(np.float64) ** 2)])
        norm = np.sqrt(np.maximum(square[stop] - square[start], 1e-9)).astype(np.float32)
        joined = np.append(doc[1:] == doc[:-1], False)
        step = max(1, (1 << 18) // wide)
        for b in range(0, len(doc), step):
            # Windows b .. e-1 are made of blocks b .. e.
            e = min(b + step, len(doc))
            last = min(e, len(doc) - 1)
            at = np.arange(start[b], min(start[last] + STRIDE, first[1:][doc[last]]))
            at = at[self.post[f[at] + 1] > self.post[f[at]]]
            block = np.searchsorted(start, at, "right") - 1 - b
            n = self.post[f[at] + 1] - self.post[f[at]]
            row = np.repeat(self.post[f[at]] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            sums = np.bincount(np.repeat(block, n) * wide + self.posted[row], self.posted_weight[row] * np.repeat(self.idf[f[at]], n), (e - b + 1) * wide)
            sums = sums.reshape(-1, wide).astype(np.float32)
            sums[:-1] += sums[1:] * joined[b:e, None]
            r, c = np.nonzero(sums[:-1] >= (cosine - LIGHT - 1e-3) * norm[b:e, None])
            for i in range(0, len(r), 1 << 14):
                w, k = r[i : i + (1 << 14)] + b, c[i : i + (1 << 14)]
                word = start[w][:, None] + np.arange(WINDOW)
                inside = word < stop[w][:, None]
                name = f[np.minimum(word, len(f) - 1)]
                wanted = k[:, None] * FEATURES + name
                hit = np.minimum(np.searchsorted(self.key, wanted), len(self.key) - 1)
                dot = np.where(inside & (self.key[hit] == wanted), self.weight[hit] * self.idf[name], 0).sum(1)
                for j in np.flatnonzero(dot >= cosine * norm[w]).tolist():
                    yield int(doc[w[j]]), int(start[w[j]]), int(self.outside[k[j]])

    def windows(self, f: np.ndarray, first: np.ndarray, cosine: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, first word, cosine to each passage) of windows of WINDOW words, STRIDE apart, through all texts.

        Left out are windows too little of whose weight lies in words of the space for any cosine that high.
        """
        count = np.diff(first)
        n_blocks = -(-count // STRIDE)
        doc = np.repeat(np.arange(len(count)), n_blocks)
        base = np.cumsum(n_blocks) - n_blocks
        start = first[:-1][doc] + (np.arange(len(doc)) - base[doc]) * STRIDE
        stop = np.minimum(start + WINDOW, first[1:][doc])
        known = self.known[f]
        square = self.idf[f].astype(np.float64) ** 2
        all_, inside, seen = (np.concatenate([[0], np.cumsum(x)]) for x in (square, square * known, known))
        norm = all_[stop] - all_[start]
        at = np.flatnonzero(inside[stop] - inside[start] >= cosine**2 * norm)
        # A window is two blocks; each block that is needed is summed once, over its words of the space.
        pair = np.flatnonzero(np.append(doc[1:] == doc[:-1], False)[at])
        needed = np.unique(np.concatenate([at, at[pair] + 1]))
        words = self.row[f[known]]
        a, b = seen[start[needed]], seen[np.minimum(start[needed] + STRIDE, first[1:][doc[needed]])]
        sums = np.zeros((len(needed), self.table.shape[1]), np.float32)
        full = np.flatnonzero(b > a)
        for i in range(0, len(full), 2048):
            some = full[i : i + 2048]
            size = b[some] - a[some]
            begin = np.cumsum(size) - size
            rows = np.repeat(a[some] - begin, size) + np.arange(size.sum())
            sums[some] = np.add.reduceat(self.table[words[rows]], begin, axis=0)
        joint = sums[np.searchsorted(needed, at)]
        joint[pair] += sums[np.searchsorted(needed, at[pair] + 1)]
        return doc[at], start[at], joint / np.sqrt(np.maximum(norm[at], 1e-9))[:, None].astype(np.float32)

    def latent_pairs(self, f: np.ndarray, first: np.ndarray, cosine: float) -> Iterator[tuple[int, int, int]]:
        """(text, first word, item) of windows and passages whose cosine in the space is that high."""
        doc, start, joint = self.windows(f, first, cosine)
        step = max(1, min(4096, (1 << 24) // len(self.owner)))
        for i in range(0, len(doc), step):
            near = joint[i : i + step] @ self.vectors.T
            for r, c in zip(*np.nonzero(near >= cosine), strict=True):
                yield int(doc[i + r]), int(start[i + r]), int(self.owner[c])

    def matches(self, texts: pa.Array, cosine: float = COSINE) -> list[dict[int, float]]:
        """For each text the items found in it, with the share of the item's words in order."""
        n, w = words_in(texts)
        found: list[dict[int, float]] = [{} for _ in range(n)]
        if not len(w.hash) or not len(self.owner):
            return found
        f, tried = feature_of(w.hash), set()
        for d, item in self.whole_items(f, w):
            found[d][item] = 1.0
        for d, at, item in chain(self.latent_pairs(f, w.first, cosine), self.outside_pairs(f, w.first, cosine) if len(self.outside) else ()):
            words = self.words[item]
            if len(words) < MIN_WORDS or item in found[d]:
                continue
            # The region holds the whole item wherever the window fell on it.
            a = max(int(w.first[d]), at - len(words))
            b = min(int(w.first[d + 1]), at + WINDOW + len(words))
            if (d, item, a) in tried:
                continue
            tried.add((d, item, a))
            share = self.share(words, w.hash[a:b])
            if share >= LCS or (share >= LCS_WITH_ANSWER and self.answered(item, w.hash[a:b])):
                found[d][item] = share
        return found

    @staticmethod
    def share(words: np.ndarray, region: np.ndarray) -> float:
        """Best LCS share over stretches of the region 1.5 times as long as the item."""
        if len(np.intersect1d(words, region)) < LCS_WITH_ANSWER * len(np.unique(words)):
            return 0.0
        size, best = int(len(words) * 1.5), 0.0
        for s in range(0, max(1, len(region) - size + len(words) // 2), max(1, len(words) // 2)):
            best = max(best, lcs_length(words, region[s : s + size]) / len(words))
        return best

    def answered(self, item: int, region: np.ndarray) -> bool:
        a = self.answers[item]
        return len(a) > 0 and lcs_length(a, region) >= ANSWER * len(a)


#: The benchmark's texts are sent to every task: at most so many characters in all; a larger one is run in parts.
MAX_BENCHMARK_CHARS = 8_000_000


class Retrieval:
    """Everything a task needs, built once in each worker from what was broadcast."""

    def __init__(self, docs: DataFrame, benchmark: DataFrame, rank: int, cosine: float):
        chars = benchmark.agg(F.sum(F.length("text"))).first()[0] or 0
        if chars > MAX_BENCHMARK_CHARS:
            raise ValueError(f"benchmark of {chars} characters; run it in parts of at most {MAX_BENCHMARK_CHARS}")
        items = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), "text").where("text is not null")
        idf = inverse_frequencies(docs)
        rows = [(r["item_id"], r["text"]) for r in items.orderBy("item_id", "text").collect()]
        self.shared, self.cosine, self.bench = docs.sparkSession.sparkContext.broadcast((rows, idf, latent_space(items, idf, rank))), cosine, None

    def __getstate__(self) -> tuple:
        return self.shared, self.cosine

    def __setstate__(self, state: tuple) -> None:
        (self.shared, self.cosine), self.bench = state, None

    def __call__(self, texts: pa.Array) -> dict[str, pa.Array]:
        self.bench = self.bench or Benchmark(*self.shared.value)
        found = self.bench.matches(texts, self.cosine)
        ids = [sorted(self.bench.ids[i] for i in f) for f in found]
        return {
            "_n_items": pa.array([len(f) for f in found], pa.int64()), "_item_ids": pa.array(ids, pa.list_(pa.int64())),
            "_best_share": pa.array([max(f.values(), default=0.0) for f in found], pa.float64()),
        }


FOUND = "_n_items bigint, _item_ids array<bigint>, _best_share double"


def decontaminate(docs: DataFrame, benchmark: DataFrame, rank: int = RANK, cosine: float = COSINE) -> DataFrame:
    """doc_id, contaminated, n_items, item_ids, best_share for every document.

    benchmark (item_id, text) must fit MAX_BENCHMARK_CHARS, which is checked; split a larger one and unite
    the verdicts.
    """
    rows, _ = tk.with_columns(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text"), Retrieval(docs, benchmark, rank, cosine), FOUND, 1 << 20)
    return rows.select("doc_id", (F.col("_n_items") > 0).alias("contaminated"), F.col("_n_items").alias("n_items"), F.col("_item_ids").alias("item_ids"), F.col("_best_share").alias("best_share"))


def keep_clean(docs: DataFrame, benchmark: DataFrame, rank: int = RANK, cosine: float = COSINE) -> DataFrame:
    """The rows of docs, all columns, in which no benchmark item is found."""
    rows, names = tk.with_columns(docs, Retrieval(docs, benchmark, rank, cosine), FOUND, 1 << 20)
    return rows.where(F.col(names[0]) == 0).drop(*names)
