"""Quality rules as weak supervision: rules vote or abstain, EM learns how far each can be trusted.

Every rule says good (1), bad (-1) or nothing (0). Documents with equal votes are one pattern, so
EM sees at most 3^10 patterns with their counts, however many documents there are.

Edge cases: null or empty text has no words, fails the base test and is not kept. Null doc_id and repeated
rows are judged row by row. A very long text is measured whole, in a slice of its own, with some 50 bytes a byte. A posterior of
exactly the asked one is kept. An empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk

SYMBOLS = np.zeros(256, bool)
SYMBOLS[[ord(c) for c in "#*$%&|<>"]] = True
HAS_WORD = re.compile(rb"[^\x20\x09-\x0D]")
MIN_WORDS = 50
#: Each votes on one measure of the whole text; thresholds stand in ``measure``.
RULES = ("symbols", "symbol_words", "letterless", "letters", "capitals", "shouting", "dup_lines", "repeats", "sentences", "variety")
FEATURES = "doc_id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, votes string"


def _dup_lines(data: bytes) -> tuple[int, int]:
    """(lines with a word equal to an earlier line, lines with a word)."""
    seen, dup, n = set(), 0, 0
    for line in data.split(b"\n"):
        if HAS_WORD.search(line):
            n += 1
            dup += line in seen
            seen.add(line)
    return dup, n


def repeat_words(w: tk.Words, n_docs: int) -> np.ndarray:
    """Words inside 3-word windows that a text has twice or more."""
    h, n = w.hash, max(0, len(w.hash) - 2)
    step = tk.U(0xA0761D6478BD642F)
    acc = (h[:n] * step + h[1 : 1 + n]) * step + h[2 : 2 + n]
    inside = w.doc[:n] == w.doc[2 : 2 + n] if n else np.zeros(0, bool)
    at = np.flatnonzero(inside)
    key = tk.mix64(acc[at] ^ tk.mix64(w.doc[at].astype(np.uint64) + tk.U(1)))
    order = np.argsort(key, kind="stable")
    ks = key[order]
    same = ks[1:] == ks[:-1]
    twice = np.zeros(len(ks), bool)
    twice[1:] |= same
    twice[:-1] |= same
    hit = at[order[twice]]
    covered = np.zeros(len(h), bool)
    for i in range(3):
        covered[hit + i] = True
    return np.bincount(w.doc[covered], minlength=n_docs)


def _vote(bad: np.ndarray, good: np.ndarray) -> np.ndarray:
    return np.where(bad, -1, np.where(good, 1, 0)).astype(np.int8)


def measure(batch: pa.RecordBatch) -> dict[str, np.ndarray]:
    """Contract measures and rule votes of one slice of (doc_id, text)."""
    t = tk.texts_of(batch["text"])
    n = len(t)
    w = tk.words_of(t, tk.BYTE_VALUE)
    per = lambda mask: np.diff(np.concatenate([[0], np.cumsum(mask)])[t.offsets])
    space = per(tk.IS_SPACE[t.data])
    points = per((t.data & 0xC0) != 0x80)
    n_words, word_chars = np.diff(w.first), points - space
    symbols = per(SYMBOLS[t.data])
    small = ((t.data >= 97) & (t.data <= 122)) | (t.data >= 0xC0)  # a lead byte stands for one letter
    large = (t.data >= 65) & (t.data <= 90)
    upper, lower = per(large), per(small)
    ends, shouts = per((t.data == 46) | (t.data == 33) | (t.data == 63)), per(t.data == 33)
    within = lambda mask: (c := np.concatenate([[0], np.cumsum(mask)]))[w.end] > c[w.start]
    symbol_words = np.bincount(w.doc[within(SYMBOLS[t.data])], minlength=n)
    letterless = np.bincount(w.doc[~within(small | large)], minlength=n)
    raw = t.data.tobytes()
    lines = np.array([_dup_lines(raw[a:b]) for a, b in zip(t.offsets[:-1], t.offsets[1:], strict=True)], np.int64).reshape(n, 2)
    repeat = repeat_words(w, n)
    key = tk.mix64(w.hash ^ tk.mix64(w.doc.astype(np.uint64) + tk.U(1)))
    order = np.argsort(key, kind="stable")
    new = np.ones(len(key), bool)
    new[1:] = key[order][1:] != key[order][:-1]
    distinct = np.bincount(w.doc[order[new]], minlength=n)
    words, chars = np.maximum(n_words, 1), np.maximum(word_chars, 1)
    letters, n_lines = np.maximum(upper + lower, 1), np.maximum(lines[:, 1], 1)
    votes = {
        "symbols": _vote(symbols > 0.10 * words, symbols <= 0.02 * words),
        "symbol_words": _vote(symbol_words > 0.10 * words, symbol_words <= 0.02 * words),
        "letterless": _vote(letterless > 0.15 * words, letterless <= 0.03 * words),
        "letters": _vote(upper + lower < 0.85 * chars, upper + lower >= 0.9 * chars),
        "capitals": _vote(upper > 0.3 * letters, upper <= 0.12 * letters),
        "shouting": _vote(shouts > 0.15 * words, shouts <= 0.03 * words),
        "dup_lines": _vote(lines[:, 0] > 0.2 * n_lines, lines[:, 0] == 0),
        "repeats": _vote(repeat > 0.2 * words, repeat <= 0.05 * words),
        "sentences": _vote(ends * 80 < n_words, ends * 50 >= n_words),
        "variety": _vote(distinct < 0.25 * words, distinct >= 0.35 * words),
    }
    failed = (n_words < MIN_WORDS) | (100 * repeat > 50 * n_words)
    code = np.stack([votes[r] for r in RULES], 1) + 1
    text = [bytes(48 + row).decode() for row in code.astype(np.uint8)] if n else []
    return {
        "doc_id": batch["doc_id"].cast(pa.int64()), "n_words": n_words, "word_chars": word_chars, "n_symbols": symbols, "n_dup_lines": lines[:, 0],
        "n_repeat_words": repeat, "base_failed": failed, "votes": text,
    }


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = {"base_failed": pa.bool_(), "votes": pa.string()}
    for batch in batches:
        for part in tk.slices(batch):
            found = measure(part)
            yield pa.RecordBatch.from_arrays([v if isinstance(v, pa.Array) else pa.array(v, kinds.get(k, pa.int64())) for k, v in found.items()], names=list(found))


def features(docs: DataFrame) -> DataFrame:
    """Measures and votes (one digit a rule: 0 bad, 1 abstains, 2 good) of every document."""
    return tk.in_small_batches(docs.select("doc_id", "text")).mapInArrow(_measured, FEATURES)


def fit_label_model(votes: np.ndarray, counts: np.ndarray, rounds: int = 100, tolerance: float = 1e-9) -> dict:
    """EM for two hidden classes. votes: patterns x rules in {-1, 0, 1}; counts: documents by pattern.

    Each rule has, for each class, probabilities of its three votes (with a prior that it is right
    more often than wrong, which also fixes which class is the good one).
    """
    prior, m = 0.8, votes.shape[1]
    weight = counts.sum()
    prob = np.empty((2, m, 3))
    prob[0], prob[1] = (0.5, 0.3, 0.2), (0.2, 0.3, 0.5)
    onehot = np.stack([votes == v for v in (-1, 0, 1)], 2).astype(float)
    strength = max(1.0, 0.002 * weight)
    pseudo = strength * np.array([[0.5, 0.3, 0.2], [0.2, 0.3, 0.5]])[:, None, :]
    last = -np.inf
    for _ in range(rounds):
        logp = np.einsum("pmv,cmv->pc", onehot, np.log(prob)) + np.log([1 - prior, prior])
        top = logp.max(1, keepdims=True)
        post = np.exp(logp - top)
        total = post.sum(1, keepdims=True)
        post /= total
        level = float((counts * (np.log(total[:, 0]) + top[:, 0])).sum())
        mass = np.einsum("pc,p,pmv->cmv", post, counts, onehot) + pseudo
        prob = mass / mass.sum(2, keepdims=True)
        prior = float(np.clip((post[:, 1] @ counts + 1) / (weight + 2), 0.01, 0.99))
        if abs(level - last) <= tolerance * abs(level):
            break
        last = level
    return {"prior": prior, "prob": prob, "posterior": post[:, 1]}


def rule_accuracies(model: dict) -> dict[str, float]:
    """Estimated share of right votes among the votes each rule casts."""
    p, pr = model["prob"], np.array([1 - model["prior"], model["prior"]])
    right = pr[0] * p[0, :, 0] + pr[1] * p[1, :, 2]
    wrong = pr[0] * p[0, :, 2] + pr[1] * p[1, :, 0]
    return dict(zip(RULES, right / (right + wrong), strict=True))


def judge(docs: DataFrame, keep_from: float = 0.5) -> DataFrame:
    """Measures, quality (posterior that the document is good) and kept for every document.

    The vote patterns that come to the driver are at most 3^10.
    """
    from taxomine.session import cut

    rows = cut(features(docs), "quality-features")
    found = rows.where("not base_failed").groupBy("votes").count().collect()
    spark = docs.sparkSession
    table = []
    if found:
        votes = np.array([[int(c) - 1 for c in r["votes"]] for r in found])
        counts = np.array([r["count"] for r in found], float)
        model = fit_label_model(votes, counts)
        table = [(r["votes"], float(p)) for r, p in zip(found, model["posterior"], strict=True)]
    quality = F.broadcast(spark.createDataFrame(table, "votes string, quality double"))
    rows = rows.join(quality, "votes", "left")
    return rows.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & (F.coalesce("quality", F.lit(0.0)) >= keep_from)).alias("kept"), "votes", F.when(F.col("base_failed"), 0.0).otherwise(F.col("quality")).alias("quality"))
