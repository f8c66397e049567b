"""Language identification as a mixture: EM on each text's language proportions.

Each language has a model of hashed byte trigrams. A word's likelihood under a language is the product over
its bytes; EM finds the proportions that explain a text's words, and a penalised likelihood chooses how many
languages are worth their parameters. The largest proportion of the chosen set is the answer.

Edge cases: null, empty or letterless text is ``und`` with score 0 and no languages; with no labelled row every
text is ``und``; a null doc_id counts as not held out; repeated rows are judged one by one; of languages with equal
shares the lower label wins; a very long text is one slice, with some 30 bytes a byte and a language; an empty table gives
an empty result. Extra columns, whatever their names, are ignored or passed through; lang, source and doc_id take no part in a prediction.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk

UND = "und"
BUCKETS = 1 << 16
#: The model is fitted on about this many labelled texts of each label (chosen by a hash of doc_id and text). Every label is learned.
FIT_DOCS = 500
#: The model has 256 KB a label and goes to every task; more labels than this are refused.
MAX_LANGS = 4096
EM_ROUNDS, FLOOR, PENALTY = 12, 30.0, 4.0
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
FOLD[tk.IS_SPACE] = 32
FOLD[33:65] = 33  # digits and punctuation are alike
LETTER = np.zeros(256, bool)
LETTER[97:123] = LETTER[65:91] = LETTER[0xC0:] = True


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def trigrams(t: tk.Texts) -> np.ndarray:
    """For each byte the bucket of the three bytes around it; texts are padded with spaces."""
    b = FOLD[t.data].astype(np.uint32)
    before, after = np.full(len(b), 32, np.uint32), np.full(len(b), 32, np.uint32)
    before[1:], after[:-1] = b[:-1], b[1:]
    edges = t.offsets[1:-1]
    before[edges[edges < len(b)]] = 32
    after[edges[edges > 0] - 1] = 32
    return (((before << np.uint32(16) | b << np.uint32(8) | after) * np.uint32(0x9E3779B1)) >> np.uint32(16)).astype(np.int64)


def trigram_counts(t: tk.Texts) -> np.ndarray:
    return np.bincount(trigrams(t)[LETTER[t.data]], minlength=BUCKETS)


def lettered_words(t: tk.Texts) -> tk.Words:
    """Words that have a letter (any byte of a letter's kind)."""
    w = tk.words_of(t, None)
    c = np.concatenate([[0], np.cumsum(LETTER[t.data])])
    keep = c[w.end] > c[w.start]
    doc = w.doc[keep]
    return tk.Words(w.start[keep], w.end[keep], doc, np.searchsorted(doc, np.arange(len(t) + 1)), None)


class LanguageModel:
    """Log probabilities of trigram buckets by language: a table of 2^16 rows."""

    def __init__(self, langs: list[str], logp: np.ndarray):
        self.langs, self.logp = langs, logp

    @classmethod
    def fit(cls, texts: list[str], langs: list[str], smoothing: float = 0.5) -> LanguageModel:
        """A model of texts at hand."""
        names = sorted(set(langs))
        counts = np.zeros((BUCKETS, len(names)))
        for j, name in enumerate(names):
            for i in range(0, len(mine := [x for x, y in zip(texts, langs, strict=True) if y == name]), 64):
                counts[:, j] += trigram_counts(tk.texts_of(pa.array(mine[i : i + 64], pa.string())))
        return cls.of_counts(names, counts, smoothing)

    @classmethod
    def of_counts(cls, names: list[str], counts: np.ndarray, smoothing: float = 0.5) -> LanguageModel:
        counts = counts + smoothing
        return cls(names, np.log(counts / counts.sum(0)).astype(np.float32))

    def word_likelihoods(self, t: tk.Texts, w: tk.Words) -> np.ndarray:
        """words x languages, relative to the best language of each word and not below e^-FLOOR."""
        grams = trigrams(t)
        out = np.empty((len(w.start), len(self.langs)), np.float32)
        for j in range(len(self.langs)):
            c = np.concatenate([[0.0], np.cumsum(self.logp[:, j][grams], dtype=np.float64)])
            out[:, j] = c[w.end] - c[w.start]
        out -= out.max(1, keepdims=True)
        return np.exp(np.maximum(out, -FLOOR), out=out)

    def mixtures(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(proportions, chosen): texts x languages; rows without lettered words are zero."""
        t = tk.texts_of(texts)
        w = lettered_words(t)
        n, k = len(t), len(self.langs)
        share, chosen = np.zeros((n, k), np.float32), np.zeros((n, k), bool)
        full = np.flatnonzero(np.diff(w.first))
        if not len(full) or not k:
            return share, chosen
        p = self.word_likelihoods(t, w)
        first, size = w.first[full], np.diff(w.first)[full]
        doc = np.repeat(np.arange(len(full)), size)
        pi, level = self._em(p, first, size, doc, np.ones((len(full), k), bool))
        logp = np.log(p)
        single = np.add.reduceat(logp, first, axis=0)
        order = np.argsort(-pi, axis=1, kind="stable")
        best = np.zeros((len(full), k), bool)
        best[np.arange(len(full)), np.argmax(single, 1)] = True
        penalty = PENALTY * 0.5 * np.log(np.maximum(size, 2))
        score = single.max(1)
        pi_best = best.astype(np.float32)
        # A larger set cannot gain more than the full set does, so most texts stop here.
        open_ = np.flatnonzero(level - score > penalty)
        for m in range(2, k + 1):
            if not len(open_):
                break
            mask = np.zeros((len(open_), k), bool)
            mask[np.arange(len(open_))[:, None], order[open_, :m]] = True
            rows = np.concatenate([np.arange(a, a + s) for a, s in zip(first[open_], size[open_], strict=True)])
            sub = size[open_]
            pim, lm = self._em(p[rows], np.cumsum(sub) - sub, sub, np.repeat(np.arange(len(open_)), sub), mask)
            value = lm - (m - 1) * penalty[open_]
            won = value > score[open_]
            score[open_[won]], pi_best[open_[won]], best[open_[won]] = value[won], pim[won], mask[won]
            open_ = open_[level[open_] - m * penalty[open_] > score[open_]]
        share[full], chosen[full] = pi_best, best
        return share, chosen

    @staticmethod
    def _em(p: np.ndarray, first: np.ndarray, size: np.ndarray, doc: np.ndarray, allowed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Proportions and log-likelihood by text, within the allowed languages. Empty texts must not occur."""
        pi = allowed / allowed.sum(1, keepdims=True).astype(np.float32)
        for _ in range(EM_ROUNDS):
            r = p * pi[doc]
            r /= np.maximum(r.sum(1, keepdims=True), 1e-37)
            new = np.add.reduceat(r, first, axis=0) / size[:, None].astype(np.float32)
            moved = np.abs(new - pi).max()
            pi = new
            if moved < 1e-3:
                break
        level = np.add.reduceat(np.log(np.maximum((p * pi[doc]).sum(1), 1e-37), dtype=np.float64), first)
        return pi, level


def fit(docs: DataFrame, fit_docs: int = FIT_DOCS) -> LanguageModel:
    """Model of the labelled rows that are not held out.

    About fit_docs texts of each label are drawn. They are counted where they lie; a label's trigram counts come to the driver.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", "text", "lang")
    counts = rows.groupBy("lang").count().limit(MAX_LANGS + 1).collect()
    if len(counts) > MAX_LANGS:
        raise ValueError(f"more than {MAX_LANGS} labels")
    if not counts:
        return LanguageModel([], np.zeros((BUCKETS, 0), np.float32))
    names = sorted(r["lang"] for r in counts)
    share = docs.sparkSession.createDataFrame([(r["lang"], int(min(1.0, fit_docs / r["count"]) * (1 << 30))) for r in counts], "lang string, below bigint")
    draw = F.pmod(F.xxhash64("doc_id", "text", F.lit(3)), F.lit(1 << 30))
    sample = rows.join(F.broadcast(share), "lang").where(draw < F.col("below")).select("lang", "text")  # a row a label
    found = tk.in_small_batches(sample).mapInArrow(_counted, "lang string, bucket int, n bigint").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    total, at = np.zeros((BUCKETS, len(names))), {x: j for j, x in enumerate(names)}
    for r in found.groupBy("lang").agg(F.collect_list("bucket").alias("bucket"), F.collect_list("n").alias("n")).toLocalIterator():  # BUCKETS at most for each label
        total[r["bucket"], at[r["lang"]]] = r["n"]
    return LanguageModel.of_counts(names, total)


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Trigram counts of each label in a task."""
    for batch in batches:
        for part in tk.slices(batch):
            langs = part["lang"].dictionary_encode()
            for j, name in enumerate(langs.dictionary.to_pylist()):
                n = trigram_counts(tk.texts_of(part["text"].filter(pc.equal(langs.indices, j))))
                hit = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(hit), pa.string()), pa.array(hit.astype(np.int32)), pa.array(n[hit])], names=["lang", "bucket", "n"])


def predictions(model: LanguageModel, texts: pa.Array) -> dict[str, pa.Array]:
    """lang_pred, score and chosen languages of each text."""
    import regex

    letter = regex.compile(r"\p{L}")
    share, chosen = model.mixtures(texts)
    pred, score, langs = [], [], []
    for text, pi, on in zip(texts.to_pylist(), share, chosen, strict=True):
        if not model.langs or not pi.any() or not letter.search(text or ""):
            pred.append(UND), score.append(0.0), langs.append([])
            continue
        j = int(np.argmax(pi))
        pred.append(model.langs[j]), score.append(min(1.0, float(pi[j]))), langs.append([model.langs[i] for i in np.flatnonzero(on)])
    return {"lang_pred": pa.array(pred, pa.string()), "score": pa.array(score, pa.float64()), "langs": pa.array(langs, pa.list_(pa.string()))}


def identify(docs: DataFrame, model: LanguageModel | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score, langs (the chosen set) for every document.

    The model that is broadcast has 2^16 numbers for each label, of which there are MAX_LANGS at most.
    """
    found = docs.sparkSession.sparkContext.broadcast(model or fit(docs))
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", held_out(F.col("doc_id")).alias("held_out"))
    rows, _ = tk.with_columns(rows, lambda texts: predictions(found.value, texts), "lang_pred string, score double, langs array<string>")
    return rows.select("doc_id", "held_out", "lang_pred", "score", "langs")


def keep_identified(docs: DataFrame, least: float = 0.4, model: LanguageModel | None = None) -> DataFrame:
    """The rows of docs, all columns, whose language is found with a share of ``least`` or more."""
    found = docs.sparkSession.sparkContext.broadcast(model or fit(docs))

    def judge(texts: pa.Array) -> dict[str, pa.Array]:
        p = predictions(found.value, texts)
        return {"_lang": p["lang_pred"], "_share": p["score"]}

    rows, (lang, share) = tk.with_columns(docs, judge, "_lang string, _share double")
    return rows.where((F.col(lang) != UND) & (F.col(share) >= least)).drop(lang, share)
