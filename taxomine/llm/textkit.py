"""Whole texts as flat numpy arrays: words, hashes and slices of Arrow batches.

Work is done on slices of a few MB of text, so memory follows the slice (or one very long
text), not the Arrow batch. Hashes are 64-bit; at 10^12 different words or shingles in one comparison
the chance of any false match stays below that of a disk error, and comparisons are
only ever made within pairs or buckets.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from taxomine.llm.names import unused

SLICE_BYTES = 1 << 20
U = np.uint64
_MULT = U(0x9E3779B97F4A7C15 | 1)
_INV = U(pow(int(_MULT), -1, 1 << 64))
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalise 64-bit hashes so that every bit depends on all."""
    x = np.atleast_1d(x)
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


BYTE_VALUE = mix64(np.arange(1, 257, dtype=np.uint64) * U(0x632BE59BD9B4E019))
#: All ASCII but letters and digits.
NOT_ALNUM = np.array([i < 128 and not chr(i).isalnum() for i in range(256)])
#: The same with A-Z read as a-z.
FOLDED_VALUE = BYTE_VALUE.copy()
FOLDED_VALUE[65:91] = BYTE_VALUE[97:123]
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the multiplier and of its inverse, grown on demand."""
    if "up" not in _powers or len(_powers["up"]) < n:
        size = max(n, SLICE_BYTES + 4096)
        for name, base in (("up", _MULT), ("down", _INV)):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            _powers[name] = np.multiply.accumulate(p)
    return _powers["up"], _powers["down"]


def prefix_hash(data: np.ndarray, values: np.ndarray = BYTE_VALUE) -> np.ndarray:
    """c with c[i] the hash of data[:i]; see range_hash."""
    up, _ = powers(len(data) + 1)
    c = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(values[data] * up[: len(data)], out=c[1:])
    return c


def range_hash(c: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of each data[start:end], the same wherever the bytes stand."""
    _, down = powers(len(c))
    return mix64((c[end] - c[start]) * down[start])


def tidied(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """run, and then the worker's free memory given back: Spark keeps idle workers, and other stages need the room."""

    @functools.wraps(run)
    def then_trimmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            trim()

    return then_trimmed


def trim() -> None:
    """Return freed memory of Arrow and of the C library to the system, where that can be asked for."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass


@dataclass
class Texts:
    data: np.ndarray  # bytes of all texts
    offsets: np.ndarray  # n + 1

    def __len__(self) -> int:
        return len(self.offsets) - 1


def texts_of(column: pa.Array) -> Texts:
    """A string column as bytes and offsets; null counts as empty."""
    column = column.cast(pa.large_binary() if pa.types.is_binary(column.type) else pa.large_string()).fill_null("" if not pa.types.is_binary(column.type) else b"")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and len(column) else np.zeros(0, np.uint8)
    return Texts(raw, off - off[0] if len(column) else np.zeros(1, np.int64))


def slices(batch: pa.RecordBatch, text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of about ``most`` bytes of text; a longer text is alone."""
    if not batch.num_rows:
        return
    import pyarrow.compute as pc

    size = pc.fill_null(pc.binary_length(batch[text]), 0).to_numpy(zero_copy_only=False)
    total, start = 0, 0
    for i, n in enumerate(size):
        if i > start and total + n > most:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += n
    yield batch.slice(start)


def in_small_batches(df, rows: int = 1000, size: int = 4 << 20):
    """df, with Arrow batches of its session held to so many rows and about so many bytes; smaller limits of the user stay.

    With the usual 10,000 rows a batch of documents fills tens of MB in the JVM and in each Python worker. Spark
    reads the limits when a plan runs, not when it is made, so they cannot be put back here; they change no result.
    """
    conf = df.sparkSession.conf
    for name, most in (("maxRecordsPerBatch", rows), ("maxBytesPerBatch", size)):
        now = str(conf.get(f"spark.sql.execution.arrow.{name}")).removesuffix("b")
        if not now.isdigit() or not 0 < int(now) <= most:
            conf.set(f"spark.sql.execution.arrow.{name}", str(most))
    return df


def with_columns(docs, judge: Callable[[pa.Array], dict[str, pa.Array]], schema: str, most: int = SLICE_BYTES):
    """(docs plus columns that ``judge`` makes from slices of the text, their names); every row and column is passed through.

    schema: the new columns as DDL; a name that docs has already gets underscores.
    """
    from pyspark.sql.types import StructField, StructType

    new = StructType.fromDDL(schema).fields
    names = unused(docs, *[f.name for f in new])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, most=most):
                yield pa.RecordBatch.from_arrays([*part.columns, *judge(part["text"]).values()], names=[*part.schema.names, *names])

    fields = [StructField(name, f.dataType) for name, f in zip(names, new, strict=True)]
    return in_small_batches(docs).mapInArrow(tidied(run), StructType(docs.schema.fields + fields)), names


@dataclass
class Words:
    start: np.ndarray
    end: np.ndarray
    doc: np.ndarray  # index of the text
    first: np.ndarray  # n + 1: words of text i are first[i]:first[i + 1]
    hash: np.ndarray | None


def words_of(t: Texts, values: np.ndarray | None = FOLDED_VALUE, space: np.ndarray = IS_SPACE) -> Words:
    """Maximal runs of bytes outside ``space`` (space and 9-13); none crosses texts. values None: no hashes."""
    n = len(t.data)
    word = ~space[t.data]
    before = np.empty(n, bool)
    after = np.empty(n, bool)
    if n:
        before[0], after[-1] = False, False
        before[1:], after[:-1] = word[:-1], word[1:]
        edges = t.offsets[1:-1]
        before[edges[edges < n]] = False
        after[edges[edges > 0] - 1] = False
    start = np.flatnonzero(word & ~before)
    end = np.flatnonzero(word & ~after) + 1
    first = np.searchsorted(start, t.offsets)
    doc = np.repeat(np.arange(len(t)), np.diff(first))
    return Words(start, end, doc, first, range_hash(prefix_hash(t.data, values), start, end) if values is not None else None)


def shingles_of(w: Words, n_docs: int, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first): hashes of k-word shingles by text; with 1 to k-1 words, one of the whole sequence."""
    h, count = w.hash, np.diff(w.first)
    step = U(0xD6E8FEB86659FD93)
    n = max(0, len(h) - k + 1)
    acc = np.zeros(n, np.uint64)
    for i in range(k):
        acc = acc * step + h[i : i + n]
    inside = w.doc[:n] == w.doc[k - 1 : k - 1 + n] if n else np.zeros(0, bool)
    long_hash, long_doc = mix64(acc[inside]), w.doc[:n][inside]
    short = np.flatnonzero((count > 0) & (count < k))
    short_hash = np.empty(len(short), np.uint64)
    for j, i in enumerate(short):
        x = U(0)
        with np.errstate(over="ignore"):
            for v in h[w.first[i] : w.first[i + 1]]:
                x = x * step + v
            short_hash[j] = x + U(int(count[i]))
    doc = np.concatenate([long_doc, short])
    order = np.argsort(doc, kind="stable")
    doc = doc[order]
    return np.concatenate([long_hash, mix64(short_hash)])[order], np.searchsorted(doc, np.arange(n_docs + 1))
