"""Repeated passages by enhanced suffix arrays, in buckets that need no global suffix array.

Two equal strings of WIDTH bytes have the same minimiser (least hash of their substrings of GRAMS[0] bytes), so suffixes that
share WIDTH bytes always fall in one bucket. Neighbouring suffixes of one minimiser are sent as one segment.
Equal segments are one weighted leaf; a bucket with one segment class needs no text at all. In the others
a suffix array with common prefix lengths is built over one segment of each class, and a stack scan walks
its interval tree: intervals of WIDTH bytes or more whose occurrences differ in the byte before are repeats with all
their occurrences. (Before a segment's start the repeat goes on in the segment before, so there they always count.) A
bucket with more than ``hot`` classes is split by the minimiser of a longer gram, whose buckets have suffix arrays of
their own; where the gram is the whole string of WIDTH bytes, a bucket is one string.

``Repeats.groups`` goes on to maximal repeats of any length. Every one of them begins where the bytes before the
occurrences of its first WIDTH bytes differ. From each such start the text to the end of its repeated run is a suffix;
suffixes with one beginning are sorted by Spark and scanned as a stream with a stack of open intervals, a first stretch
of bytes at a time: only suffixes that share a stretch and differ after it meet again over the next, longer one. So no task holds
more than the stack and one stretch of two suffixes, and copies are sent once.

Edge cases: null text is empty; texts under WIDTH bytes have no repeats; equal rows are documents of their own and
repeat each other wholly; a null doc_id is a document like others; an empty table gives an empty result; matches never
cross documents; texts above CHUNK bytes are cut into overlapping chunks, whose windows are those of the whole text; ties do not
occur, as all occurrences count. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk
from taxomine.session import cut, drop

WIDTH = 200
#: Lengths of the grams whose minimisers make buckets: for all, for buckets above HOT classes, and for those still above it.
GRAMS = (40, 120, WIDTH)
HOT = 5_000
SLICE, BATCH_BYTES, CHUNK = 1 << 19, 1 << 19, 1 << 20
NO_ID = -(1 << 63)
#: Bits of a segment's place: its first window, number of windows, and the byte before (0 at a text's start, else one more than it).
SIZE_BITS, LEFT_BITS = 11, 9


def segments(t: tk.Texts, gram: int = GRAMS[0]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, windows, key, class) of each run of windows with one minimiser, the leftmost least gram of each.

    A minimiser at one place serves at most WIDTH - gram + 1 windows, and no two of them are equal.
    """
    n, span = len(t.data), WIDTH - gram + 1
    if n < WIDTH:
        return tuple(np.zeros(0, d) for d in (np.int64, np.int64, np.uint64, np.uint64))
    c = tk.prefix_hash(t.data)
    at = np.arange(n - gram + 1)
    grams, size = tk.range_hash(c, at, at + gram), 1
    least = grams
    while size * 2 <= span:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    if size < span:
        least = np.minimum(least[: len(least) - (span - size)], least[span - size :])
    windows = np.arange(len(least))
    valid = windows + WIDTH <= np.repeat(t.offsets[1:], np.diff(t.offsets))[: len(least)]
    moved = (least[1:] != least[:-1]) | (grams[: len(least) - 1] == least[:-1])  # the minimiser fell out on the left
    new, stop = valid.copy(), valid.copy()
    new[1:] &= ~valid[:-1] | moved
    stop[:-1] &= ~valid[1:] | moved
    start = np.flatnonzero(new)
    size = np.flatnonzero(stop) + 1 - start
    return start, size, least[start], tk.range_hash(c, start, start + size + WIDTH - 1)


def bytes_before(t: tk.Texts, at: np.ndarray) -> np.ndarray:
    """0 at a text's start, else one more than the byte before."""
    inside = at != t.offsets[np.searchsorted(t.offsets, at, "right") - 1]
    return np.where(inside, t.data[np.maximum(at - 1, 0)].astype(np.int64) + 1, 0) if len(t.data) else np.zeros(len(at), np.int64)


SEGMENT = "key bigint, class bigint, d bigint, th bigint, pos bigint"


def _segmented(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in tk.slices(batch, most=SLICE):
            t = tk.texts_of(part["text"])
            for chunk, first in _chunks(t):
                start, size, key, kind = segments(chunk)
                start = start + first
                doc = np.searchsorted(t.offsets, start, "right") - 1
                pos = (start - t.offsets[doc]) << (SIZE_BITS + LEFT_BITS) | size << LEFT_BITS | bytes_before(t, start)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(kind.view(np.int64)), pa.array(part["d"].to_numpy()[doc]), pa.array(part["th"].to_numpy()[doc]), pa.array(pos)],
                                                 names=["key", "class", "d", "th", "pos"])


def _chunks(t: tk.Texts) -> Iterator[tuple[tk.Texts, int]]:
    """(texts, bytes before them): all texts at once, or one long text in chunks that share all but one byte of a window."""
    if len(t) != 1 or len(t.data) <= CHUNK:
        yield t, 0
        return
    for a in range(0, len(t.data) - WIDTH + 1, CHUNK):
        data = t.data[a : a + CHUNK + WIDTH - 1]
        yield tk.Texts(data, np.array([0, len(data)], np.int64)), a


def _begin(pos: Column | str = "pos") -> Column:
    return F.shiftright(pos, SIZE_BITS + LEFT_BITS)


def _windows(pos: Column | str = "pos") -> Column:
    return F.shiftright(pos, LEFT_BITS).bitwiseAND(F.lit((1 << SIZE_BITS) - 1))


def _left(pos: Column | str = "pos") -> Column:
    return F.col(pos).bitwiseAND(F.lit((1 << LEFT_BITS) - 1))


def _diverse() -> Column:
    """Occurrences (n, least and greatest byte before: lo, hi) differ in what stands before them; two texts' starts differ."""
    return (F.col("n") > 1) & ((F.col("lo") != F.col("hi")) | (F.col("lo") == 0))


# ---- enhanced suffix array of one batch of segments

BASE_BYTES = 7


def suffix_array(data: np.ndarray, bounds: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, lcp): the suffixes at ``starts`` sorted, and common prefix lengths of neighbours (lcp[0] = 0).

    A suffix ends with its segment (bounds: n + 1 offsets). Ranks double from seven bytes on and only the last
    are kept; common prefixes come from a binary search over substring hashes, so memory is some 40 bytes a byte.
    """
    n, size = len(data), np.diff(bounds)
    end = np.repeat(bounds[1:].astype(np.int32), size)
    place = np.arange(n, dtype=np.int32)
    key = np.zeros(n, np.int64)
    for i in range(BASE_BYTES):
        key *= 257
        m = max(0, n - i)
        key[:m] += np.where(place[:m] + i < end[:m], data[i:].astype(np.int16) + 1, 0)
    reach, length = BASE_BYTES, int(size.max()) if n else 0
    rank = np.zeros(n + 1, np.int32)
    while n:
        order = np.argsort(key)
        key = key[order]
        rank[order] = np.cumsum(np.concatenate([[True], key[1:] != key[:-1]]), dtype=np.int32)
        del order
        if reach >= length:
            break
        nxt = place + np.int32(reach)
        key = rank[:n] * np.int64(n + 1) + rank[np.where(nxt < end, nxt, n)]
        reach *= 2
    order = starts[np.argsort(rank[starts], kind="stable")]
    del key, rank, place
    lcp = np.zeros(len(order), np.int64)
    if len(order) > 1:
        i, j = order[:-1], order[1:]
        c = tk.prefix_hash(data)
        low, high = np.zeros(len(i), np.int64), np.minimum(end[i] - i, end[j] - j)
        while (open_ := low < high).any():
            mid = (low + high + 1) // 2
            same = tk.range_hash(c, i, i + mid) == tk.range_hash(c, j, j + mid)
            low, high = np.where(open_ & same, mid, low), np.where(open_ & ~same, mid - 1, high)
        lcp[1:] = low
    return order, lcp


def maximal_intervals(lcp: list[int], left: list[int], least: int = WIDTH) -> list[tuple[int, int, int]]:
    """(lcp, first, last) of the interval tree's nodes of ``least`` or more with different bytes before them.

    left[r]: the byte before suffix r, or a value of its own at a segment's start. Parents come after children.
    """
    found, stack, n = [], [], len(lcp)
    for r in range(1, n + 1):
        here = lcp[r] if r < n else 0
        first, same = r - 1, left[r - 1]
        while stack and stack[-1][0] > here:
            depth, first, kept = stack.pop()
            if kept != same:
                kept = None
            if kept is None:
                found.append((depth, first, r - 1))
            same = kept
        if here >= least:
            if stack and stack[-1][0] == here:
                if stack[-1][2] != same:
                    stack[-1][2] = None
            else:
                stack.append([here, first, same])
    return found


def _array_of(texts: list[bytes], windows: np.ndarray) -> tuple[np.ndarray, ...]:
    """(segment, start in it, common prefix with the one before, byte before) of the sorted suffixes of WIDTH bytes or more.

    The byte before is one more than it; at a segment's start it is a negative number of the suffix's own.
    """
    bounds = np.concatenate([[0], np.cumsum([len(x) for x in texts])]).astype(np.int64)
    data = np.frombuffer(b"".join(texts), np.uint8)
    seg = np.repeat(np.arange(len(texts)), windows)
    inner = np.arange(len(seg)) - np.repeat(np.cumsum(windows) - windows, windows)
    order, lcp = suffix_array(data, bounds, bounds[seg] + inner)
    which = np.searchsorted(bounds, order, "right") - 1
    start = order - bounds[which]
    left = np.where(start == 0, -1 - np.arange(len(order)), data[np.maximum(order - 1, 0)].astype(np.int64) + 1)
    return which, start, lcp, left


def _runs(flags: np.ndarray) -> Iterator[tuple[int, int]]:
    at = np.flatnonzero(np.diff(np.concatenate([[False], flags, [False]]).astype(np.int8)))
    return zip(at[::2].tolist(), at[1::2].tolist(), strict=True)


def repeats_of(array: tuple[np.ndarray, ...]) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """Repeats among segments as (length, segment numbers, starts in them), from a suffix array."""
    which, start, lcp, left = array
    out = []
    for a, b in _runs(lcp >= WIDTH):
        # Ranks a-1 .. b-1 share WIDTH bytes.
        for depth, lo, hi in maximal_intervals([0, *lcp[a:b].tolist()], left[a - 1 : b].tolist()):
            r = slice(a - 1 + lo, a + hi)
            out.append((depth, which[r], start[r]))
    return out


def starts_of(array: tuple[np.ndarray, ...], n: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(segments, windows) whose strings of WIDTH bytes occur with different bytes before them. n, lo, hi: of the segments."""
    which, start, lcp, left = array
    group = np.cumsum(~(lcp >= WIDTH)) - 1 if len(lcp) else np.zeros(0, np.int64)
    first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]])) if len(group) else np.zeros(0, np.int64)
    edge = start == 0
    least, most = np.where(edge, lo[which], left), np.where(edge, hi[which], left)
    if not len(first):
        return which, start
    many = np.add.reduceat(n[which], first) > 1
    least, most = np.minimum.reduceat(least, first), np.maximum.reduceat(most, first)
    hit = (many & ((least != most) | (least == 0)))[group]
    return which[hit], start[hit]


def _key_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, list[bytes], dict]]:
    """Whole buckets (rows sorted by key), gathered to about BATCH_BYTES."""
    held, size = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        key = batch["bucket"].to_numpy()
        cuts = [0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            part = batch.slice(a, b - a)
            if size > BATCH_BYTES and held[-1]["bucket"][0].as_py() != key[a]:
                yield pa.Table.from_batches(held).combine_chunks()
                held, size = [], 0
            held.append(part)
            size += part["text"].nbytes if part.num_rows else 0
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _covered(found: list[tuple[int, np.ndarray, np.ndarray]], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(segment, start, stop) of the merged runs that occurrences cover; ``length``: more than any segment has."""
    seg = np.concatenate([f[1] for f in found])
    start = np.concatenate([f[2] for f in found]) + seg * length
    stop = start + np.repeat([f[0] for f in found], [len(f[1]) for f in found])
    order = np.argsort(start, kind="stable")
    start, stop = start[order], np.maximum.accumulate(stop[order])
    new = np.ones(len(start), bool)
    new[1:] = start[1:] > stop[:-1]
    first = np.flatnonzero(new)
    last = np.concatenate([first[1:] - 1, [len(start) - 1]])
    which = start[first] // length
    return which, start[first] - which * length, stop[last] - which * length


REPEAT = "key bigint, class bigint, start bigint, length bigint"


def _searched(starts: bool):
    """Runs of segments that occurrences of repeats cover, and with ``starts`` the places where maximal repeats can begin (length 0)."""

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _key_batches(batches):
            texts = table["text"].to_pylist()
            array = _array_of(texts, np.array([len(x) for x in texts], np.int64) - WIDTH + 1)
            found, rows = repeats_of(array), []
            if found:
                seg, start, stop = _covered(found, max(map(len, texts)) + 1)
                rows.append((seg, start, stop - start))
            if starts:
                seg, start = starts_of(array, *(table[c].to_numpy() for c in ("n", "lo", "hi")))
                rows.append((seg, start, np.zeros(len(seg), np.int64)))
            for seg, start, length in rows:
                take = pa.array(seg)
                inside = table["off"].combine_chunks().take(take).to_numpy() + start
                yield pa.RecordBatch.from_arrays([table["key"].combine_chunks().take(take), table["class"].combine_chunks().take(take), pa.array(inside), pa.array(length)], names=["key", "class", "start", "length"])

    return search


PLACED = "bucket bigint, key bigint, class bigint, off bigint, n bigint, lo bigint, hi bigint, text binary"


def _wanted(column: pa.Array, fields: tuple[str, ...]) -> tuple[np.ndarray, list[np.ndarray]]:
    """(row of each element, its fields) of a list of structs, without Python objects."""
    row = np.repeat(np.arange(len(column)), pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False))
    flat = column.flatten()
    return row, [flat.field(f).to_numpy(zero_copy_only=False) for f in fields]


def _pieces(data: np.ndarray, start: np.ndarray, stop: np.ndarray) -> pa.Array:
    """data[start:stop] as a binary column."""
    size = stop - start
    offsets = np.concatenate([[0], np.cumsum(size)]).astype(np.int32)
    at = np.repeat(start - offsets[:-1], size) + np.arange(offsets[-1])
    return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(np.ascontiguousarray(data[at]).tobytes())])


def _clipped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Segments with their texts from (text, wanted[key, class, pos, n, lo, hi])."""
    names = ("key", "class", "pos", "n", "lo", "hi")
    for batch in batches:
        for part in tk.slices(batch, most=SLICE):
            t = tk.texts_of(part["text"])
            row, (key, kind, pos, n, lo, hi) = _wanted(part["wanted"], names)
            for i in range(0, len(row), 4096):
                s = slice(i, i + 4096)
                start = t.offsets[row[s]] + (pos[s] >> (SIZE_BITS + LEFT_BITS))
                text = _pieces(t.data, start, start + (pos[s] >> LEFT_BITS & (1 << SIZE_BITS) - 1) + WIDTH - 1)
                cols = [pa.array(x[s], pa.int64()) for x in (key, key, kind, np.zeros(len(key), np.int64), n, lo, hi)]
                yield pa.RecordBatch.from_arrays([*cols, text], names=["bucket", "key", "class", "off", "n", "lo", "hi", "text"])


def _split(gram: int):
    """Rows of hot buckets by the minimisers of a longer gram."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, most=1 << 17):
                t = tk.texts_of(part["text"])
                start, size, key, _ = segments(t, gram)
                row = np.searchsorted(t.offsets, start, "right") - 1
                inside = start - t.offsets[row]
                of = {c: part[c].to_numpy()[row] for c in ("bucket", "key", "class", "off", "n", "lo", "hi")}
                # Inside a segment the byte before is known.
                left = bytes_before(t, start)
                lo, hi = (np.where(inside == 0, of[c], left) for c in ("lo", "hi"))
                bucket = tk.mix64(key ^ tk.mix64(of["bucket"].view(np.uint64) + tk.U(gram))).view(np.int64)
                cols = [pa.array(x) for x in (bucket, of["key"], of["class"], of["off"] + inside, of["n"], lo, hi)]
                yield pa.RecordBatch.from_arrays([*cols, _pieces(t.data, start, start + size + WIDTH - 1)], names=["bucket", "key", "class", "off", "n", "lo", "hi", "text"])

    return split


def _search_buckets(rows: DataFrame, hot: int, starts: bool, level: int = 0) -> DataFrame:
    """REPEAT rows of all buckets; those above ``hot`` rows go on by a longer gram, and at the last are counted."""
    large = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("kinds")).where(F.col("kinds") > hot).select("bucket")
    large = cut(large, "repeat-hot")
    near = rows.join(large, "bucket", "left_anti")
    found = near.repartition("bucket").sortWithinPartitions("bucket", "key", "class", "off").mapInArrow(_searched(starts), REPEAT)
    if large.isEmpty():
        return found
    far = cut(rows.join(large, "bucket", "left_semi").mapInArrow(_split(GRAMS[level + 1]), PLACED), "repeat-split")
    if GRAMS[level + 1] < WIDTH:
        return found.unionByName(_search_buckets(far, hot, starts, level + 1))
    # A bucket is one string: it repeats where it has two places or more.
    one = far.groupBy("bucket", "text").agg(F.sum("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi")).where("n > 1")
    hits = far.select("bucket", "text", "key", "class", "off").join(one.select("bucket", "text", _diverse().alias("begins")), ["bucket", "text"])
    lengths = F.array(F.lit(WIDTH).cast("bigint"), F.lit(0).cast("bigint")) if starts else F.array(F.lit(WIDTH).cast("bigint"))
    each = hits.select("key", "class", F.col("off").alias("start"), "begins", F.explode(lengths).alias("length"))
    return found.unionByName(each.where("length > 0 or begins").select("key", "class", "start", "length"))


class Repeats:
    """The parts of one search; see find_repeats."""

    def __init__(self, texts: DataFrame, kept: DataFrame, classes: DataFrame, found: DataFrame, starts: bool):
        self.texts, self.kept, self.classes, self.found, self.starts = texts, kept, classes, found, starts

    def spans(self) -> DataFrame:
        """d, th, start, stop: covered byte runs of documents (not merged)."""
        many = self.kept.join(self.classes.where("n > 1").select("key", "class"), ["key", "class"])
        whole = many.select("d", "th", _begin().alias("start"), (_begin() + _windows() + (WIDTH - 1)).alias("stop"))
        ones = self.found.where("length > 0").join(self.classes.where("n = 1"), ["key", "class"])
        inside = ones.select("d", "th", (_begin() + F.col("start")).alias("start"), (_begin() + F.col("start") + F.col("length")).alias("stop"))
        return whole.unionByName(inside)

    def beginnings(self) -> DataFrame:
        """d, th, start: all places where a maximal repeat can begin."""
        if not self.starts:
            raise ValueError("find_repeats was asked for coverage only")
        alone = self.classes.where("not mixed").where(_diverse()).select("key", "class", F.lit(0).cast("bigint").alias("start"))
        every = self.found.where("length = 0").select("key", "class", "start").unionByName(alone)
        return self.kept.join(every, ["key", "class"]).select("d", "th", (_begin() + F.col("start")).alias("start"))

    def groups(self) -> DataFrame:
        """repeat, length, doc_id, start: every occurrence of every maximal repeat of WIDTH bytes or more, however long."""
        return maximal_groups(self)


def find_repeats(docs: DataFrame, hot: int = HOT, groups: bool = False) -> Repeats:
    """Search all documents for strings of WIDTH bytes that start at two places or more.

    groups: also find where maximal repeats begin, for ``Repeats.groups``; else only what repeats cover.
    """
    texts = docs.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("d"), F.xxhash64("text").alias("th"), "text", "doc_id")
    rows = cut(tk.in_small_batches(texts.select("d", "th", "text")).mapInArrow(_segmented, SEGMENT), "repeat-segments")
    # Written, so that the join has two plain shuffles, of which Spark can split a hot key's part.
    twice = cut(rows.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key"), "repeat-keys")
    kept = cut(rows.join(twice, "key"), "repeat-kept")
    drop(rows)
    # One place stands for a class: the first of each column comes from the same row.
    one = [F.first(c).alias(c) for c in ("d", "th", "pos")]
    classes = kept.groupBy("key", "class").agg(F.count(F.lit(1)).alias("n"), F.min(_left()).alias("lo"), F.max(_left()).alias("hi"), *one)
    # Buckets that have one class are settled without their text; for coverage also those whose classes are all copied.
    mixed = classes.groupBy("key").agg(F.count(F.lit(1)).alias("kinds"), F.min("n").alias("least")).where("kinds > 1" if groups else "kinds > 1 and least = 1")
    classes = cut(classes.join(mixed.select("key", F.lit(True).alias("mixed")), "key", "left").withColumn("mixed", F.coalesce("mixed", F.lit(False))), "repeat-classes")
    wanted = classes.where("mixed").groupBy("d", "th").agg(F.collect_list(F.struct("key", "class", "pos", "n", "lo", "hi")).alias("wanted"))
    clipped = cut(texts.join(wanted, ["d", "th"]).select("text", "wanted").mapInArrow(_clipped, PLACED), "repeat-texts")
    found = cut(_search_buckets(clipped, hot, groups), "repeat-found")
    return Repeats(texts, kept, classes, found, groups)


# ---- maximal repeats of any length

#: Ends of the stretches by which suffixes are compared: so many bytes from their starts, each four times the last.
STRETCH, GROWTH = 1024, 4
_SECOND = tk.mix64(tk.BYTE_VALUE)
TAIL = "u bigint, v bigint, full bigint, ladder array<bigint>, d bigint, th bigint, pos bigint, size bigint, side bigint"


def _tails(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row for each start: two hashes of its first WIDTH bytes, of its whole suffix, and of every stretch's end."""
    for batch in batches:
        for part in tk.slices(batch, most=SLICE):
            t = tk.texts_of(part["text"])
            row, (start, stop) = _wanted(part["marks"], ("start", "stop"))
            place = t.offsets[row] + start
            begins, order = np.unique(place[stop == 0]), np.argsort(place[stop > 0], kind="stable")
            a, b = place[stop > 0][order], (t.offsets[row] + stop)[stop > 0][order] - WIDTH + 1  # runs of windows
            if not len(begins) or not len(a):
                continue
            high = np.maximum.accumulate(b)
            new = np.concatenate([[True], a[1:] > high[:-1]])
            ends = np.concatenate([high[np.flatnonzero(new)[1:] - 1], high[-1:]])
            run = np.searchsorted(a[new], begins, "right") - 1
            end = ends[run] + WIDTH - 1
            c, c2 = tk.prefix_hash(t.data), tk.prefix_hash(t.data, _SECOND)
            size, doc = end - begins, np.searchsorted(t.offsets, begins, "right") - 1
            steps, reach = [], STRETCH
            while (size >= reach).any():
                steps.append(np.where(size >= reach, tk.range_hash(c, begins, np.minimum(begins + reach, end)).view(np.int64), 0))
                reach *= GROWTH
            many = np.sum([size >= STRETCH * GROWTH**k for k in range(len(steps))], axis=0, dtype=np.int64) if steps else np.zeros(len(size), np.int64)
            flat = np.stack(steps, 1)[np.arange(len(steps)) < many[:, None]] if steps else np.zeros(0, np.int64)
            ladder = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(many)]).astype(np.int32)), pa.array(flat))
            hashed = [tk.range_hash(x, begins, y).view(np.int64) for x, y in ((c, begins + WIDTH), (c2, begins + WIDTH), (c, end))]
            cols = [*map(pa.array, hashed), ladder, *[pa.array(part[k].to_numpy()[doc]) for k in ("d", "th")], *map(pa.array, (begins - t.offsets[doc], size, bytes_before(t, begins)))]
            yield pa.RecordBatch.from_arrays(cols, names=[f.split()[0] for f in TAIL.split(", ")])


EDGE = ["u", "v", "level", "parent"]
STRETCHED = "u bigint, v bigint, level int, parent bigint, self bigint, n bigint, lo bigint, hi bigint, whole boolean, size bigint, bytes binary"


def _stretches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bytes of each edge from (text, wanted)."""
    names = ("u", "v", "level", "parent", "self", "n", "lo", "hi", "whole", "size", "pos")
    for batch in batches:
        for part in tk.slices(batch, most=SLICE):
            t = tk.texts_of(part["text"])
            row, fields = _wanted(part["wanted"], names)
            level, size, pos = fields[2], fields[9], fields[10]
            from_ = np.where(level > 0, STRETCH * GROWTH ** np.maximum(level.astype(np.int64) - 1, 0), 0)
            begin = t.offsets[row] + pos
            for i in range(0, len(row), 512):
                s = slice(i, i + 512)
                text = _pieces(t.data, (begin + from_)[s], begin[s] + np.minimum(size[s], STRETCH * GROWTH ** level[s].astype(np.int64)))
                cols = [pa.array(x[s], pa.int32() if k == "level" else pa.bool_() if k == "whole" else pa.int64()) for k, x in zip(names, fields, strict=True) if k != "pos"]
                yield pa.RecordBatch.from_arrays([*cols, text], names=[*names[:-1], "bytes"])


SCANNED = "u bigint, v bigint, level int, parent bigint, first bigint, last bigint, self bigint, size bigint"


def _common(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    other = np.frombuffer(a, np.uint8, n) != np.frombuffer(b, np.uint8, n) if n else np.zeros(0, bool)
    return int(other.argmax()) if other.any() else n


class Scan:
    """The stack scan over one bucket's sorted stretches. Open intervals hold depth, first rank, number and bytes before."""

    def __init__(self, base: int):
        self.base, self.stack, self.rank, self.before = base, [], -1, b""

    def close(self, depth: int) -> Iterator[tuple[int, int, int]]:
        """(length, first, last) of maximal repeats among the intervals deeper than ``depth``; what is left open joins its parent."""
        while self.stack and self.stack[-1][0] > depth:
            size, first, n, lo, hi, named = self.stack.pop()
            if named and n > 1 and (lo != hi or lo == 0):
                yield size, first, self.rank
            if depth < 0 and not self.stack:
                return
            if not self.stack or self.stack[-1][0] < depth:
                self.stack.append([depth, first, n, lo, hi, True])
            else:
                top = self.stack[-1]
                top[2:5] = [top[2] + n, min(top[3], lo), max(top[4], hi)]
                if top[0] == depth:
                    top[5] = True

    def take(self, stretch: bytes, n: int, lo: int, hi: int, whole: bool, size: int) -> Iterator[tuple[int, int, int]]:
        if self.rank >= 0:
            yield from self.close(self.base + _common(self.before, stretch))
        self.rank, self.before = self.rank + 1, stretch
        # What goes on over the next stretch is no repeat by itself here.
        self.stack.append([size if whole else 1 << 62, self.rank, n, lo, hi, whole])


def _scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Leaves (self, at one rank) and maximal repeats (size, over the ranks of their leaves) of every bucket."""
    bucket, scan, out = None, None, []

    def flush() -> pa.RecordBatch:
        cols = list(zip(*out, strict=True)) or [[]] * 8
        out.clear()
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if i == 2 else pa.int64()) for i, c in enumerate(cols)], names=[f.split()[0] for f in SCANNED.split(", ")])

    for batch in batches:
        for r in batch.to_pylist():
            if (here := tuple(r[k] for k in EDGE)) != bucket:
                if scan:
                    out += [(*bucket, first, last, None, size) for size, first, last in scan.close(-1)]
                bucket, scan = here, Scan(STRETCH * GROWTH ** (r["level"] - 1) if r["level"] else 0)
            out += [(*bucket, first, last, None, size) for size, first, last in scan.take(r["bytes"], r["n"], r["lo"], r["hi"], r["whole"], r["size"])]
            out.append((*bucket, scan.rank, scan.rank, r["self"], None))
        yield flush()
    if scan:
        out += [(*bucket, first, last, None, size) for size, first, last in scan.close(-1)]
        yield flush()


def maximal_groups(found: Repeats) -> DataFrame:
    """repeat, length, doc_id, start of all occurrences of all maximal repeats; see the module's docstring."""
    marks = found.spans().select("d", "th", "start", "stop").unionByName(found.beginnings().select("d", "th", "start", F.lit(0).cast("bigint").alias("stop")))
    marks = marks.groupBy("d", "th").agg(F.collect_list(F.struct("start", "stop")).alias("marks"))
    tails = cut(found.texts.join(marks, ["d", "th"]).select("d", "th", "text", "marks").mapInArrow(_tails, TAIL), "repeat-tails")
    one = [F.first(c).alias(c) for c in ("d", "th", "pos", "size", "ladder")]
    leaves = cut(tails.groupBy("u", "v", "full").agg(F.count(F.lit(1)).alias("n"), F.min("side").alias("lo"), F.max("side").alias("hi"), *one), "repeat-leaves")
    # An edge of the tree of suffixes: from the end of one stretch to the end of the next, or of the suffix.
    steps = F.concat("ladder", F.array("full"))
    edges = leaves.select("u", "v", "n", "lo", "hi", "d", "th", "pos", "size", "ladder", F.posexplode(steps).alias("level", "self"))
    edges = edges.withColumn("parent", F.when(F.col("level") > 0, F.element_at("ladder", F.greatest("level", F.lit(1)))).otherwise(F.lit(0).cast("bigint"))).drop("ladder")
    open_ = edges.groupBy(*EDGE).agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1").select(*EDGE)
    one = [F.first(c).alias(c) for c in ("d", "th", "pos", "size")]
    shared = edges.join(open_, EDGE).groupBy(*EDGE, "self").agg(F.sum("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), (F.count(F.lit(1)) == 1).alias("whole"), *one)
    wanted = shared.groupBy("d", "th").agg(F.collect_list(F.struct(*EDGE, "self", "n", "lo", "hi", "whole", "size", "pos")).alias("wanted"))
    stretched = found.texts.join(wanted, ["d", "th"]).select("text", "wanted").mapInArrow(_stretches, STRETCHED)
    scanned = cut(stretched.repartition(*EDGE).sortWithinPartitions(*EDGE, "bytes").mapInArrow(_scanned, SCANNED), "repeat-scanned")
    nodes = scanned.where("self is null").select(*EDGE, F.xxhash64(*EDGE, "first", "last", "size").alias("repeat"), F.col("size").alias("length"), F.explode(F.sequence("first", "last")).alias("first"))
    members = nodes.join(scanned.where("self is not null").select(*EDGE, "first", "self"), [*EDGE, "first"]).select("u", "v", "level", "self", "repeat", "length")
    every = tails.select("u", "v", "d", "pos", F.posexplode(steps).alias("level", "self"))
    rows = every.join(members, ["u", "v", "level", "self"]).select("repeat", "length", "d", "pos")
    # Suffixes that are all alike need no bytes: the whole of them is the repeat.
    alone = leaves.groupBy("u", "v").agg(F.count(F.lit(1)).alias("kinds")).where("kinds = 1").select("u", "v")
    alike = leaves.where(_diverse()).join(alone, ["u", "v"]).select("u", "v", "full", F.xxhash64("u", "v", "full").alias("repeat"), F.col("size").alias("length"))
    rows = rows.unionByName(tails.join(alike, ["u", "v", "full"]).select("repeat", "length", "d", "pos"))
    return rows.select("repeat", "length", F.when(F.col("d") != NO_ID, F.col("d")).alias("doc_id"), F.col("pos").alias("start"))


CLEANED = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string"


def _cleaned(texts_too: bool):
    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch):
                t = tk.texts_of(part["text"])
                row, (start, stop) = _wanted(part["spans"], ("start", "stop"))
                edge = np.zeros(len(t.data) + 1, np.int32)
                np.add.at(edge, t.offsets[row] + start, 1)
                np.add.at(edge, t.offsets[row] + stop, -1)
                gone = np.cumsum(edge[:-1]) > 0
                first = gone.copy()
                first[1:] &= ~gone[:-1]
                inner = t.offsets[:-1][np.diff(t.offsets) > 0]
                first[inner] = gone[inner]  # runs end with their text
                removed, spans = (np.diff(np.concatenate([[0], np.cumsum(x)])[t.offsets]) for x in (gone, first))
                left = [t.data[a:b][~gone[a:b]].tobytes() for a, b in zip(t.offsets[:-1].tolist(), t.offsets[1:].tolist(), strict=True)]
                cols = [part["doc_id"], *[pa.array(x, pa.int64()) for x in (np.diff(t.offsets), removed, spans)], pa.array([hashlib.sha256(x).hexdigest() for x in left], pa.string())]
                names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
                if texts_too:
                    cols.append(pa.array(left, pa.binary()))
                    names.append("kept")
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return clean


def remove_repeats(docs: DataFrame, hot: int = HOT, texts: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row; with ``texts`` also the kept bytes."""
    found = find_repeats(docs, hot)
    spans = found.spans().groupBy("d", "th").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    rows = found.texts.join(cut(spans, "repeat-spans"), ["d", "th"], "left").select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", "spans")
    return rows.mapInArrow(_cleaned(texts), CLEANED + (", kept binary" if texts else ""))
