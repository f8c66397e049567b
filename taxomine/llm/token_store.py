"""Token ids as raw shard files with a minimal perfect hash index.

Documents are range-partitioned by doc_id; each partition is one shard of little-endian ids, documents
back to back, in two bytes an id where the vocabulary has at most 2^16 ids, else in four. Beside it stands an index: a minimal perfect hash (hash and displace) puts
each key in a slot that holds a fingerprint, the offset and the length, so access by key costs one hash, one slot
and one read.

A task writes under a name of its own attempt; the manifest, made from what successful tasks return, names the
files that count. A lost executor or a second attempt leaves at most a file that nobody names.
Files are reached through pyarrow's file systems, so the folder may be any store that they know.

Edge cases: null text is empty and still gets the end id; null doc_id sorts first, is stored and listed in the
manifest's order but has no key in the index; for repeated doc_ids all rows are stored in a row (ordered by text)
and the index leads to the first; an empty table gives an empty store; a very long text is encoded as one, with some 20 bytes
a byte while it lasts. Extra columns are ignored.
"""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk
from taxomine.session import cut, scratch_path

END_ID = 0
CACHE_CHUNKS = 1_000_000
#: Bytes of text that are cut and encoded at once.
ENCODE_BYTES = 1 << 23
DIRECT = np.uint32(1 << 31)
MAGIC = b"TIDX1\0\0\0"  # index files


# ---- encoding


#: Texts in which a space stands between two white-space characters, or that hold the separator, are encoded as they are.
ODD = r"[\s\x0b\x1c-\x1f\x85\p{Z}] [\s\x0b\x1c-\x1f\x85\p{Z}]|\x00"
SEPARATOR = "\x00"


def splits_as_known(described: dict) -> bool:
    """Whether a tokenizer is a byte-level BPE with the usual split pattern and nothing before it."""
    split, model = described.get("pre_tokenizer") or {}, described["model"]
    plain = split.get("type") == "ByteLevel" and split.get("use_regex", True) and not split.get("add_prefix_space")
    return plain and described.get("normalizer") is None and model.get("type") == "BPE" and not any(model.get(k) for k in ("dropout", "end_of_word_suffix", "continuing_subword_prefix"))


class ChunkEncoder:
    """Whole-text encoding by a byte-level BPE with a cache of chunks.

    The vocabulary's split pattern always starts a new piece at a space that stands at either end of its white
    space, and between an ASCII letter and a full stop or comma, so a text can be cut there without changing its
    ids. Arrow cuts the texts and finds their different chunks; the tokenizers library encodes each chunk once.
    The cache is emptied when it is full, so memory is bounded. All this holds for one split pattern only: with a
    vocabulary that has another one, or that changes texts before it splits them, every text is encoded as it is.
    """

    def __init__(self, path: str, most: int = CACHE_CHUNKS):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.cache, self.most = Tokenizer.from_file(path), {}, most
        self.cuts = splits_as_known(json.loads(self.tokenizer.to_str()))
        vocabulary, added = self.tokenizer.get_vocab(), set(self.tokenizer.get_added_tokens_decoder())
        self.width = np.zeros(max(vocabulary.values()) + 1, np.int64)  # bytes of text behind each id
        for piece, i in vocabulary.items():
            self.width[i] = len(piece.encode()) if i in added else len(piece)  # a byte-level piece has one character a byte

    @property
    def dtype(self) -> str:
        """The type of stored ids."""
        return "<u2" if len(self.width) <= 1 << 16 else "<u4"

    def _learn(self, chunks: list[str]) -> None:
        """Encode chunks that the cache lacks."""
        if len(self.cache) > self.most:
            self.cache.clear()
        joined, alone = [], []
        for c in chunks:
            if c not in self.cache:
                (joined if c[0] == " " and c[1:2] and not c[1].isspace() else alone).append(c)
        for chunk, found in zip(alone, self.tokenizer.encode_batch(alone, add_special_tokens=False), strict=True):
            self.cache[chunk] = np.array(found.ids, np.uint32).tobytes()
        # Space-led chunks keep their ids side by side, so all of them are encoded as one text and told apart by length.
        runs = [joined[i : i + 2000] for i in range(0, len(joined), 2000)]
        whole = self.tokenizer.encode_batch_fast(["".join(some) for some in runs], add_special_tokens=False)
        for some, found in zip(runs, whole, strict=True):
            ids = np.array(found.ids, np.uint32)
            ends = np.searchsorted(np.cumsum(self.width[ids]), np.cumsum([len(c.encode()) for c in some]), "left") + 1
            raw, at = ids.tobytes(), 0
            for c, end in zip(some, ends.tolist(), strict=True):
                self.cache[c] = raw[4 * at : 4 * end]
                at = end

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts back to back, number of ids of each text). Null is empty."""
        texts = texts.cast(pa.large_string()).fill_null("")
        if not self.cuts:
            found = [np.array(x.ids, np.uint32) for x in self.tokenizer.encode_batch(texts.to_pylist(), add_special_tokens=False)]
            return np.concatenate([np.zeros(0, np.uint32), *found]), np.array([len(x) for x in found], np.int64)
        odd = pc.match_substring_regex(texts, ODD).to_numpy(zero_copy_only=False)
        plain = pc.if_else(pa.array(odd), "", texts) if odd.any() else texts
        parted = pc.replace_substring_regex(plain, r"([A-Za-z])([.,])", r"\1" + SEPARATOR + r"\2")
        parted = pc.split_pattern(pc.replace_substring(parted, " ", SEPARATOR + " "), SEPARATOR)
        pieces = parted.flatten().dictionary_encode()
        unique, index = pieces.dictionary.to_pylist(), pieces.indices.to_numpy()
        self._learn([c for c in unique if c])
        found = [self.cache[c] if c else b"" for c in unique]
        size = np.fromiter(map(len, found), np.int64, len(found)) // 4
        flat = np.frombuffer(b"".join(found), np.uint32)
        first = np.cumsum(size) - size
        each = size[index]
        total = np.concatenate([[0], np.cumsum(each)])
        ids = flat[np.repeat(first[index] - total[:-1], each) + np.arange(total[-1])]
        bounds = total[np.asarray(parted.offsets) - (parted.offsets[0].as_py() if len(parted.offsets) else 0)]
        counts = np.diff(bounds)
        if odd.any():
            runs, at = np.split(ids, bounds[1:-1]), np.flatnonzero(odd)
            for i, whole in zip(at, self.tokenizer.encode_batch(texts.take(pa.array(at)).to_pylist(), add_special_tokens=False), strict=True):
                runs[i] = np.array(whole.ids, np.uint32)
            ids, counts = np.concatenate(runs), np.array([len(r) for r in runs], np.int64)
        return ids, counts


_encoders: dict[str, ChunkEncoder] = {}


def encoder_of(path: str) -> ChunkEncoder:
    """One encoder a worker process, so its cache serves all of the worker's tasks."""
    if path not in _encoders:
        _encoders[path] = ChunkEncoder(path)
    return _encoders[path]


# ---- minimal perfect hash


def fingerprint(keys: np.ndarray) -> np.ndarray:
    return (tk.mix64(keys.astype(np.int64).view(np.uint64) ^ tk.U(0x5851F42D4C957F2D)) >> tk.U(32)).astype(np.uint32)


def _seeded(keys: np.ndarray, seed: np.ndarray | int) -> np.ndarray:
    return tk.mix64(keys.astype(np.int64).view(np.uint64) + tk.mix64(np.asarray(seed, np.uint64) + tk.U(1)))


def build_mph(keys: np.ndarray, per_bucket: int = 4) -> np.ndarray:
    """Displacement seeds by bucket for distinct integer keys: key -> slot in [0, len(keys)).

    Buckets are placed from the largest down; for each, seeds are tried until all of its keys fall in free slots.
    Buckets of one key come last and take the free slots as they are: DIRECT marks a seed that is the slot itself.
    """
    n = len(keys)
    n_buckets = max(1, -(-n // per_bucket))
    bucket = (_seeded(keys, 0) % tk.U(n_buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    size = np.bincount(bucket, minlength=n_buckets)
    first = np.concatenate([[0], np.cumsum(size)])
    taken, seeds = np.zeros(n, bool), np.zeros(n_buckets, np.uint32)
    tries = np.arange(1, 65, dtype=np.uint64)
    for b in np.argsort(-size, kind="stable"):
        if size[b] < 2:
            break
        mine, base = keys[order[first[b] : first[b + 1]]], 0
        while True:
            slots = (_seeded(mine[None, :], tries[:, None] + tk.U(base)) % tk.U(n)).astype(np.int64)
            free = ~taken[slots].any(1)
            s = np.sort(slots, 1)
            free &= (s[:, 1:] != s[:, :-1]).all(1)
            if free.any():
                at = int(np.argmax(free))
                seeds[b], taken[slots[at]] = base + int(tries[at]), True
                break
            base += len(tries)
    seeds[size == 1] = np.flatnonzero(~taken).astype(np.uint32) | DIRECT
    return seeds


def mph_slots(keys: np.ndarray, seeds: np.ndarray, n: int) -> np.ndarray:
    bucket = (_seeded(keys, 0) % tk.U(len(seeds))).astype(np.int64)
    seed = seeds[bucket]
    return np.where(seed & DIRECT, (seed & ~DIRECT).astype(np.int64), (_seeded(keys, seed) % tk.U(n)).astype(np.int64))


def pack_index(keys: np.ndarray, offsets: np.ndarray, lengths: np.ndarray) -> bytes:
    """Index file: magic, key and bucket counts, seeds, then fingerprints, offsets and lengths by slot."""
    n = len(keys)
    seeds = build_mph(keys) if n else np.zeros(0, np.uint32)
    slot = mph_slots(keys, seeds, n) if n else np.zeros(0, np.int64)
    prints, off, ln = np.zeros(n, np.uint32), np.zeros(n, np.uint64), np.zeros(n, np.uint64)
    prints[slot], off[slot], ln[slot] = fingerprint(keys), offsets, lengths
    return MAGIC + struct.pack("<QQ", n, len(seeds)) + seeds.tobytes() + prints.tobytes() + off.tobytes() + ln.tobytes()


class Index:
    """Keyed access to one shard: lookup gives (offset, length) in ids, or nothing."""

    def __init__(self, raw: bytes):
        if raw[:8] != MAGIC:
            raise ValueError("not an index file")
        self.n, b = struct.unpack_from("<QQ", raw, 8)
        at = 24
        self.seeds = np.frombuffer(raw, np.uint32, b, at)
        self.prints = np.frombuffer(raw, np.uint32, self.n, at := at + 4 * b)
        self.offset = np.frombuffer(raw, np.uint64, self.n, at := at + 4 * self.n)
        self.length = np.frombuffer(raw, np.uint64, self.n, at + 8 * self.n)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(found, offset, length) by key; a foreign key passes with a chance of 2^-32."""
        if not self.n:
            none = np.zeros(len(keys), np.int64)
            return none.astype(bool), none, none
        slot = mph_slots(keys, self.seeds, self.n)
        return self.prints[slot] == fingerprint(keys), self.offset[slot].astype(np.int64), self.length[slot].astype(np.int64)


# ---- writing and reading


def _fs(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def _put(fs: pafs.FileSystem, path: str, raw: bytes) -> None:
    with fs.open_output_stream(path) as f:
        f.write(raw)


def _writer(folder: str, tokenizer_path: str):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        fs, base = _fs(folder)
        encoder, shard, attempt = encoder_of(tokenizer_path), TaskContext.get().partitionId(), uuid.uuid4().hex[:12]
        name = f"shard-{shard:06d}-{attempt}"
        ids_of, lengths, stream = [], [], None
        for batch in batches:
            for part in tk.slices(batch, most=ENCODE_BYTES):
                if stream is None:
                    fs.create_dir(base, recursive=True)
                    stream = fs.open_output_stream(f"{base}/{name}.ids")
                ids, counts = encoder.encode(part["text"])
                stream.write(np.insert(ids, np.cumsum(counts), END_ID).astype(encoder.dtype).tobytes())
                ids_of += part["doc_id"].to_pylist()
                lengths += (counts + 1).tolist()
        if stream is None:
            return
        stream.close()
        length = np.array(lengths, np.int64)
        offset = np.cumsum(length) - length
        first = {}
        for i, k in enumerate(ids_of):
            if k is not None:
                first.setdefault(k, i)
        keys, rows = np.array(list(first), np.int64), np.array(list(first.values()), np.int64)
        _put(fs, f"{base}/{name}.idx", pack_index(keys, offset[rows], length[rows]))
        known = [k for k in ids_of if k is not None]
        yield pa.RecordBatch.from_pydict({
            "shard": pa.array([shard], pa.int32()), "payload": [f"{name}.ids"], "index": [f"{name}.idx"],
            "id_type": [encoder.dtype], "n_docs": [len(ids_of)], "n_ids": [int(length.sum())],
            "low": pa.array([known[0] if known else None], pa.int64()), "high": pa.array([known[-1] if known else None], pa.int64()),
            "doc_ids": pa.array([ids_of], pa.list_(pa.int64())), "lengths": pa.array([lengths], pa.list_(pa.int64())),
        })

    return write


SHARDS = "shard int, payload string, index string, id_type string, n_docs bigint, n_ids bigint, low bigint, high bigint, doc_ids array<bigint>, lengths array<bigint>"


def write_store(docs: DataFrame, tokenizer_path: str, folder: str | None = None, shards: int | None = None) -> tuple[str, DataFrame]:
    """Encode all documents into ``folder`` (default: a fresh one in the shared folder); returns (folder, manifest).

    Shard order is doc_id order, so ids of all documents before one are a sum over earlier shards and
    earlier rows of its own.
    """
    spark = docs.sparkSession
    folder = folder or scratch_path(spark, "token-store")
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    order = F.col("doc_id").asc_nulls_first()
    rows = (rows.repartitionByRange(shards, order) if shards else rows.repartitionByRange(order)).sortWithinPartitions(order, "text")
    return folder, cut(tk.in_small_batches(rows).mapInArrow(_writer(folder, tokenizer_path), SHARDS), "token-manifest")


READ = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint"


def _reader(folder: str, starts: dict[int, int]):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = _fs(folder)
        for batch in batches:
            for row in batch.to_pylist():
                ids, lengths = row["doc_ids"], np.array(row["lengths"], np.int64)
                with fs.open_input_stream(f"{base}/{row['index']}") as f:
                    index = Index(f.read())
                offset = np.cumsum(lengths) - lengths
                keyed = np.array([i for i, k in enumerate(ids) if k is not None and (i == 0 or ids[i - 1] != k)], np.int64)
                found, at, size = index.find(np.array([ids[i] for i in keyed], np.int64))
                if not found.all():
                    raise ValueError(f"{row['index']}: a stored key is not in its index")
                offset[keyed], lengths[keyed] = at, size
                crc, payload = [], f"{base}/{row['payload']}"
                kind = np.dtype(row["id_type"])
                with fs.open_input_file(payload) as f:
                    for a, n in zip(offset.tolist(), lengths.tolist(), strict=True):
                        crc.append(zlib.crc32(np.frombuffer(f.read_at(n * kind.itemsize, a * kind.itemsize), kind).astype("<u4").tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(offset + starts[row["shard"]]), pa.array(lengths), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return read


def read_store(folder: str, manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every stored document, looked up by key and read from the files.

    One row per shard goes to the driver for the starts.
    """
    starts, total = {}, 0
    for r in manifest.select("shard", "n_ids").orderBy("shard").collect():
        starts[r["shard"]] = total
        total += r["n_ids"]
    return manifest.repartition(max(1, len(starts)), "shard").mapInArrow(_reader(folder, starts), READ)


class TokenStore:
    """Keyed access from one process: ids of a document by doc_id."""

    def __init__(self, folder: str, manifest: DataFrame):
        self.fs, self.base = _fs(folder)
        self.shards = [r for r in manifest.select("payload", "index", "id_type", "low", "high").orderBy("shard").collect() if r["low"] is not None]
        self.low, self.open = np.array([r["low"] for r in self.shards], np.int64), {}

    def get(self, doc_id: int) -> np.ndarray | None:
        """All ids of a document with its end id; None for a key that is not stored."""
        at = int(np.searchsorted(self.low, doc_id, "right")) - 1
        if at < 0 or doc_id > self.shards[at]["high"]:
            return None
        if at not in self.open:
            with self.fs.open_input_stream(f"{self.base}/{self.shards[at]['index']}") as f:
                self.open[at] = Index(f.read())
        found, offset, length = self.open[at].find(np.array([doc_id]))
        if not found[0]:
            return None
        kind = np.dtype(self.shards[at]["id_type"])
        with self.fs.open_input_file(f"{self.base}/{self.shards[at]['payload']}") as f:
            return np.frombuffer(f.read_at(int(length[0]) * kind.itemsize, int(offset[0]) * kind.itemsize), kind).astype("<u4")
