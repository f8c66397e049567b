"""Near-duplicates: MinHash bands, sequential Bayesian verification, exact check on full shingle sets.

Documents with equal shingle sets are one node from the start, so copies cost nothing further. Nodes that share a
band go against the lowest node of their bucket; signature batches drop pairs whose posterior chance of
reaching the threshold falls under ``miss``; survivors are checked on full sets. Links join nodes to components.
Last, buckets that still hold several components are compared across components, in blocks that emit links only, so no pair
that shares a band is left unchecked between two components. So a link is lost only if all bands differ (chance
(1 - 0.75^4)^32 < 6e-6 at the threshold itself, less above) or the posterior test misses it.

Edge cases: null or empty text and text without words has an empty set (n_shingles 0), is linked with nothing and
is its own component; fewer than five words are one shingle; repeated rows and repeated doc_ids are documents of
their own that link by their texts; a null doc_id takes part but never names a component that has a doc_id;
a very long text is one set of eight bytes a word, held by one task at a time; of partners with equally many matches the lower one is
tried first; an empty table gives an empty result. Extra columns, whatever their names, are ignored or passed through.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.llm import textkit as tk
from taxomine.llm.names import unused
from taxomine.llm.url_filter import blocked_bloom, possible_hits
from taxomine.session import cut

SHINGLE, PERCENT = 5, 75
BANDS, ROWS, BATCH = 32, 4, 16
HASHES = BANDS * ROWS
MISS = 1e-6
#: Nodes, and bytes of their sets, of one of the two chunks of a block.
BLOCK, BLOCK_BYTES = 1024, 4 << 20
_seeds = tk.mix64(np.arange(1, 2 * HASHES + 1, dtype=np.uint64))
_A, _B = (_seeds[:HASHES] >> np.uint64(32)).astype(np.uint32) | np.uint32(1), (_seeds[HASHES:] >> np.uint64(32)).astype(np.uint32)


def signature(shingles: np.ndarray) -> np.ndarray:
    h = (shingles >> np.uint64(32)).astype(np.uint32)
    out = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    for i in range(0, len(h), 2048):
        x = h[i : i + 2048]
        np.minimum(out, (x[None, :] * _A[:, None] + _B[:, None]).min(1), out=out)
    return out


SIGNED = "doc_id bigint, th bigint, n_shingles bigint, fp binary, sig binary"


def _sets(part: pa.RecordBatch) -> list[np.ndarray]:
    t = tk.texts_of(part["text"])
    h, first = tk.shingles_of(tk.words_of(t), len(t), SHINGLE)
    return [np.unique(h[a:b]) for a, b in zip(first[:-1], first[1:], strict=True)]


@tk.tidied
def _signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in tk.slices(batch):
            sets = _sets(part)
            prints = [np.array([s.sum(), tk.mix64(s).sum()], np.uint64).tobytes() if len(s) else None for s in sets]
            sigs = [signature(s).tobytes() if len(s) else None for s in sets]
            yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), part["th"], pa.array([len(s) for s in sets], pa.int64()), pa.array(prints, pa.binary()), pa.array(sigs, pa.binary())],
                                             names=["doc_id", "th", "n_shingles", "fp", "sig"])


@tk.tidied
def _banded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        sigs = np.frombuffer(b"".join(batch["sig"].to_pylist()), np.uint32).reshape(n, BANDS, ROWS).astype(np.uint64)
        key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), (n, BANDS)).copy()
        for r in range(ROWS):
            key = tk.mix64(key ^ sigs[:, :, r])
        each = [np.repeat(batch[c].to_numpy(), BANDS) for c in ("nid", "size")]
        yield pa.RecordBatch.from_arrays([pa.array(key.ravel().view(np.int64)), *map(pa.array, each), pa.array(np.tile(np.arange(BANDS, dtype=np.int32), n))], names=["band", "nid", "size", "rank"])


def least_matches(percent: int = PERCENT, miss: float = MISS) -> list[int]:
    """For each number of compared hashes (by batches) the matches below which a pair is dropped.

    With a flat prior, m matches in n give similarity a Beta(m + 1, n - m + 1) posterior; its upper tail
    at t equals the chance of at most m successes in n + 1 trials at rate t.
    """
    t, out = percent / 100, []
    for n in range(BATCH, HASHES + 1, BATCH):
        tail, m = 0.0, 0
        while True:
            tail += math.comb(n + 1, m) * t**m * (1 - t) ** (n + 1 - m)
            if tail >= miss:
                break
            m += 1
        out.append(m)
    return out


def promising(a: np.ndarray, b: np.ndarray, least: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """(indices of pairs that survive all batches, their matches); a and b: pairs x HASHES."""
    alive, hits = np.arange(len(a)), np.zeros(len(a), np.int64)
    for k, m in enumerate(least):
        s = slice(k * BATCH, (k + 1) * BATCH)
        hits[alive] += (a[alive, s] == b[alive, s]).sum(1)
        alive = alive[hits[alive] >= m]
        if not len(alive):
            break
    return alive, hits[alive]


def _pruner(least: list[int]):
    @tk.tidied
    def prune(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b = (np.frombuffer(b"".join(batch[c].to_pylist()), np.uint32).reshape(-1, HASHES) for c in ("sig_a", "sig_b"))
            alive, hits = promising(a, b, least)
            yield pa.RecordBatch.from_arrays([batch["a"].take(pa.array(alive)), batch["b"].take(pa.array(alive)), pa.array(hits)], names=["a", "b", "hits"])

    return prune


def flattened(links: DataFrame, jumps: int = 4) -> DataFrame:
    """a, b of a forest in which every b has one a below it, with a moved up to 2^jumps links towards its root."""
    for _ in range(jumps):
        up = links.select(F.col("b").alias("a"), F.col("a").alias("above"))
        links = cut(links.join(up, "a", "left").select(F.coalesce("above", "a").alias("a"), "b"), "near-forest")
    return links


def components(edges: DataFrame) -> DataFrame:
    """nid, comp (lowest nid reachable) for every node with an edge, by minimum labels and pointer jumps.

    Edges and labels stay in Spark; each round is written to the shared folder.
    """
    both = edges.select(F.col("a").alias("nid"), F.col("b").alias("to")).unionByName(edges.select(F.col("b").alias("nid"), F.col("a").alias("to"))).distinct()
    both = cut(both, "near-edges")
    labels = cut(both.groupBy("nid").agg(F.least(F.col("nid"), F.min("to")).alias("comp")), "near-labels")
    own = F.max(F.when(F.col("own"), F.col("seen")))
    while True:
        seen = both.join(labels.select(F.col("nid").alias("to"), F.col("comp").alias("seen")), "to").select("nid", "seen", F.lit(False).alias("own"))
        new = seen.unionByName(labels.select("nid", F.col("comp").alias("seen"), F.lit(True).alias("own")))
        new = new.groupBy("nid").agg(F.min("seen").alias("next"), own.alias("comp"))
        jump = labels.select(F.col("nid").alias("next"), F.col("comp").alias("root"))
        new = cut(new.join(jump, "next", "left").select("nid", F.least("next", "root").alias("comp"), (F.least("next", "root") < F.col("comp")).alias("moved")), "near-labels")
        labels = new.select("nid", "comp")
        if new.where("moved").isEmpty():
            return labels


@tk.tidied
def _checked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        keep = []
        for i, (x, y) in enumerate(zip(batch["set_a"], batch["set_b"], strict=True)):
            if alike(np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)):
                keep.append(i)
        yield pa.RecordBatch.from_arrays([batch["a"].take(pa.array(keep, pa.int64())), batch["b"].take(pa.array(keep, pa.int64()))], names=["a", "b"])


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Those of pairs (a, b) that reach the threshold on full sets."""
    a = sets.select(F.col("nid").alias("a"), F.col("set").alias("set_a"))
    b = sets.select(F.col("nid").alias("b"), F.col("set").alias("set_b"))
    return pairs.select("a", "b").join(a, "a").join(b, "b").mapInArrow(_checked, "a bigint, b bigint")


@tk.tidied
def _to_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in tk.slices(batch):
            yield pa.RecordBatch.from_arrays([part["nid"], pa.array([s.tobytes() for s in _sets(part)], pa.binary())], names=["nid", "set"])


def _sets_for(needed: DataFrame, nodes: DataFrame, texts: DataFrame) -> DataFrame:
    """nid, set of needed nodes (nid), computed again from one text of each.

    A bounded Bloom filter on (doc_id, text hash) keeps other texts out of the shuffle; the join is exact.
    """
    want = cut(nodes.join(needed, "nid", "left_semi").select("nid", F.xxhash64("doc_id", "th").alias("key"), "doc_id", "th"), "near-want")
    bloom, n_blocks = blocked_bloom(want, "key")
    near = possible_hits(texts.withColumn("key", F.xxhash64("doc_id", "th")), "key", bloom, n_blocks).where("maybe").select("key", F.col("doc_id").alias("d"), F.col("th").alias("t"), "text")
    same = (F.col("d").eqNullSafe(F.col("doc_id"))) & (F.col("t") == F.col("th"))
    one = near.join(want, "key").where(same).select("nid", "text")
    return one.mapInArrow(_to_sets, "nid bigint, set binary").dropDuplicates(["nid"])


Block = dict[str, np.ndarray | list]
OF_BLOCK = ("band", "x", "y")


def _arrays(batch: pa.RecordBatch) -> Block:
    """Columns as arrays: signatures as rows of hashes, sets as a list."""
    out: Block = {}
    for name in batch.schema.names:
        column = batch[name]
        if name in ("sig", "set"):
            offsets = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
            data = np.frombuffer(column.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
            at = offsets - offsets[0]
            out[name] = data.view(np.uint32).reshape(-1, HASHES) if name == "sig" else [data[x:y].view(np.uint64) for x, y in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
        else:
            out[name] = column.to_numpy()
    return out


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[Block]:
    """Whole blocks, of rows sorted by them. Most are small, so they are slices of a batch's arrays."""
    held: Block | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = _arrays(batch)
        new = np.any([rows[c][1:] != rows[c][:-1] for c in OF_BLOCK], axis=0)
        cuts = [0, *(np.flatnonzero(new) + 1).tolist(), batch.num_rows]
        for x, y in zip(cuts[:-1], cuts[1:], strict=True):
            part = {k: v[x:y] for k, v in rows.items()}
            if held and all(held[c][0] == part[c][0] for c in OF_BLOCK):
                held = {k: held[k] + v if isinstance(v, list) else np.concatenate([held[k], v]) for k, v in part.items()}
                continue
            if held:
                yield held
            held = part
    if held:
        yield held


def _block_pairs(block: Block, least: list[int]) -> Iterator[tuple[int, np.ndarray]]:
    """(row i, rows j) of a block's pairs that survive the posterior test: in different components, of different
    chunks or in order within one, and in the first band that the two share, so no other block has them.
    """
    sig, comp, side, nid = (block[c] for c in ("sig", "comp", "side", "nid"))
    order = block["rank"][0]
    left, right = np.flatnonzero(side != 1), np.flatnonzero(side != 0)
    # The first batch of hashes for all pairs at once; few get further.
    hits = np.zeros((len(left), len(right)), np.uint8)
    for k in range(BATCH):
        hits += (sig[left, k][:, None] == sig[right, k][None, :]).view(np.uint8)
    near = hits >= least[0]
    near &= comp[left][:, None] != comp[right][None, :]
    near &= (side[left] == 0)[:, None] | (nid[left][:, None] < nid[right][None, :])
    rows, cols = np.nonzero(near)
    for a in range(0, len(rows), 4096):
        i, j = left[rows[a : a + 4096]], right[cols[a : a + 4096]]
        alive, _ = promising(sig[i], sig[j], least)
        i, j = i[alive], j[alive]
        first = (sig[j] == sig[i]).reshape(len(j), BANDS, ROWS).all(2).argmax(1)
        i, j = i[first == order], j[first == order]
        edges = np.flatnonzero(np.concatenate([[True], i[1:] != i[:-1], [True]])) if len(i) else []
        for x, y in zip(edges[:-1], edges[1:], strict=True):
            yield int(i[x]), j[x:y]


def _flushed(parts: list[list[np.ndarray]], schema: str) -> pa.RecordBatch:
    names = [f.split() for f in schema.split(", ")]
    cols = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, np.int64)] * len(names)
    parts.clear()
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if k == "int" else pa.int64()) for c, (_, k) in zip(cols, names, strict=True)], names=[n for n, _ in names])


def _hopeful(least: list[int]):
    @tk.tidied
    def nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Members that have a promising partner."""
        out: list[list[np.ndarray]] = []
        for block in _blocks(batches):
            hit = np.zeros(len(block["nid"]), bool)
            for i, j in _block_pairs(block, least):
                hit[i] = True
                hit[j] = True
            if hit.any():
                out.append([block[f.split()[0]][hit] for f in MEMBER.split(", ")])
            if len(out) >= 500:
                yield _flushed(out, MEMBER)
        yield _flushed(out, MEMBER)

    return nodes


def alike(p: np.ndarray, q: np.ndarray) -> bool:
    """Exact test on sorted sets."""
    if min(len(p), len(q)) * 100 < PERCENT * max(len(p), len(q)):
        return False
    both = np.sort(np.concatenate([p, q]), kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return 100 * common >= PERCENT * (len(p) + len(q) - common)


def _joining(least: list[int]):
    @tk.tidied
    def links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[list[np.ndarray]] = []
        for block in _blocks(batches):
            if found := _links(block, least):
                out.append(list(np.array(found, np.int64).T))
            if len(out) >= 500:
                yield _flushed(out, LINK)
        yield _flushed(out, LINK)

    return links


def _links(block: Block, least: list[int]) -> list[tuple[int, int]]:
    """Links that join components; a pair that earlier links of the block have joined needs no check."""
    sets, nid, comp = block["set"], block["nid"], block["comp"].tolist()
    up = {c: c for c in comp}

    def root(c: int) -> int:
        while up[c] != c:
            up[c] = c = up[up[c]]
        return c

    found = []
    for i, js in _block_pairs(block, least):
        for j in js.tolist():
            a, b = root(comp[i]), root(comp[j])
            if a != b and alike(sets[i], sets[j]):
                up[max(a, b)] = min(a, b)
                found.append((min(nid[i], nid[j]), max(nid[i], nid[j])))
    return found


LINK = "a bigint, b bigint"
MEMBER = "band bigint, x int, y int, nid bigint, comp bigint, side int, rank int"


def _mixed_blocks(bands: DataFrame, comp: DataFrame) -> DataFrame:
    """Members of buckets that hold several components, dealt into blocks of two chunks of about BLOCK nodes or BLOCK_BYTES each.

    Members of a bucket's largest component need no comparison with each other. So a large bucket has chunks of them and
    chunks of the others: a chunk of the former meets each of the latter (x, y from 0), and two of the latter meet each other (x
    below 0; one meets itself beside the first of the former).
    """
    rows = bands.join(comp, "nid", "left").select("band", "rank", "nid", "size", F.coalesce("comp", "nid").alias("comp"))
    each = rows.groupBy("band", "comp").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("size"))
    mixed = each.groupBy("band").agg(F.count(F.lit(1)).alias("comps"), F.sum("n").alias("n"), F.sum("size").alias("size"), F.max(F.struct("n", "comp", "size")).alias("most")).where("comps > 1")
    chunks = lambda n, size: F.greatest(F.ceil(n / BLOCK), F.ceil(size * 8 / BLOCK_BYTES)).cast("int")
    rest = chunks(F.col("n") - F.col("most.n"), F.col("size") - F.col("most.size"))
    mixed = mixed.select("band", F.col("most.comp").alias("most"), (chunks(F.col("n"), F.col("size")) > 1).alias("large"), chunks(F.col("most.n"), F.col("most.size")).alias("tops"), rest.alias("rests"))
    rows = rows.join(mixed, "band").drop("size")
    top = F.col("comp") == F.col("most")
    rows = rows.withColumn("chunk", F.pmod(F.xxhash64("nid"), F.when(top, F.col("tops")).otherwise(F.col("rests"))).cast("int"))
    block = lambda x, y, side: F.struct(x.cast("int").alias("x"), y.cast("int").alias("y"), side.cast("int").alias("side"))
    zero, chunk = F.lit(0), F.col("chunk")
    until = lambda n: F.sequence(zero, F.col(n) - 1)
    of_top = F.transform(until("rests"), lambda j: block(chunk, j, zero))
    with_top = F.transform(until("tops"), lambda i: block(i, chunk, F.when(i == 0, 2).otherwise(1)))
    with_rest = F.transform(F.filter(until("rests"), lambda j: j != chunk), lambda j: block(-1 - F.least(j, chunk), F.greatest(j, chunk), F.when(chunk < j, 0).otherwise(1)))
    blocks = F.when(~F.col("large"), F.array(block(zero, zero, F.lit(2)))).when(top, of_top).otherwise(F.concat(with_top, with_rest))
    return rows.withColumn("block", F.explode(blocks)).select("band", "block.x", "block.y", "nid", "comp", "block.side", "rank")


def near_duplicates(docs: DataFrame, miss: float = MISS) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row; kept rows bear their component's own doc_id.

    th (hash of the text) and keep_row mark one (doc_id, text) of each component.
    """
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", F.xxhash64("text").alias("th"))
    signed = cut(tk.in_small_batches(texts).mapInArrow(_signed, SIGNED), "near-signed")
    least = least_matches(PERCENT, miss)
    nodes = signed.where("fp is not null").groupBy("fp").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "th", "n_shingles", "sig")).alias("one"))
    nodes = cut(nodes.select(F.monotonically_increasing_id().alias("nid"), "fp", "one.doc_id", "one.th", F.col("one.n_shingles").alias("size"), "one.sig"), "near-nodes")
    bands = cut(nodes.select("nid", "size", "sig").mapInArrow(_banded, "band bigint, nid bigint, size bigint, rank int"), "near-bands")
    shared = bands.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.min("nid").alias("a")).where("n > 1").select("band", "a")
    rows = cut(bands.join(shared, "band").select("band", "a", "nid", "size", "rank"), "near-buckets")
    bands = rows.select("band", "nid", "size", "rank")
    pairs = rows.where("a <> nid").select("a", F.col("nid").alias("b")).distinct()
    sig = lambda c: nodes.select(F.col("nid").alias(c), F.col("sig").alias(f"sig_{c}"))
    likely = cut(pairs.join(sig("a"), "a").join(sig("b"), "b").mapInArrow(_pruner(least), "a bigint, b bigint, hits bigint"), "near-likely")
    sets = cut(_sets_for(likely.select(F.explode(F.array("a", "b")).alias("nid")).distinct(), nodes, texts), "near-sets")
    # First each node's best partner only; then what still stands between two components.
    best = likely.groupBy("b").agg(F.max_by("a", F.struct("hits", -F.col("a"))).alias("a")).select("a", "b")
    # Every node has one such link at most, to a lower node, so the links are a forest and roots tell most components apart.
    forest = flattened(cut(_verified(best, sets), "near-links"))
    of = lambda c: forest.select(F.col("b").alias(c), F.col("a").alias(f"root_{c}"))
    rest = likely.join(best.withColumnRenamed("a", "tried"), "b").where("a <> tried").join(of("a"), "a", "left").join(of("b"), "b", "left")
    rest = rest.where(F.coalesce("root_a", "a") != F.coalesce("root_b", "b")).select("a", "b")
    links = forest.unionByName(cut(_verified(rest, sets), "near-links"))
    comp = components(links)
    # Members that still have a promising partner in another component of their bucket are compared in blocks.
    dealt = lambda rows: rows.repartition(*OF_BLOCK).sortWithinPartitions(*OF_BLOCK)
    open_ = _mixed_blocks(bands, comp).join(nodes.select("nid", "sig"), "nid")
    open_ = cut(dealt(open_).mapInArrow(_hopeful(least), MEMBER), "near-open")
    lacking = open_.select("nid").distinct().join(sets, "nid", "left_anti")
    sets = sets.unionByName(cut(_sets_for(lacking, nodes, texts), "near-sets"))
    # What a node has is put together once, not for each of its blocks.
    full = open_.join(nodes.select("nid", "sig").join(sets, "nid"), "nid")
    more = cut(dealt(full).mapInArrow(_joining(least), LINK).distinct(), "near-links")
    if not more.isEmpty():
        comp = components(comp.select(F.col("comp").alias("a"), F.col("nid").alias("b")).unionByName(more))
    named = nodes.select("nid", "fp", "doc_id", "th").join(comp, "nid", "left").withColumn("comp", F.coalesce("comp", "nid"))
    head = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "th")).alias("head")
    names = named.groupBy("comp").agg(head)
    out = signed.select("doc_id", "th", "n_shingles", "fp").join(named.join(names, "comp").select("fp", "head"), "fp", "left")
    alone = F.col("fp").isNull()
    out = out.withColumn("component_id", F.when(alone, F.col("doc_id")).otherwise(F.col("head.doc_id")))
    same = F.col("doc_id").eqNullSafe(F.col("component_id"))
    return out.select("doc_id", "n_shingles", "component_id", same.alias("kept"), "th", (alone | (same & (F.col("th") == F.col("head.th")))).alias("keep_row"))


NO_ID = -(1 << 63)


def keep_one(docs: DataFrame, miss: float = MISS) -> DataFrame:
    """One row of each component, all columns. Rows equal in doc_id and text are one document here."""
    d, th = unused(docs, "_d", "_th")
    key = F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID))
    kept = near_duplicates(docs, miss).where("keep_row").select(key.alias(d), F.col("th").alias(th))
    rows = docs.withColumn(d, key).withColumn(th, F.xxhash64("text"))
    return rows.join(kept, [d, th], "left_semi").dropDuplicates([d, th]).drop(d, th)
