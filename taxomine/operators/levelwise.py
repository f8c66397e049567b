"""Level-wise miners of all frequent g-itemsets, as published for generalised rules.

basic: candidates over extended baskets, item and ancestor pairs included while running (that is its cost) and removed from
the answer. cumulate: such pairs are never made, and baskets keep only items that candidates still use. estmerge: a
sample decides which candidates are counted now and which wait for the next pass; supports stay exact.
"""

from __future__ import annotations

import time
from fractions import Fraction
from itertools import combinations

from pyspark.sql import functions as F

from taxomine.functions.algebra import is_antichain
from taxomine.operators.partition_miner import Result
from taxomine.operators.search import Items, SearchTooLarge
from taxomine.operators.support import SupportEngine
from taxomine.session import cut
from taxomine.sources.baskets import Baskets, item_counts, min_count


def generate(level: list[Items]) -> list[Items]:
    """Sets one larger, all of whose subsets of one less are in ``level``: prefix join, then subset check."""
    have, out = set(level), []
    by_prefix: dict[Items, list[int]] = {}
    for s in level:
        by_prefix.setdefault(s[:-1], []).append(s[-1])
    for prefix, last in by_prefix.items():
        last.sort()
        for a, b in combinations(last, 2):
            c = (*prefix, a, b)
            if all(c[:i] + c[i + 1 :] in have for i in range(len(c) - 2)):
                out.append(c)
    return out


def mine_levelwise(
    baskets: Baskets,
    minsup: float | str | Fraction | int,
    prune_related: bool = False,
    trim_ancestors: bool = False,
    estimate_fraction: float | None = None,
    seed: int = 0,
    max_len: int | None = None,
    max_candidates: int = 500_000,
    strict: bool = False,
    engine: str = "auto",
) -> Result:
    """Every frequent g-itemset with its support; defaults are the basic method.

    prune_related and trim_ancestors make it cumulate; estimate_fraction makes it estmerge on a sample of baskets
    (chosen by a hash, so reruns agree).
    """
    began, t = time.time(), baskets.taxonomy
    least = min_count(minsup, baskets.n, strict)
    counts = item_counts(baskets)
    if not t.is_virtual:
        counts.setdefault(0, 0)
    scans, counted = 1, len(counts)
    level: list[Items] = sorted((i,) for i, c in counts.items() if c >= least and not (t.is_virtual and i == 0))
    found: dict[Items, int] = {s: counts[s[0]] for s in level}
    if t.is_virtual and baskets.n >= least:
        found[(0,)] = baskets.n
    current, deferred, size = baskets, [], 2
    sample = None
    if estimate_fraction:
        pick = F.pmod(F.xxhash64(F.array_join(F.col("ext").cast("array<string>"), ","), F.lit(seed)), F.lit(1_000_000)) < int(estimate_fraction * 1_000_000)
        part = cut(baskets.df.where(pick), "baskets-sample")
        sample = SupportEngine(Baskets(part, part.agg(F.sum("w")).first()[0] or 0, t, baskets.largest), engine)
    support = SupportEngine(current, engine)
    while (level or deferred) and (max_len is None or size <= max_len):
        cands = generate(level)
        if prune_related and size == 2:
            cands = [c for c in cands if is_antichain(t, c)]
        if len(cands) > max_candidates:
            raise SearchTooLarge(f"{len(cands)} candidates of size {size}")
        now, later = cands, []
        if sample and cands and sample.baskets.n:
            guess = sample.count_batch(cands)
            scale = baskets.n / sample.baskets.n
            now = [c for c in cands if guess[c] * scale >= 0.9 * least]
            later = [c for c in cands if guess[c] * scale < 0.9 * least]
        if trim_ancestors and (used := sorted({x for c in [*now, *deferred] for x in c})):
            keep = baskets.df.sparkSession.createDataFrame([(used,)], "_keep array<int>")  # one row, of g-items only
            df = baskets.df.join(F.broadcast(keep)).withColumn("ext", F.array_intersect("ext", "_keep")).drop("_keep").where(F.size("ext") >= min(size, 2))
            support.baskets = Baskets(df, baskets.n, t, baskets.largest)
        ask = [*now, *deferred]
        got = support.count_batch(ask) if ask else {}
        scans, counted = scans + bool(ask), counted + len(got)
        found |= {s: c for s, c in got.items() if c >= least}
        late = [s for s in deferred if got.get(s, 0) >= least]
        if late:  # sets that only now prove frequent may have supersets of every later size
            level = sorted({s for s in found if len(s) == size - 1} | {s for s in now if got[s] >= least and len(s) == size - 1})
            missing = [c for c in generate(level) if c not in got and c not in later and (not prune_related or is_antichain(t, c))]
            later += missing
        level = sorted(s for s in now if got[s] >= least)
        deferred, size = later, size + 1
    if deferred:  # those of the last length that was asked for
        got = support.count_batch(deferred)
        scans, counted = scans + 1, counted + len(got)
        found |= {s: c for s, c in got.items() if c >= least}
    out = Result("levelwise", t, {s: c for s, c in found.items() if is_antichain(t, s)}, baskets.n)
    out.metrics = {"supports_counted": counted, "scans": scans, "candidates": len(found), "wall_s": time.time() - began}
    return out
