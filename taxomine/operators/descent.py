"""Lattice descent, the naive opponent: from the set of all leaves down, one rank at a time.

A child replaces a member by its parent and drops it if another member lies below it. Every edge lowers the size of the
upward closure by one, so a rank-by-rank walk meets supersets first.
"""

from __future__ import annotations

import time
from fractions import Fraction

from taxomine.functions.algebra import up
from taxomine.operators.dominance import DominanceFilter
from taxomine.operators.partition_miner import Result
from taxomine.operators.search import Items, SearchTooLarge
from taxomine.operators.support import SupportEngine
from taxomine.sources.baskets import Baskets, min_count
from taxomine.taxonomy import Taxonomy


def children(t: Taxonomy, items: Items) -> list[Items]:
    """Sets just below: one for each member but the root."""
    out = []
    for x in items:
        p = t.parent[x]
        if p < 0:
            continue
        rest = [y for y in items if y != x]
        out.append(tuple(sorted(rest if any(t.below(p, y) for y in rest) else [*rest, p])))
    return out


def mine_by_descent(baskets: Baskets, minsup: float | str | Fraction | int, dedupe: bool = True, max_nodes: int = 200_000, strict: bool = False, engine: str = "auto") -> Result:
    """Maximal frequent g-itemsets by browsing the lattice from its top; frequent sets are not browsed further.

    dedupe=False counts a child once for each parent that makes it, as a walk without memory of its nodes does.
    """
    began, t = time.time(), baskets.taxonomy
    least = min_count(minsup, baskets.n, strict)
    support = SupportEngine(baskets, engine)
    level: list[Items] = [tuple(t.leaves)]
    made = counted = 0
    memo: dict[Items, int] = {}
    frequent: list[Items] = []
    made += 1
    while level:
        counts = support.count_batch(level)
        memo |= counts
        counted += len(counts)
        below: dict[Items, None] = {}
        for s in level:
            if counts[s] >= least:
                frequent.append(s)
                continue
            for c in children(t, s):
                made += not dedupe or c not in below
                below[c] = None
        if made > max_nodes:
            raise SearchTooLarge(f"more than {max_nodes} lattice nodes")
        level = list(below)
    keep = DominanceFilter(t)
    for s in sorted(frequent, key=lambda s: -len(up(t, s))):
        keep.offer(s)
    out = Result("lattice", t, {s: memo[s] for s in keep.maximal}, baskets.n)
    out.metrics = {"nodes_generated": made, "supports_counted": counted, "scans": support.scans, "candidates": keep.offered, "maximal": len(keep.maximal), "comparisons": keep.comparisons, "wall_s": time.time() - began}
    return out


def lattice_size(t: Taxonomy) -> tuple[int, int]:
    """(number of g-itemsets, sum of their sizes less the root's own): closed forms for the walk without memory."""
    f, g = [0] * len(t), [0] * len(t)
    for i in range(len(t) - 1, -1, -1):
        prod, total = 1, 0
        for c in t.children[i]:
            total = total * f[c] + prod * g[c]
            prod *= f[c]
        f[i], g[i] = (2, 1) if t.is_leaf(i) else (prod + 1, total + 1)
    return f[0] - 1, g[0]
