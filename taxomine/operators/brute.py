"""Oracles for small inputs: every antichain, and the route over closures of ordinary itemsets."""

from __future__ import annotations

from itertools import combinations

from taxomine.functions.algebra import compact, is_subset, up
from taxomine.taxonomy import Taxonomy

Items = tuple[int, ...]


def enumerate_antichains(t: Taxonomy) -> list[Items]:
    """Every g-itemset."""

    def below(i: int) -> list[Items]:
        sets: list[Items] = [()]
        for c in t.children[i]:
            sets = [(*a, *b) for a in sets for b in below(c)]
        return [*sets, (i,)]

    return [tuple(sorted(s)) for s in below(0) if s]


def supports(t: Taxonomy, baskets: list[set[int]], sets: list[Items]) -> dict[Items, int]:
    closed = [set(up(t, b)) for b in baskets]
    return {s: sum(set(s) <= c for c in closed) for s in sets}


def maximal(t: Taxonomy, baskets: list[set[int]], least: int) -> dict[Items, int]:
    frequent = {s: c for s, c in supports(t, baskets, enumerate_antichains(t)).items() if c >= least}
    return {s: c for s, c in frequent.items() if not any(is_subset(t, s, o, proper=True) for o in frequent)}


def closed_route(t: Taxonomy, baskets: list[set[int]], least: int, most: int = 12) -> dict[Items, int]:
    """Frequent ordinary sets over extended baskets, compacted; maximal ones."""
    closed = [set(up(t, b)) for b in baskets]
    items = [i for i in range(len(t)) if sum(i in c for c in closed) >= least]
    found = {}
    for k in range(1, most + 1):
        level = {compact(t, s): n for s in combinations(items, k) if (n := sum(set(s) <= c for c in closed)) >= least}
        if not level:
            break
        found |= level
    return {s: c for s, c in found.items() if not any(is_subset(t, s, o, proper=True) for o in found)}
