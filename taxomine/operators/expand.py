"""From maximal sets to all frequent g-itemsets, without the data (supports need one more pass)."""

from __future__ import annotations

from collections.abc import Iterable

from taxomine.operators.descent import children
from taxomine.operators.partition_miner import Result
from taxomine.operators.search import Items, SearchTooLarge
from taxomine.operators.support import SupportEngine
from taxomine.taxonomy import Taxonomy


def all_frequent(t: Taxonomy, maximal: Iterable[Items], guard: int = 2_000_000) -> set[Items]:
    """Every g-itemset below a maximal one, by lattice steps."""
    seen, stack = set(), list(maximal)
    while stack:
        s = stack.pop()
        if s in seen:
            continue
        seen.add(s)
        if len(seen) > guard:
            raise SearchTooLarge(f"more than {guard} frequent sets")
        stack += children(t, s)
    return seen


def with_support(result: Result, support: SupportEngine) -> Result:
    """All frequent sets of a maximal result, counted in one pass."""
    sets = all_frequent(result.taxonomy, result.supports)
    known = {s: c for s, c in result.supports.items()}
    out = Result("expanded", result.taxonomy, known | support.count_batch([s for s in sets if s not in known]), result.n)
    out.metrics = dict(result.metrics) | {"scans": result.metrics.get("scans", 0) + 1}
    return out
