"""The partition miner: maximal frequent g-itemsets by depth-first search over the class tree.

Three prunings: a frequent widest set closes its subtree; children of the pivot that are infrequent with the fixed part are
dropped before splitting; nodes whose optional part is leaves only go to a leaf miner. Candidates pass the
dominance filter in depth-first order.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession

from taxomine.operators.dominance import DominanceFilter
from taxomine.operators.frontier import MixedFrontier, everything, one_at_a_time
from taxomine.operators.search import Items, Rules, Search
from taxomine.operators.support import SupportEngine
from taxomine.sources.baskets import Baskets, contract, item_counts, min_count
from taxomine.taxonomy import Taxonomy

METRICS = "method string, nodes_generated bigint, supports_counted bigint, scans bigint, wasted bigint, candidates bigint, maximal bigint, comparisons bigint, wall_s double"


@dataclass
class Result:
    """Itemsets with supports, and what finding them took."""

    method: str
    taxonomy: Taxonomy
    supports: dict[Items, int]
    n: int
    metrics: dict[str, float] = field(default_factory=dict)

    def visible(self) -> dict[Items, int]:
        """Without the set that is only a virtual root."""
        return {s: c for s, c in self.supports.items() if not (self.taxonomy.is_virtual and s == (0,))}

    def to_df(self, spark: SparkSession) -> DataFrame:
        """itemset (labels sorted, joined by |), size, support_count."""
        rows = [(self.taxonomy.text(s), len(s), int(c)) for s, c in self.visible().items()]
        return spark.createDataFrame(rows, "itemset string, size int, support_count bigint")

    def to_items_df(self, spark: SparkSession) -> DataFrame:
        from pyspark.sql import functions as F

        rows = [(list(s), [self.taxonomy.labels[i] for i in s], len(s), int(c)) for s, c in self.visible().items()]
        df = spark.createDataFrame(rows, "items array<int>, labels array<string>, size int, support_count bigint")
        return df.withColumn("support", (F.col("support_count") / self.n).cast("decimal(9,6)"))

    def metrics_df(self, spark: SparkSession) -> DataFrame:
        m = self.metrics
        row = (self.method, *[int(m.get(k, 0)) for k in ("nodes_generated", "supports_counted", "scans", "wasted", "candidates", "maximal", "comparisons")], float(m.get("wall_s", 0)))
        return spark.createDataFrame([row], METRICS)

    def labelled(self) -> dict[str, int]:
        return {self.taxonomy.text(s): c for s, c in self.visible().items()}


def needed_counts(rules: Rules, memo: dict[Items, int]) -> set[Items]:
    """The counts that a run with one count a pass asks for: a replay with the memo, without data."""
    asked: set[Items] = set()
    replay = Search(Rules(rules.taxonomy, rules.least, rules.prune, rules.order, rules.lookahead, rules.guard, rules.lean))
    replay.run(lambda sets: {s: memo[s] for s in sets}, lambda s: [asked.add(x) or x for x in one_at_a_time(s)])
    return asked


def mine_maximal(
    baskets: Baskets,
    minsup: float | str | Fraction | int,
    prune: tuple[str, ...] = ("widest", "children", "leaves"),
    num: int | None = None,
    sigma: float = -1.0,
    seed: int = 0,
    strict: bool = False,
    engine: str = "auto",
    contracted: bool = True,
    order: str = "support",
    lookahead: bool = True,
    replay: bool = False,
    guard: int = 2_000_000,
    lean: bool | None = None,
) -> Result:
    """All maximal frequent g-itemsets with exact supports.

    num: counts a pass (None: all that proved nodes ask for; 1: unbatched); sigma and seed drive the
    mixed order. contracted: search over frequent g-items and merged baskets only; the answer is the same, counters
    are those of the smaller tree. lean (default: as contracted) adds the two saving tests of Rules. replay: also work out how many
    counts a run with num = 1 needs, which is its number of passes, and how many were wasted.
    """
    began = time.time()
    least = min_count(minsup, baskets.n, strict)
    label_of = baskets.taxonomy
    scans = 0
    counts: dict[int, int] = {}
    if contracted:
        counts = item_counts(baskets)
        baskets, counts = contract(baskets, least, counts)
        scans = 2
    t = baskets.taxonomy
    if baskets.n < least or (len(t) == 1 and t.is_virtual):
        return Result("partition", label_of, {}, baskets.n, {"scans": scans, "nodes_generated": 0})
    support = SupportEngine(baskets, engine, counts)
    rules = Rules(t, least, tuple(prune), order, lookahead, guard, contracted if lean is None else lean)
    search = Search(rules)
    search.memo |= {(i,): c for i, c in counts.items()}
    batch: Callable = everything if num is None else one_at_a_time if num == 1 else MixedFrontier(num, sigma, seed)
    search.run(support.count_batch, batch)
    keep = DominanceFilter(t)
    for c in search.candidates():
        keep.offer(c)
    out = Result("partition", t, {s: search.memo[s] for s in keep.maximal}, baskets.n)
    out.metrics = {
        "nodes_generated": rules.created, "supports_counted": len(search.memo), "scans": scans + support.scans,
        "candidates": keep.offered, "maximal": len(keep.maximal), "comparisons": keep.comparisons, "wall_s": time.time() - began,
    }
    if replay:
        needed = needed_counts(rules, search.memo)
        out.metrics |= {"needed": len(needed), "wasted": len(set(search.memo) - needed)}
    return out
