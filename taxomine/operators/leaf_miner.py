"""The leaf miner as an operator of its own: maximal itemsets without a taxonomy among ``tail``, on baskets that support ``fixed``.

Inside the partition miner its groups share the batch queue (see search.LeafGroup). Here it runs alone, level-wise,
by Spark's FP-growth, or for many (fixed, tail) tasks at once in executors.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.operators.levelwise import generate
from taxomine.operators.search import Items, LeafGroup, Rules, Search, Slot
from taxomine.operators.support import SupportEngine
from taxomine.sources.baskets import Baskets


def supporting(baskets: Baskets, fixed: Items) -> DataFrame:
    """Baskets that support ``fixed``: a filter that Spark pushes below everything else."""
    df = baskets.df
    for x in fixed:
        if not (baskets.taxonomy.is_virtual and x == 0):
            df = df.where(F.array_contains("ext", x))
    return df


def mine(baskets: Baskets, fixed: Items, tail: Items, least: int, order: str = "support", lookahead: bool = True, engine: str = "auto") -> dict[Items, int]:
    """Maximal sets fixed + subset of tail with their supports; nothing if fixed is infrequent."""
    search = Search(Rules(baskets.taxonomy, least, order=order, lookahead=lookahead))
    search.root = Slot(LeafGroup(tuple(sorted(fixed)), tuple(sorted(tail)), False), 0)
    search.waiting = [search.root]
    narrow = Baskets(supporting(baskets, fixed), baskets.n, baskets.taxonomy, baskets.largest)
    search.run(SupportEngine(narrow, engine).count_batch, lambda s: s.next_asks())
    kept: list[Items] = []
    for c in search.candidates():
        if not any(set(c) <= set(k) for k in kept):
            kept.append(c)
    return {s: search.memo[s] for s in kept}


def maximal_only(found: dict[Items, int]) -> dict[Items, int]:
    return {s: c for s, c in found.items() if not any(set(s) < set(o) for o in found)}


def mine_levelwise_leaves(baskets: Baskets, fixed: Items, tail: Items, least: int, engine: str = "auto") -> dict[Items, int]:
    """The same answer level by level."""
    support = SupportEngine(Baskets(supporting(baskets, fixed), baskets.n, baskets.taxonomy, baskets.largest), engine)
    full = lambda s: tuple(sorted((*fixed, *s)))
    found = {s: c for s, c in support.count_batch([full(())]).items() if c >= least} if fixed else {}
    if fixed and not found:
        return {}
    level: list[Items] = [(x,) for x in sorted(tail)]
    while level:
        got = support.count_batch([full(s) for s in level])
        level = [s for s in level if got[full(s)] >= least]
        found |= {full(s): got[full(s)] for s in level}
        level = generate(level)
    return maximal_only(found)


def mine_fpgrowth(baskets: Baskets, fixed: Items, tail: Items, least: int) -> dict[Items, int]:
    """The same answer by Spark's FP-growth on the conditional baskets."""
    from pyspark.ml.fpm import FPGrowth

    rows = supporting(baskets, fixed).select(F.array_intersect("ext", F.array(*map(F.lit, tail)) if tail else F.array().cast("array<int>")).alias("items"), "w")
    rows = rows.withColumn("items", F.explode(F.array_repeat("items", F.col("w").cast("int"))))
    n = rows.count()
    found = {tuple(sorted(fixed)): n} if fixed and n >= least else {}
    if n >= least:
        model = FPGrowth(itemsCol="items", minSupport=(least - 0.5) / n).fit(rows.where(F.size("items") > 0).unionByName(rows.where(F.size("items") == 0)))
        found |= {tuple(sorted((*fixed, *r["items"]))): r["freq"] for r in model.freqItemsets.collect() if r["freq"] >= least}
    return maximal_only(found)


def tasks_by_leaf(baskets: Baskets, tail: Items) -> DataFrame:
    """One task for each leaf of ``tail``: sets with it and later ones, so all of them together have every set once."""
    rows = [(k, [x], list(tail[k + 1 :])) for k, x in enumerate(tail)]
    return baskets.df.sparkSession.createDataFrame(rows, "task int, fixed array<int>, tail array<int>")


def mine_grouped(baskets: Baskets, tasks: DataFrame, least: int) -> DataFrame:
    """Many tasks (task, fixed ARRAY<INT>, tail ARRAY<INT>) in executors: (task, items, support_count).

    A task's conditional baskets are shortened to its tail and merged with weights before they meet in one group. Tasks with
    fixed items meet the baskets by an equi-join on the first of them; only those without any see every basket.
    """

    def solve(rows: pd.DataFrame) -> pd.DataFrame:
        sets, weight = [set(x) for x in rows["short"]], rows["w"].tolist()
        fixed, tail = tuple(rows["fixed"].iloc[0]), sorted(rows["tail"].iloc[0])
        count = lambda s: sum(w for b, w in zip(sets, weight, strict=True) if s <= b)
        found: dict[Items, int] = {}

        def grow(head: frozenset, n: int, rest: list[int]) -> None:
            kept = [(count(head | {i}), i) for i in rest]
            kept = sorted((c, i) for c, i in kept if c >= least)
            for k, (c, i) in enumerate(kept):
                grow(head | {i}, c, [j for _, j in kept[k + 1 :]])
            key = tuple(sorted({*map(int, fixed), *map(int, head)}))
            if not kept and not any(set(key) <= set(o) for o in found):
                found[key] = n

        total = count(set())
        if total >= least:
            grow(frozenset(), total, tail)
        best = maximal_only(found)
        return pd.DataFrame({"task": [rows["task"].iloc[0]] * len(best), "items": [list(s) for s in best], "support_count": list(best.values())}).astype({"support_count": "int64"})

    keyed = tasks.where(F.size("fixed") > 0).withColumn("item", F.element_at("fixed", 1))
    joined = baskets.df.select("ext", "w", F.explode("ext").alias("item")).join(keyed, "item").where(F.size(F.array_except("fixed", "ext")) == 0).drop("item")
    joined = joined.unionByName(baskets.df.select("ext", "w").crossJoin(tasks.where(F.size("fixed") == 0)))
    short = joined.select("task", "fixed", "tail", F.array_intersect("ext", "tail").alias("short"), "w")
    merged = short.groupBy("task", "fixed", "tail", "short").agg(F.sum("w").alias("w"))
    return merged.groupBy("task").applyInPandas(solve, "task int, items array<int>, support_count bigint")

