"""Synthetic baskets: uniform ones over small trees, and pattern-based ones by the published description of the usual generator.

Every draw is a hash of (seed, tid, counter), so a table is the same on any cluster and partitioning.
"""

from __future__ import annotations

import math
import random

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from taxomine.taxonomy import Taxonomy


def balanced_tree(nodes: int, fanout: int = 2) -> Taxonomy:
    """Nodes 0 .. nodes-1, each with ``fanout`` children."""
    return Taxonomy({f"n{i}": f"n{(i - 1) // fanout}" if i else None for i in range(nodes)})


def levelled_tree(items: int, levels: int) -> Taxonomy:
    """About ``items`` nodes in ``levels`` levels with the fan-out that fits."""
    fan = 2
    while sum(fan**k for k in range(levels)) < items:
        fan += 1
    return Taxonomy({f"n{i}": f"n{(i - 1) // fan}" if i else None for i in range(items)})


def _unit(*parts: Column) -> Column:
    """A number in [0, 1) from a hash."""
    return F.pmod(F.xxhash64(*parts), F.lit(1 << 40)) / F.lit(float(1 << 40))


def uniform_baskets(spark: SparkSession, t: Taxonomy, n: int = 1000, lo: int = 2, hi: int = 5, seed: int = 0) -> DataFrame:
    """(tid, item): lo to hi different random leaves a basket."""
    leaves = F.array(*[F.lit(t.labels[i]) for i in t.leaves])
    size = (F.floor(_unit(F.lit(seed), F.col("id"), F.lit(-1)) * (hi - lo + 1)) + lo).cast("int")
    order = F.array_sort(F.transform(F.sequence(F.lit(1), F.lit(len(t.leaves))), lambda k: F.struct(_unit(F.lit(seed), F.col("id"), k).alias("u"), k.alias("k"))))
    rows = spark.range(n).select(F.col("id").alias("tid"), F.explode(F.slice(order, F.lit(1), size)).alias("pick"))
    return rows.select("tid", F.element_at(leaves, F.col("pick.k")).alias("item"))


def patterns(t: Taxonomy, count: int, mean_length: float, seed: int) -> list[tuple[list[str], float, float]]:
    """(items, weight, corruption): items partly shared with the pattern before, weights exponential, corruption normal around a half."""
    rng, out, before = random.Random(seed), [], []
    leaves = [t.labels[i] for i in t.leaves]
    for _ in range(count):
        size = max(1, min(len(leaves), _poisson(rng, mean_length - 1) + 1))
        shared = [x for x in before if rng.random() < min(1.0, rng.expovariate(2.0))][:size]
        items = list(dict.fromkeys(shared))
        while len(items) < size:
            x = rng.choice(leaves)
            if x not in items:
                items.append(x)
        out.append((items, rng.expovariate(1.0), min(1.0, max(0.0, rng.gauss(0.5, math.sqrt(0.1))))))
        before = items
    total = sum(w for _, w, _ in out)
    return [(i, w / total, c) for i, w, c in out]


def _poisson(rng: random.Random, mean: float) -> int:
    level, k, p = math.exp(-mean), 0, rng.random()
    while p > level:
        k, p = k + 1, p * rng.random()
    return k


def pattern_baskets(spark: SparkSession, t: Taxonomy, n: int = 10_000, mean_size: float = 5, n_patterns: int = 300, mean_length: float = 4, seed: int = 0) -> DataFrame:
    """(tid, item): baskets filled with patterns drawn by weight, from each of which items are dropped by its corruption."""
    table = patterns(t, n_patterns, mean_length, seed)
    bounds, at = [], 0.0
    for _, w, _ in table:
        at += w
        bounds.append(at)
    items = F.array(*[F.array(*map(F.lit, i)) for i, _, _ in table])
    spoil = F.array(*[F.lit(c) for _, _, c in table])
    ends = F.array(*[F.lit(b) for b in bounds])
    # Poisson size by inverse distribution, at most four times the mean.
    cdf, p, total = [], math.exp(-mean_size), 0.0
    for k in range(int(4 * mean_size) + 1):
        total += p
        cdf.append(total)
        p *= mean_size / (k + 1)
    u = _unit(F.lit(seed), F.col("id"), F.lit("size"))
    size = F.greatest(F.lit(1), F.size(F.filter(F.array(*map(F.lit, cdf)), lambda c: c < u)))
    draws = spark.range(n).select("id", size.alias("size"), F.explode(F.sequence(F.lit(0), F.lit(int(2 * mean_size)))).alias("d"))
    pick = F.least(F.lit(len(table)), F.size(F.filter(ends, lambda e: e <= _unit(F.lit(seed), F.col("id"), F.col("d")))) + 1)
    drawn = draws.withColumn("p", pick).select("id", "size", "d", F.posexplode(F.element_at(items, F.col("p"))).alias("k", "item"), F.element_at(spoil, F.col("p")).alias("c"))
    kept = drawn.where(_unit(F.lit(seed), F.col("id"), F.col("d"), F.col("k"), F.lit("drop")) >= F.col("c"))
    order = kept.groupBy("id", "size").agg(F.array_sort(F.collect_list(F.struct("d", "k", "item"))).alias("all"))
    return order.select(F.col("id").alias("tid"), F.explode(F.slice(F.array_distinct(F.transform("all", lambda s: s["item"])), F.lit(1), F.col("size"))).alias("item"))
