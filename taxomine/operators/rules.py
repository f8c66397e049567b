"""Generalised association rules from frequent g-itemsets: if a basket supports one part of a set, it supports the rest."""

from __future__ import annotations

from fractions import Fraction
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession

from taxomine.operators.partition_miner import Result

RULE = "antecedent string, consequent string, support_count bigint, antecedent_count bigint"


def confident_rules(every: Result, min_confidence: str | Fraction) -> list[tuple[tuple[int, ...], tuple[int, ...], int, int]]:
    """(antecedent, consequent, support, support of the antecedent) of each split of a frequent set that is sure enough.

    every: all frequent sets with supports. A part of a frequent antichain is one itself, so no data are read; exact fractions decide.
    A rule from an item to its own ancestor always holds and says nothing; there is none, as the sets are antichains.
    """
    least, known, out = Fraction(min_confidence), every.visible(), []
    for items, n in known.items():
        for k in range(1, len(items)):
            for part in combinations(items, k):
                if part in known and Fraction(n, known[part]) >= least:
                    out.append((part, tuple(x for x in items if x not in part), n, known[part]))
    return out


def rules_df(spark: SparkSession, every: Result, min_confidence: str | Fraction) -> DataFrame:
    """The same as a table of labels."""
    t = every.taxonomy
    return spark.createDataFrame([(t.text(a), t.text(b), n, m) for a, b, n, m in confident_rules(every, min_confidence)], RULE)
