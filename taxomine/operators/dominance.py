"""Removal of candidates that lie below another one.

Online: candidates come supersets first, so each is compared with the maxima found so far only.
Offline: all pairs, as a join of the candidates with themselves.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.functions import algebra
from taxomine.taxonomy import Taxonomy

Items = tuple[int, ...]


class DominanceFilter:
    """Closures as integers used as bit sets: S is below M if up(S) & ~up(M) is 0."""

    def __init__(self, taxonomy: Taxonomy):
        self.t, self.maximal, self._bits = taxonomy, [], []
        self.offered = self.comparisons = 0

    def offer(self, items: Items) -> bool:
        """True and kept if no maximum found so far contains the candidate."""
        self.offered += 1
        mine = sum(1 << a for a in algebra.up(self.t, items))
        for other in self._bits:
            self.comparisons += 1
            if not mine & ~other:
                return False
        self.maximal.append(items)
        self._bits.append(mine)
        return True

    @property
    def false_positives(self) -> int:
        return self.offered - len(self.maximal)


def offline(candidates: DataFrame) -> DataFrame:
    """Rows (items ARRAY<INT>, up ARRAY<INT>) whose closure lies in no other row's closure.

    The anti-join needs an equal key, so a set only meets sets that hold its lowest-support stand-in: its last
    item. That item is in every superset's closure.
    """
    rows = candidates.select("items", "up").distinct()
    keyed = rows.withColumn("key", F.array_max("items"))
    wider = rows.select(F.col("up").alias("up2"), F.explode("up").alias("key"))
    inside = (F.size(F.array_except("up", "up2")) == 0) & (F.size("up2") > F.size("up"))
    a, b = keyed.alias("a"), wider.alias("b")
    return a.join(b, (F.col("a.key") == F.col("b.key")) & inside, "left_anti").select("items")
