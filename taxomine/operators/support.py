"""Support engines: exact counts of a batch of g-itemsets in one pass over the baskets.

A basket supports S if its extension contains S. All engines answer alike; they differ in plan:
exprs (one aggregate column a set), arrow (bit matrices in mapInArrow), bitmap (vertical layout, bitwise and),
join (long rows, equi-join, group by), explode (filter over an array of candidates). auto picks one of them for each batch
(plans.chooser). A further one, local, serves sweeps on small tables.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxomine.plans.chooser import choose_engine
from taxomine.sources.baskets import Baskets, vertical

Items = tuple[int, ...]
ENGINES = ("arrow", "exprs", "bitmap", "join", "explode")
LOCAL_ROWS = 200_000
EXPRS_AT_ONCE = 40
#: Sets and members that are sent at once; a larger batch goes in several passes, so what is broadcast and collected is bounded.
SETS_AT_ONCE, MEMBERS_AT_ONCE = 200_000, 2_000_000


class SupportEngine:
    """count_batch(sets) -> {set: count}; counts passes in ``scans``.

    Sets with more members than the largest basket have leaves are known to be 0 and are not sent.
    """

    def __init__(self, baskets: Baskets, engine: str = "auto", counts: dict[int, int] | None = None, shortcut: bool = True):
        if engine not in (*ENGINES, "auto", "local"):
            raise ValueError(f"engine must be auto or one of {ENGINES}")
        self.baskets, self.engine, self.known, self.shortcut = baskets, engine, counts or {}, shortcut
        self.scans, self.sent, self.used = 0, 0, {}
        self._vertical: DataFrame | None = None

    def count_one(self, items: Items) -> int:
        return self.count_batch([items])[items]

    def count_batch(self, sets: Iterable[Items]) -> dict[Items, int]:
        sets = list(dict.fromkeys(tuple(s) for s in sets))
        out: dict[Items, int] = {}
        ask = []
        root = {0} if self.baskets.taxonomy.is_virtual else set()
        for s in sets:
            if not set(s) - root:
                out[s] = self.baskets.n
            elif self.shortcut and (len(s) > self.baskets.largest or any(x in self.known and not self.known[x] for x in s)):
                out[s] = 0
            else:
                ask.append(s)
        self.sent += len(ask)
        parts = list(self._parts(ask))
        self.scans += max(1, len(parts))
        for some in parts:
            engine = choose_engine(some, self.baskets, self.scans) if self.engine == "auto" else self.engine
            self.used[engine] = self.used.get(engine, 0) + 1
            out |= getattr(self, f"_{engine}")(some)
        return out

    @staticmethod
    def _parts(ask: list[Items]) -> Iterator[list[Items]]:
        """The batch in passes of bounded size."""
        some, size = [], 0
        for s in ask:
            if some and (len(some) >= SETS_AT_ONCE or size + len(s) > MEMBERS_AT_ONCE):
                yield some
                some, size = [], 0
            some.append(s)
            size += len(s)
        if some:
            yield some

    def _local(self, sets: list[Items]) -> dict[Items, int]:
        """Counts on the driver, for sweeps that compare numbers of passes; only for LOCAL_ROWS baskets or fewer."""
        if not hasattr(self, "_rows"):
            rows = self.baskets.df.select("ext", "w").limit(LOCAL_ROWS + 1).collect()
            if len(rows) > LOCAL_ROWS:
                raise ValueError(f"more than {LOCAL_ROWS} baskets; use an engine that counts in Spark")
            bits: dict[int, np.ndarray] = {}
            for k, r in enumerate(rows):
                for x in r["ext"]:
                    bits.setdefault(x, np.zeros(len(rows), bool))[k] = True
            self._rows = bits, np.array([r["w"] for r in rows], np.int64)
        bits, w = self._rows
        none = np.zeros(len(w), bool)
        return {s: int(w[np.logical_and.reduce([bits.get(x, none) for x in s])].sum()) for s in sets}

    def _exprs(self, sets: list[Items]) -> dict[Items, int]:
        out = {}
        for i in range(0, len(sets), EXPRS_AT_ONCE):
            some = sets[i : i + EXPRS_AT_ONCE]
            cols = [F.sum(F.when(self._holds(s), F.col("w")).otherwise(0)) for s in some]
            out |= {s: c or 0 for s, c in zip(some, self.baskets.df.agg(*[c.alias(f"c{k}") for k, c in enumerate(cols)]).first(), strict=True)}
        return out

    @staticmethod
    def _holds(items: Items) -> Column:
        """Few items: a conjunction, which stays inside generated code."""
        if len(items) <= 8:
            return reduce(Column.__and__, [F.array_contains("ext", x) for x in items])
        return F.forall(F.array(*map(F.lit, items)), lambda x: F.array_contains("ext", x))

    def _candidates(self, sets: list[Items], per_item: bool = True) -> DataFrame:
        spark = self.baskets.df.sparkSession
        if per_item:
            return spark.createDataFrame([(k, x, len(s)) for k, s in enumerate(sets) for x in s], "cand int, item int, need int")
        return spark.createDataFrame([([(k, list(s)) for k, s in enumerate(sets)],)], "cands array<struct<cand:int,items:array<int>>>")

    def _gather(self, sets: list[Items], rows: DataFrame) -> dict[Items, int]:
        got = {r["cand"]: r["c"] for r in rows.collect()}  # a row a candidate
        return {s: int(got.get(k, 0)) for k, s in enumerate(sets)}

    def _join(self, sets: list[Items]) -> dict[Items, int]:
        # Numbered before the explode: in one select the number would follow the exploded rows.
        long = self.baskets.df.withColumn("no", F.monotonically_increasing_id()).select("no", "w", F.explode("ext").alias("item"))
        hit = long.join(F.broadcast(self._candidates(sets)), "item").groupBy("cand", "no").agg(F.count(F.lit(1)).alias("have"), F.first("need").alias("need"), F.first("w").alias("w"))
        return self._gather(sets, hit.where("have = need").groupBy("cand").agg(F.sum("w").alias("c")))

    def _explode(self, sets: list[Items]) -> dict[Items, int]:
        table = F.broadcast(self._candidates(sets, per_item=False))  # one row
        fit = F.filter("cands", lambda c: F.forall(c["items"], lambda x: F.array_contains("ext", x)))
        hits = self.baskets.df.join(table).select("w", F.explode(F.transform(fit, lambda c: c["cand"])).alias("cand"))
        return self._gather(sets, hits.groupBy("cand").agg(F.sum("w").alias("c")))

    def _bitmap(self, sets: list[Items]) -> dict[Items, int]:
        if self._vertical is None:
            self._vertical = vertical(self.baskets)
        wanted = sorted({x for s in sets for x in s})
        rows = self._vertical.where(F.col("item").isin(wanted)).join(F.broadcast(self._candidates(sets)), "item")
        both = rows.groupBy("cand", "plane", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count(F.lit(1)).alias("have"), F.first("need").alias("need"))
        weight = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("plane"))
        return self._gather(sets, both.where("have = need").groupBy("cand").agg(F.sum(weight * F.bitmap_count("bits")).alias("c")))

    def _arrow(self, sets: list[Items]) -> dict[Items, int]:
        items = np.array(sorted({x for s in sets for x in s}), np.int64)
        index = [np.searchsorted(items, s) for s in sets]
        shared = self.baskets.df.sparkSession.sparkContext.broadcast((items, index))

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            items, index = shared.value
            total = np.zeros(len(index), np.int64)
            for batch in batches:
                ext, w = batch["ext"], batch["w"].to_numpy()
                flat, off = ext.flatten().to_numpy(zero_copy_only=False), np.asarray(ext.offsets)
                row = np.repeat(np.arange(len(w)), np.diff(off))
                at = np.minimum(np.searchsorted(items, flat), len(items) - 1)
                hit = items[at] == flat
                bits = np.zeros((len(items), len(w)), bool)
                bits[at[hit], row[hit]] = True
                packed = np.packbits(bits, axis=1)
                plain = (w == 1).all()
                for k, members in enumerate(index):
                    both = np.bitwise_and.reduce(packed[members], axis=0)
                    if plain:
                        total[k] += int(np.bitwise_count(both).sum())
                    else:
                        total[k] += int(w[np.unpackbits(both, count=len(w)).astype(bool)].sum())
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(index)), pa.int32()), pa.array(total)], names=["cand", "part"])

        rows = self.baskets.df.select("ext", "w").mapInArrow(count, "cand int, part bigint")
        out = self._gather(sets, rows.groupBy("cand").agg(F.sum("part").alias("c")))
        shared.unpersist()
        return out
