"""Baskets: from rows of (tid, leaf label) to extended, contracted and weighted forms and the vertical layout."""

from __future__ import annotations

import math
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxomine.session import cut
from taxomine.taxonomy import Taxonomy, TaxonomyError


def min_count(minsup: float | str | Fraction | int, n: int, strict: bool = False) -> int:
    """Least count that is frequent, by exact fractions. An int above 1 (or from a count) is taken as it is."""
    if isinstance(minsup, int) and not isinstance(minsup, bool):
        if minsup < 1:
            raise ValueError("a count must be positive")
        return minsup + strict
    share = minsup if isinstance(minsup, Fraction) else Fraction(str(minsup))
    if not 0 < share <= 1:
        raise ValueError("minsup must lie in (0, 1]")
    exact = share * n
    return (math.floor(exact) + 1) if strict else max(1, math.ceil(exact))


@dataclass
class Baskets:
    """ext ARRAY<INT> (items and ancestors, ascending, without a virtual root) with weight w; n baskets in all."""

    df: DataFrame
    n: int
    taxonomy: Taxonomy
    largest: int  # most leaf-level members of a basket, so larger g-itemsets have support 0


def from_rows(rows: DataFrame, taxonomy: Taxonomy, tid: str = "tid", item: str = "item", on_unknown: str = "drop", allow_internal: bool = False, include_empty: DataFrame | None = None) -> Baskets:
    """Extended baskets of (tid, item label) rows: null items dropped, duplicates collapsed.

    on_unknown "error" raises for labels that the taxonomy lacks; inner nodes are errors unless allow_internal.
    include_empty: a table of all tids; those without items count in n.
    """
    spark = rows.sparkSession
    ids = spark.createDataFrame([(lab, taxonomy.ancestors(i), not taxonomy.is_leaf(i)) for lab, i in taxonomy.id_of.items()], "_label string, _up array<int>, _inner boolean")
    # The map has one row a node (checked on building), so it is broadcast.
    found = rows.select(F.col(tid).alias("tid"), F.col(item).cast("string").alias("_label")).where("_label is not null").join(F.broadcast(ids), "_label", "left")
    # collect_set on (tid) combines on the map side; a leaf brings its whole path. One read of the rows also tells of bad items.
    bad = F.max(F.when(F.col("_up").isNull(), 2).otherwise(F.col("_inner").cast("int"))).alias("bad")
    grouped = found.groupBy("tid").agg(F.collect_set("_up").alias("ups"), bad, F.max(F.coalesce("_inner", F.lit(False))).alias("inner"))
    ext = F.array_sort(F.array_distinct(F.flatten("ups")))
    if taxonomy.is_virtual:
        ext = F.array_remove(ext, 0)
    base = cut(grouped.select("tid", ext.alias("ext"), F.size("ups").alias("n_leaves"), F.lit(1).cast("long").alias("w"), (F.col("bad") == 2).alias("unknown"), "inner"), "baskets")
    n, largest, unknown, inner = base.agg(F.sum((F.col("n_leaves") > 0).cast("long")), F.max("n_leaves"), F.max("unknown"), F.max("inner")).first()
    offenders = lambda which: [r[0] for r in found.where(which).select("_label").distinct().limit(20).collect()]
    if unknown and on_unknown == "error":
        raise TaxonomyError("items outside the taxonomy", offenders("_up is null"))
    if inner and not allow_internal:
        raise TaxonomyError("inner nodes in baskets", offenders("_inner"))
    n, base = n or 0, base.where("n_leaves > 0").drop("unknown", "inner")
    if include_empty is not None:
        n = include_empty.select(tid).distinct().count()
    return Baskets(base, n, taxonomy, largest or 0)


def item_counts(b: Baskets) -> dict[int, int]:
    """Support of every g-item in one pass, combined before the shuffle."""
    got = b.df.select(F.explode("ext").alias("i"), "w").groupBy("i").agg(F.sum("w").alias("c")).collect()  # a row a node
    counts = {r["i"]: r["c"] for r in got}
    if b.taxonomy.is_virtual:
        counts[0] = b.n
    return counts


def contract(b: Baskets, least: int, counts: dict[int, int] | None = None) -> tuple[Baskets, dict[int, int]]:
    """Baskets over frequent g-items only, equal ones merged with weights, and their item counts.

    No frequent set holds an infrequent item, and ancestors of frequent items are frequent, so the tree of
    frequent nodes and the shortened baskets have the same frequent g-itemsets.
    """
    counts = counts or item_counts(b)
    keep = {i for i, c in counts.items() if c >= least} | {0}
    small, new = b.taxonomy.restricted(keep)
    spark = b.df.sparkSession
    # New ids stand in an array at the old ones, so each item is one look into it.
    table = F.broadcast(spark.createDataFrame([([new.get(i) for i in range(len(b.taxonomy))],)], "_new array<int>"))
    rows = b.df.join(table)  # one row
    short = F.array_sort(F.array_compact(F.transform("ext", lambda x: F.get("_new", x))))
    merged = rows.select(short.alias("ext"), "w").where(F.size("ext") > 0).groupBy("ext").agg(F.sum("w").alias("w"))
    merged = cut(merged, "baskets-short")
    most = merged.agg(F.max(F.size("ext"))).first()[0] or 0
    return Baskets(merged, b.n, small, most), {new[i]: c for i, c in counts.items() if i in keep}


def vertical(b: Baskets) -> DataFrame:
    """(item, plane, bucket, bits): bitmaps of basket numbers, 32,768 to a bucket.

    A basket of weight w stands in the plane of each binary digit of w, so a support is the sum of the planes' bit counts
    times their powers of two; unweighted baskets have one plane.
    """
    planes = F.filter(F.sequence(F.lit(0), F.lit(62)), lambda k: F.col("w").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), k)) != 0)
    numbered = cut(b.df.select("ext", F.explode(planes).alias("plane")).select(F.monotonically_increasing_id().alias("no"), "plane", "ext"), "baskets-numbered")
    long = numbered.select("no", "plane", F.explode("ext").alias("item"))
    position = F.bitmap_bit_position(F.col("no"))
    return cut(long.groupBy("item", "plane", F.bitmap_bucket_number(F.col("no")).alias("bucket")).agg(F.bitmap_construct_agg(position).alias("bits")), "baskets-vertical")
