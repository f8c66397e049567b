"""Basket workloads on the given tables: rows (tid, l1 .. lk) of labels from the top level to the leaf.

Labels carry their level, so no two nodes share one.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxomine.session import cut
from taxomine.sources.baskets import Baskets, from_rows, min_count
from taxomine.sources.tables import table
from taxomine.taxonomy import Taxonomy


@dataclass
class Workload:
    rows: DataFrame
    levels: list[str]

    def taxonomy(self) -> Taxonomy:
        return Taxonomy.from_levels(self.rows, self.levels)

    def frequent(self, minsup: str) -> tuple[Workload, DataFrame]:
        """(the workload without labels of fewer rows than that support, all its tids): for leaves too many for a tree on the driver.

        Rows are counted in Spark, and a label has as many as its support at least, so no frequent set holds what drops out. A label
        comes before those below it, so what is left of a path begins at its top.
        """
        rows = self.rows.where(F.coalesce(*self.levels).isNotNull())
        tids = cut(rows.select("tid").distinct(), "workload-tids")
        least = min_count(minsup, max(1, tids.count()))
        found = rows.select(F.explode(F.array(*self.levels)).alias("label")).where("label is not null").groupBy("label").count()
        often = cut(found.where(F.col("count") >= least).select("label"), "workload-often")  # 1 / minsup times the labels of an average basket at most
        for c in self.levels:
            rows = rows.join(F.broadcast(often.select(F.col("label").alias("_often"))), F.col(c) == F.col("_often"), "left").withColumn(c, F.col("_often")).drop("_often")
        return Workload(cut(rows.where(F.coalesce(*self.levels).isNotNull()).distinct(), "workload-rows"), self.levels), tids

    def baskets(self, **options) -> Baskets:
        leaf = self.rows.select("tid", F.coalesce(*[F.col(c) for c in reversed(self.levels)]).alias("item"))
        return from_rows(leaf, self.taxonomy(), **options)


def _lab(prefix: str, *cols) -> F.Column:
    return F.concat(F.lit(f"{prefix}:"), *[c if isinstance(c, F.Column) else F.col(c).cast("string") for c in cols])


def _lines(spark: SparkSession, sf: str, part_cols: list[str]) -> DataFrame:
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    part = table(spark, sf, "part").select("p_partkey", *part_cols)
    return lines.join(part, lines.l_partkey == part.p_partkey)


def parts_noun(spark: SparkSession, sf: str) -> Workload:
    """Orders as baskets of parts, under their noun and name."""
    noun = F.element_at(F.split("p_name", " "), 2)
    return Workload(_lines(spark, sf, ["p_name"]).select(F.col("l_orderkey").alias("tid"), _lab("noun", noun).alias("l1"), _lab("name", "p_name").alias("l2"), _lab("part", "p_partkey").alias("l3")), ["l1", "l2", "l3"])


def parts_type(spark: SparkSession, sf: str) -> Workload:
    return Workload(_lines(spark, sf, ["p_type", "p_brand"]).select(
        F.col("l_orderkey").alias("tid"), _lab("type", "p_type").alias("l1"), _lab("brand", F.col("p_brand"), F.lit("@"), F.col("p_type")).alias("l2"), _lab("part", "p_partkey").alias("l3")), ["l1", "l2", "l3"])


def supp_geo(spark: SparkSession, sf: str) -> Workload:
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey")
    geo = table(spark, sf, "supplier").join(table(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return Workload(lines.join(geo, F.col("l_suppkey") == F.col("s_suppkey")).select(
        F.col("l_orderkey").alias("tid"), _lab("region", "r_name").alias("l1"), _lab("nation", "n_name").alias("l2"), _lab("supplier", "s_suppkey").alias("l3")), ["l1", "l2", "l3"])


def events_userday(spark: SparkSession, sf: str) -> Workload:
    """What a user did on a day: event types, and tens of the number in their JSON properties."""
    bucket = F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")
    return Workload(table(spark, sf, "events").select(
        F.concat_ws("/", F.col("user_id").cast("string"), F.to_date("ts").cast("string")).alias("tid"), _lab("event", "event_type").alias("l1"),
        _lab("bucket", bucket, F.lit("@"), F.col("event_type")).alias("l2")), ["l1", "l2"])


def calendar(spark: SparkSession, sf: str) -> Workload:
    d = F.col("o_orderdate")
    return Workload(table(spark, sf, "orders").select(
        F.col("o_custkey").alias("tid"), _lab("year", F.year(d).cast("string")).alias("l1"), _lab("quarter", F.year(d).cast("string"), F.lit("Q"), F.quarter(d).cast("string")).alias("l2"),
        _lab("month", F.date_format(d, "yyyy-MM")).alias("l3")), ["l1", "l2", "l3"])


def hosts(spark: SparkSession, sf: str) -> Workload:
    """Link targets as baskets of the hosts that link to them, under site and domain."""
    host = F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)
    pages = table(spark, sf, "pages").select(host.alias("host"), F.explode(F.expr(r"""regexp_extract_all(html, 'href="([^"]*)"', 1)""")).alias("tid"))
    part = F.split("host", r"\.")
    tail = lambda k: F.array_join(F.slice(part, F.greatest(F.size(part) - k + 1, F.lit(1)), F.lit(k)), ".")
    return Workload(pages.where("host <> ''").select("tid", _lab("domain", tail(2)).alias("l1"), _lab("site", tail(3)).alias("l2"), _lab("host", F.col("host")).alias("l3")), ["l1", "l2", "l3"])


def parts_levels(spark: SparkSession, sf: str, levels: int) -> Workload:
    """The same leaves under 3 to 7 levels (the root counts as one)."""
    rows = _lines(spark, sf, ["p_name", "p_brand"])
    noun = F.element_at(F.split("p_name", " "), 2)
    group = F.pmod(F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int"), F.lit(5)).cast("string")
    cols = [("l2", _lab("noun", noun))]
    if levels >= 7:
        cols.insert(0, ("l1", _lab("class", F.when(noun < "h", "a-g").otherwise("h-z"))))
    if levels >= 4:
        cols.append(("l3", _lab("name", "p_name")))
    if levels >= 5:
        cols.append(("l4", _lab("group", group, F.lit("@"), F.col("p_name"))))
    if levels >= 6:
        cols.append(("l5", _lab("brand", F.col("p_brand"), F.lit("@"), group, F.lit("@"), F.col("p_name"))))
    cols.append(("l6", _lab("part", "p_partkey")))
    return Workload(rows.select(F.col("l_orderkey").alias("tid"), *[c.alias(n) for n, c in cols]), [n for n, _ in cols])


def dims(spark: SparkSession, sf: str) -> Workload:
    """Vectors as baskets of the dimensions above 0.1, in blocks of 8 and halves of 32."""
    rows = table(spark, sf, "embeddings").select(F.col("vec_id").alias("tid"), F.posexplode("embedding").alias("dim", "value")).where("value > 0.1")
    return Workload(rows.select("tid", _lab("half", F.floor(F.col("dim") / 32).cast("string")).alias("l1"), _lab("block", F.floor(F.col("dim") / 8).cast("string")).alias("l2"), _lab("dim", "dim").alias("l3")), ["l1", "l2", "l3"])


def words(spark: SparkSession, sf: str, most: int | None = 120) -> Workload:
    """English documents as baskets of the most frequent words (None: all words), under their first two letters and the first."""
    docs = table(spark, sf, "documents").where("lang = 'en'").select(F.col("doc_id").alias("tid"), F.explode(F.expr("regexp_extract_all(lower(text), '([a-z]{3,})', 1)")).alias("word"))
    if most is not None:
        top = docs.groupBy("word").count().orderBy(F.col("count").desc(), "word").limit(most).select("word")
        docs = docs.join(F.broadcast(top), "word")
    return Workload(docs.select("tid", _lab("first", F.substring("word", 1, 1)).alias("l1"), _lab("two", F.substring("word", 1, 2)).alias("l2"), _lab("word", F.col("word")).alias("l3")), ["l1", "l2", "l3"])


def line_status(spark: SparkSession, sf: str) -> Workload:
    """A lattice of few nodes over all lines: an order's return flags, and line states under them."""
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_returnflag", "l_linestatus")
    return Workload(lines.select(F.col("l_orderkey").alias("tid"), _lab("flag", "l_returnflag").alias("l1"), _lab("status", F.col("l_linestatus"), F.lit("@"), F.col("l_returnflag")).alias("l2")), ["l1", "l2"])


WORKLOADS: dict[str, Callable[[SparkSession, str], Workload]] = {
    "parts_noun": parts_noun, "parts_type": parts_type, "supp_geo": supp_geo, "events_userday": events_userday, "calendar": calendar,
    "hosts": hosts, "dims": dims, "words": words, "words_whole": lambda spark, sf: words(spark, sf, None), "line_status": line_status,
    **{f"parts_levels{k}": (lambda spark, sf, k=k: parts_levels(spark, sf, k)) for k in range(3, 8)},
}
