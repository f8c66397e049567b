"""The operators around the miners, each as a query with its SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from taxomine.functions import algebra
from taxomine.operators.dominance import offline
from taxomine.oracle import ROWS, mining_sql
from taxomine.session import scratch_path
from taxomine.sources.baskets import vertical
from taxomine.sources.tables import read_edges, table, write_partitioned
from taxomine.taxonomy import Taxonomy
from taxomine.workloads import WORKLOADS

QUERIES: dict = {}
FIG1 = {"X": None, "Y": "X", "Z": "X", "W": "Y", "C": "Y", "A": "W", "B": "W", "D": "Z", "E": "Z", "F": "Z"}
SETS = ["ACD", "WC", "BD", "ZWC", "E", "XAB", "YZ", "ABCDEF"]


def query(name: str, sql: str | None):
    def keep(f):
        QUERIES[name] = (f, sql)
        return f

    return keep


# ---- sources and sinks


@query("src_parquet", "SELECT p_type, CAST(count(*) AS BIGINT) AS parts FROM part GROUP BY p_type")
def src_parquet(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "part").groupBy("p_type").agg(F.count(F.lit(1)).alias("parts"))


EDGES_SQL = "SELECT DISTINCT n_name AS node, r_name AS parent FROM nation JOIN region ON n_regionkey = r_regionkey"


@query("src_csv_taxonomy", EDGES_SQL)
def src_csv_taxonomy(spark: SparkSession, sf: str) -> DataFrame:
    """Edges written as CSV and read again with an enforced schema."""
    edges = table(spark, sf, "nation").join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("node"), F.col("r_name").alias("parent"))
    edges.write.csv(path := scratch_path(spark, "edges-csv"))
    return read_edges(spark, path, "csv").distinct()


@query("src_orc_json_edges", EDGES_SQL)
def src_orc_json_edges(spark: SparkSession, sf: str) -> DataFrame:
    edges = table(spark, sf, "nation").join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("node"), F.col("r_name").alias("parent"))
    edges.write.orc(orc := scratch_path(spark, "edges-orc"))
    read_edges(spark, orc, "orc").write.json(path := scratch_path(spark, "edges-json"))
    return read_edges(spark, path, "json").distinct()


@query("src_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def src_json_props(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("sink_roundtrip", "SELECT c_mktsegment, CAST(count(*) AS BIGINT) AS customers, CAST(sum(c_custkey) AS BIGINT) AS keys FROM customer GROUP BY c_mktsegment")
def sink_roundtrip(spark: SparkSession, sf: str) -> DataFrame:
    back = write_partitioned(table(spark, sf, "customer").select("c_custkey", "c_mktsegment"), scratch_path(spark, "sink"), ["c_mktsegment"])
    return back.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("customers"), F.sum("c_custkey").alias("keys"))


# ---- baskets and supports

EXT = f"""WITH rows AS ({ROWS['supp_geo']}), ext AS (SELECT DISTINCT tid, item FROM (SELECT tid, unnest([l1, l2, l3]) AS item FROM rows))"""


def _ext(spark: SparkSession, sf: str) -> DataFrame:
    """(tid, item label), distinct, of the supplier workload by a broadcast join with the closure."""
    w = WORKLOADS["supp_geo"](spark, sf)
    t = w.taxonomy()
    leaf = w.rows.select("tid", F.col("l3").alias("label")).distinct()
    up = spark.createDataFrame([(t.labels[i], t.labels[a]) for i in t.leaves for a in t.ancestors(i) if a], "label string, item string")
    return leaf.join(F.broadcast(up), "label").select("tid", "item").distinct()


@query("extend_baskets", EXT + " SELECT tid, CAST(count(*) AS BIGINT) AS items FROM ext GROUP BY tid")
def extend_baskets(spark: SparkSession, sf: str) -> DataFrame:
    return _ext(spark, sf).groupBy("tid").agg(F.count(F.lit(1)).alias("items"))


SMJ = "SELECT o_custkey AS tid, CAST(count(DISTINCT p_type) AS BIGINT) AS types FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY o_custkey"


def _joined(spark: SparkSession, sf: str, hint: str) -> DataFrame:
    lines, orders, part = (table(spark, sf, t) for t in ("lineitem", "orders", "part"))
    rows = lines.join(orders.hint(hint), lines.l_orderkey == orders.o_orderkey).join(part.hint(hint), lines.l_partkey == part.p_partkey)
    return rows.groupBy(F.col("o_custkey").alias("tid")).agg(F.countDistinct("p_type").alias("types"))


@query("basket_build_smj", SMJ)
def basket_build_smj(spark: SparkSession, sf: str) -> DataFrame:
    return _joined(spark, sf, "merge")


@query("basket_build_shj", SMJ)
def basket_build_shj(spark: SparkSession, sf: str) -> DataFrame:
    return _joined(spark, sf, "shuffle_hash")


@query("basket_collect", "SELECT l_orderkey AS tid, array_to_string(list_sort(list(DISTINCT l_suppkey)), ',') AS items FROM lineitem GROUP BY l_orderkey")
def basket_collect(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "lineitem").groupBy(F.col("l_orderkey").alias("tid"))
    return rows.agg(F.array_join(F.array_sort(F.collect_set("l_suppkey")).cast("array<string>"), ",").alias("items"))


@query("item_support", EXT + " SELECT item, CAST(count(*) AS BIGINT) AS support FROM ext GROUP BY item")
def item_support(spark: SparkSession, sf: str) -> DataFrame:
    b = WORKLOADS["supp_geo"](spark, sf).baskets()
    rows = b.df.select(F.explode("ext").alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("support"))
    names = spark.createDataFrame(list(enumerate(b.taxonomy.labels)), "i int, item string")
    return rows.join(F.broadcast(names), "i").select("item", "support")


@query("item_support_distinct", "SELECT n_name AS item, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS support FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def item_support_distinct(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "lineitem").join(table(spark, sf, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(table(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return rows.groupBy(F.col("n_name").alias("item")).agg(F.countDistinct("l_orderkey").alias("support"))


@query("item_support_hll", None)
def item_support_hll(spark: SparkSession, sf: str) -> DataFrame:
    return _ext(spark, sf).groupBy("item").agg(F.approx_count_distinct("tid", 0.02).alias("support"))


BATCH = EXT + " SELECT a.item AS a, b.item AS b, CAST(count(*) AS BIGINT) AS support FROM ext a JOIN ext b USING (tid) WHERE a.item LIKE 'region:%' AND b.item LIKE 'region:%' AND a.item < b.item GROUP BY a.item, b.item"


@query("batch_support", BATCH)
def batch_support(spark: SparkSession, sf: str) -> DataFrame:
    """Supports of all pairs of regions in one pass."""
    from itertools import combinations

    from taxomine.operators.support import SupportEngine

    b = WORKLOADS["supp_geo"](spark, sf).baskets()
    tops = b.taxonomy.children[0]
    counts = SupportEngine(b).count_batch(list(combinations(tops, 2)))
    rows = [(*sorted((b.taxonomy.labels[x], b.taxonomy.labels[y])), c) for (x, y), c in counts.items() if c]
    return spark.createDataFrame(rows, "a string, b string, support bigint")


@query("vertical_bits", EXT + " SELECT item, CAST(count(*) AS BIGINT) AS bits FROM ext GROUP BY item")
def vertical_bits(spark: SparkSession, sf: str) -> DataFrame:
    """Set bits of each item's bitmaps."""
    b = WORKLOADS["supp_geo"](spark, sf).baskets()
    names = spark.createDataFrame(list(enumerate(b.taxonomy.labels)), "item_id int, item string")
    bits = vertical(b).groupBy(F.col("item").alias("item_id")).agg(F.sum(F.bitmap_count("bits")).alias("bits"))
    return bits.join(F.broadcast(names), "item_id").select("item", "bits")


@query("udaf_bitand", BATCH)
def udaf_bitand(spark: SparkSession, sf: str) -> DataFrame:
    """Pair supports from the vertical layout with the bitwise-and aggregate."""
    b = WORKLOADS["supp_geo"](spark, sf).baskets()
    names = F.broadcast(spark.createDataFrame([(i, b.taxonomy.labels[i]) for i in b.taxonomy.children[0]], "item int, label string"))
    v = vertical(b).join(names, "item")
    x, y = v.alias("x"), v.alias("y")
    # Unweighted baskets have one plane.
    pairs = x.join(y, (F.col("x.bucket") == F.col("y.bucket")) & (F.col("x.label") < F.col("y.label")))
    both = pairs.select(F.col("x.label").alias("a"), F.col("y.label").alias("b"), F.col("x.bucket").alias("bucket"), F.explode(F.array("x.bits", "y.bits")).alias("bits"))
    anded = both.groupBy("a", "b", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"))
    return anded.groupBy("a", "b").agg(F.sum(F.bitmap_count("bits")).alias("support")).where("support > 0")


@query("scan_filter_fixed", "SELECT CAST(count(*) AS BIGINT) AS orders FROM (SELECT l_orderkey FROM lineitem JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey = 3 GROUP BY l_orderkey)")
def scan_filter_fixed(spark: SparkSession, sf: str) -> DataFrame:
    """Only baskets that support a fixed item: the filter reaches the scan of suppliers."""
    supp = table(spark, sf, "supplier").where("s_nationkey = 3").select("s_suppkey")
    return table(spark, sf, "lineitem").join(supp, F.col("l_suppkey") == F.col("s_suppkey"), "left_semi").select("l_orderkey").distinct().agg(F.count(F.lit(1)).alias("orders"))


@query("semi_frequent", EXT + ", f AS (SELECT item FROM ext GROUP BY item HAVING count(*) >= 3000) SELECT tid, CAST(count(*) AS BIGINT) AS items FROM ext WHERE item IN (SELECT item FROM f) GROUP BY tid")
def semi_frequent(spark: SparkSession, sf: str) -> DataFrame:
    ext = _ext(spark, sf)
    often = ext.groupBy("item").count().where("count >= 3000").select("item")
    return ext.join(often, "item", "left_semi").groupBy("tid").agg(F.count(F.lit(1)).alias("items"))


@query("anti_dominated", mining_sql("supp_geo", "0.1"))
def anti_dominated(spark: SparkSession, sf: str) -> DataFrame:
    """The offline dominance filter over all frequent sets, as an anti-join."""
    from taxomine.operators.levelwise import mine_levelwise

    b = WORKLOADS["supp_geo"](spark, sf).baskets()
    r = mine_levelwise(b, "0.1", prune_related=True)
    rows = [(list(s), list(algebra.up(b.taxonomy, s)), b.taxonomy.text(s), c) for s, c in r.visible().items()]
    df = spark.createDataFrame(rows, "items array<int>, up array<int>, itemset string, support_count bigint")
    return offline(df).join(df, "items").select("itemset", F.size("items").alias("size"), "support_count")


# ---- taxonomy in SQL and columns

GEO_EDGES = "edges(node, parent) AS (SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT r_name, 'world' FROM region)"
CLOSURE = f"WITH RECURSIVE {GEO_EDGES}, up(item, ancestor, distance) AS (SELECT node, parent, 1 FROM edges UNION ALL SELECT item, parent, distance + 1 FROM up JOIN edges ON ancestor = node) SELECT item, ancestor, CAST(distance AS INTEGER) AS distance FROM up"


@query("closure_recursive", CLOSURE)
def closure_recursive(spark: SparkSession, sf: str) -> DataFrame:
    """Ancestors by a recursive query."""
    for t in ("nation", "region"):
        table(spark, sf, t).createOrReplaceTempView(f"tx_{t}")
    return spark.sql(CLOSURE.replace("FROM nation", "FROM tx_nation").replace("JOIN region", "JOIN tx_region").replace("FROM region", "FROM tx_region").replace("INTEGER", "INT"))


def _geo_tree(spark: SparkSession, sf: str) -> Taxonomy:
    pairs = table(spark, sf, "nation").join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("node"), F.col("r_name").alias("parent"))
    return Taxonomy.from_edges(pairs.unionByName(table(spark, sf, "region").select(F.col("r_name").alias("node"), F.lit("world").alias("parent"))))


@query("interval_ancestor_join", CLOSURE)
def interval_ancestor_join(spark: SparkSession, sf: str) -> DataFrame:
    """The same by pre-order intervals: a range join of the node table with itself."""
    t = _geo_tree(spark, sf).to_df(spark)
    a, d = t.alias("a"), t.alias("d")
    rows = a.join(F.broadcast(d), (F.col("a.tin") < F.col("d.tin")) & (F.col("d.tin") < F.col("a.tout")))
    return rows.select(F.col("d.label").alias("item"), F.col("a.label").alias("ancestor"), (F.col("d.depth") - F.col("a.depth")).alias("distance"))


@query("closure_table", CLOSURE)
def closure_table(spark: SparkSession, sf: str) -> DataFrame:
    t = _geo_tree(spark, sf)
    names = spark.createDataFrame(list(enumerate(t.labels)), "i int, label string")
    c = t.closure_df(spark).where("distance > 0")
    return c.join(names.select(F.col("i").alias("item"), F.col("label").alias("x")), "item").join(names.select(F.col("i").alias("ancestor"), F.col("label").alias("y")), "ancestor").select(F.col("x").alias("item"), F.col("y").alias("ancestor"), "distance")


@query("ancestor_map", CLOSURE.replace("SELECT item, ancestor, CAST(distance AS INTEGER) AS distance FROM up", "SELECT item, array_to_string(list(ancestor ORDER BY distance), '/') AS path FROM up GROUP BY item"))
def ancestor_map(spark: SparkSession, sf: str) -> DataFrame:
    t = _geo_tree(spark, sf)
    rows = spark.createDataFrame([(i, t.labels[i], i == 0) for i in range(1, len(t))], "i int, item string, root boolean")
    labels = F.array(*map(F.lit, t.labels))
    up = F.slice(F.element_at(algebra.ancestor_map(t), F.col("i")), F.lit(2), F.lit(99))
    return rows.select("item", F.array_join(F.transform(up, lambda a: F.element_at(labels, a + 1)), "/").alias("path"))


_UP = "(VALUES " + ", ".join(f"('{x}', '{a}')" for x in FIG1 for a in [x, *(lambda f: f(f, x))(lambda f, y: [] if FIG1[y] is None else [FIG1[y], *f(f, FIG1[y])])]) + ") AS u(item, anc)"
_SETS = "(VALUES " + ", ".join(f"('{s}')" for s in SETS) + ") AS t(s)"
_MEMBERS = f"m AS (SELECT s, unnest(string_split(s, '')) AS item FROM {_SETS}), u AS (SELECT * FROM {_UP}), cl AS (SELECT DISTINCT s, anc FROM m JOIN u USING (item))"


def _sets(spark: SparkSession) -> tuple[Taxonomy, DataFrame]:
    t = Taxonomy(FIG1)
    return t, spark.createDataFrame([(s, [t.id_of[x] for x in s]) for s in SETS], "s string, items array<int>")


def _text(t: Taxonomy, items: F.Column) -> F.Column:
    labels = F.array(*map(F.lit, t.labels))
    return F.array_join(F.array_sort(F.transform(items, lambda x: F.element_at(labels, x + 1))), "")


#: Sets of calendar nodes: an order counts as its year, quarter or month, by the remainder of its key; a set has the orders of a customer of one priority.
_DATED = """d AS (SELECT o_custkey AS k, o_orderpriority AS s, 'y' || year(o_orderdate) AS y, 'q' || year(o_orderdate) || quarter(o_orderdate) AS q, 'm' || strftime(o_orderdate, '%Y%m') AS m, o_orderkey % 3 AS r FROM orders),
u AS (SELECT DISTINCT unnest(['*', y, q, m, y, q, m, q, m, m]) AS item, unnest(['*', '*', '*', '*', y, y, y, q, q, m]) AS anc FROM d)"""
_OF_ORDERS = f"{_DATED}, m AS (SELECT DISTINCT k, s, CASE r WHEN 0 THEN y WHEN 1 THEN q ELSE m END AS item FROM d)"
_OF_CUSTOMERS = f"{_DATED}, m AS (SELECT DISTINCT k, CASE r WHEN 0 THEN y WHEN 1 THEN q ELSE m END AS item FROM d)"


def _calendar_tree(spark: SparkSession, sf: str) -> Taxonomy:
    return Taxonomy.from_levels(_dated(spark, sf), ["y", "q", "m"])


def _dated(spark: SparkSession, sf: str) -> DataFrame:
    d = F.col("o_orderdate")
    year = F.year(d).cast("string")
    return table(spark, sf, "orders").select(
        F.col("o_custkey").alias("k"), F.col("o_orderpriority").alias("s"), (F.col("o_orderkey") % 3).alias("r"),
        F.concat(F.lit("y"), year).alias("y"), F.concat(F.lit("q"), year, F.quarter(d).cast("string")).alias("q"), F.concat(F.lit("m"), F.date_format(d, "yyyyMM")).alias("m"))


def _order_sets(spark: SparkSession, sf: str, by: list[str]) -> tuple[Taxonomy, DataFrame]:
    """The calendar's tree, and (by, items): the sets of its nodes."""
    t = _calendar_tree(spark, sf)
    ids = F.create_map(*[F.lit(x) for i, label in enumerate(t.labels) for x in (label, i)])
    item = F.when(F.col("r") == 0, F.col("y")).when(F.col("r") == 1, F.col("q")).otherwise(F.col("m"))
    return t, _dated(spark, sf).select(*by, F.element_at(ids, item).alias("i")).groupBy(*by).agg(F.collect_set("i").alias("items"))


COMPACT = f"WITH {_MEMBERS} SELECT s, string_agg(item, '' ORDER BY item) AS compacted FROM m WHERE NOT EXISTS (SELECT 1 FROM m o JOIN u ON o.item = u.item WHERE o.s = m.s AND o.item <> m.item AND u.anc = m.item) GROUP BY s"


@query("alg_compact", f"WITH {_OF_CUSTOMERS} SELECT k, string_agg(item, '|' ORDER BY item) AS compacted FROM m WHERE NOT EXISTS (SELECT 1 FROM m o JOIN u ON o.item = u.item WHERE o.k = m.k AND o.item <> m.item AND u.anc = m.item) GROUP BY k")
def alg_compact(spark: SparkSession, sf: str) -> DataFrame:
    t, df = _order_sets(spark, sf, ["k"])
    return df.select("k", _labels(t, algebra.col_compact(F.col("items"), algebra.tout_map(t))).alias("compacted"))


def _labels(t: Taxonomy, items: F.Column) -> F.Column:
    labels = F.array(*map(F.lit, t.labels))
    return F.array_join(F.array_sort(F.transform(items, lambda x: F.element_at(labels, x + 1))), "|")


@query("udf_compact", COMPACT)
def udf_compact(spark: SparkSession, sf: str) -> DataFrame:
    """The same by a pandas function, for taxonomies too large for a map literal."""
    t, df = _sets(spark)

    @F.pandas_udf("array<int>")
    def compacted(items: pd.Series) -> pd.Series:
        return items.map(lambda xs: list(algebra.compact(t, xs)))

    return df.select("s", _text(t, compacted("items")).alias("compacted"))


def _pairs(df: DataFrame) -> DataFrame:
    """A customer's sets in pairs of different priorities; there are few priorities, so pairs grow with the orders."""
    per = df.groupBy("k").agg(F.collect_list(F.struct("s", "items")).alias("sets"))
    pairs = per.select("k", "sets", F.explode("sets").alias("a")).select("k", "a", F.explode("sets").alias("b")).where("a.s <> b.s")
    return pairs.select("k", F.col("a.s").alias("a"), F.col("b.s").alias("b"), F.col("a.items").alias("x"), F.col("b.items").alias("y"))


PAIRS = f"WITH {_OF_ORDERS}, cl AS (SELECT DISTINCT k, s, anc FROM m JOIN u USING (item)), t AS (SELECT DISTINCT k, s FROM m), p AS (SELECT x.k, x.s AS a, y.s AS b FROM t x JOIN t y ON x.k = y.k AND x.s <> y.s)"


@query("alg_subset", PAIRS + " SELECT k, a, b, NOT EXISTS (SELECT 1 FROM m WHERE m.k = p.k AND m.s = p.a AND NOT EXISTS (SELECT 1 FROM cl WHERE cl.k = p.k AND cl.s = p.b AND cl.anc = m.item)) AS inside FROM p")
def alg_subset(spark: SparkSession, sf: str) -> DataFrame:
    t, df = _order_sets(spark, sf, ["k", "s"])
    return _pairs(df).select("k", "a", "b", algebra.col_subset(F.col("x"), F.col("y"), algebra.tout_map(t)).alias("inside"))


_JOINED = PAIRS + ", j AS (SELECT p.k, a, b, anc FROM p JOIN cl ON cl.k = p.k AND cl.s = a {op} SELECT p.k, a, b, anc FROM p JOIN cl ON cl.k = p.k AND cl.s = b), over AS (SELECT DISTINCT j.k, j.a, j.b, u.anc FROM j JOIN u ON j.anc = u.item AND u.anc <> u.item) SELECT k, a, b, string_agg(anc, '|' ORDER BY anc) AS result FROM (SELECT * FROM j EXCEPT SELECT * FROM over) GROUP BY k, a, b"


@query("alg_union", _JOINED.format(op="UNION"))
def alg_union(spark: SparkSession, sf: str) -> DataFrame:
    t, df = _order_sets(spark, sf, ["k", "s"])
    return _pairs(df).select("k", "a", "b", _labels(t, algebra.col_join(F.col("x"), F.col("y"), algebra.tout_map(t))).alias("result"))


@query("alg_meet", _JOINED.format(op="INTERSECT"))
def alg_meet(spark: SparkSession, sf: str) -> DataFrame:
    t, df = _order_sets(spark, sf, ["k", "s"])
    return _pairs(df).select("k", "a", "b", _labels(t, algebra.col_meet(F.col("x"), F.col("y"), algebra.tout_map(t), algebra.ancestor_map(t))).alias("result"))


@query("pred_belongs", f"WITH {_OF_CUSTOMERS}, cl AS (SELECT DISTINCT k, anc FROM m JOIN u USING (item)), i AS (SELECT DISTINCT item FROM u) SELECT t.k, i.item, cl.anc IS NOT NULL AS belongs FROM (SELECT DISTINCT k FROM m) t CROSS JOIN i LEFT JOIN cl ON cl.k = t.k AND cl.anc = i.item")
def pred_belongs(spark: SparkSession, sf: str) -> DataFrame:
    t, df = _order_sets(spark, sf, ["k"])
    items = F.explode(F.sequence(F.lit(0), F.lit(len(t) - 1))).alias("i")
    labels = F.array(*map(F.lit, t.labels))
    return df.select("k", "items", items).select("k", F.element_at(labels, F.col("i") + 1).alias("item"), algebra.col_belongs(F.col("i"), F.col("items"), algebra.tout_map(t)).alias("belongs"))


@query("pair_theta", f"WITH {_DATED}, i AS (SELECT DISTINCT item FROM u) SELECT a.item AS a, b.item AS b FROM i a JOIN i b ON a.item < b.item WHERE NOT EXISTS (SELECT 1 FROM u WHERE u.item = a.item AND u.anc = b.item) AND NOT EXISTS (SELECT 1 FROM u WHERE u.item = b.item AND u.anc = a.item)")
def pair_theta(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of calendar nodes without ancestry: a nested-loop join of a tiny table."""
    t = _calendar_tree(spark, sf).to_df(spark)
    x, y = t.alias("x"), t.alias("y")
    apart = (F.col("x.tout") <= F.col("y.tin")) | (F.col("y.tout") <= F.col("x.tin"))
    return x.join(F.broadcast(y), apart & (F.col("x.label") < F.col("y.label"))).select(F.col("x.label").alias("a"), F.col("y.label").alias("b"))


_PARENTS = "(VALUES " + ", ".join(f"('{c}', '{p}')" for c, p in FIG1.items() if p) + ") AS par(item, p)"
#: A child replaces a member by its parent, or drops it where another member lies below that parent; members stand in pre-order.
CHILDREN = f"""WITH {_MEMBERS}, c AS (SELECT s, item FROM m WHERE NOT EXISTS (SELECT 1 FROM m o JOIN u ON o.item = u.item WHERE o.s = m.s AND o.item <> m.item AND u.anc = m.item)),
k AS (SELECT c.s, c.item AS x, par.p, EXISTS (SELECT 1 FROM c o JOIN u ON o.item = u.item WHERE o.s = c.s AND o.item <> c.item AND u.anc = par.p) AS covered FROM c JOIN {_PARENTS} ON c.item = par.item),
e AS (SELECT k.s, k.x, o.item FROM k JOIN c o ON o.s = k.s AND o.item <> k.x UNION ALL SELECT s, x, p FROM k WHERE NOT covered)
SELECT s, string_agg(item, '' ORDER BY strpos('XYWABCZDEF', item)) AS child FROM e GROUP BY s, x"""


@query("udtf_children", CHILDREN)
def udtf_children(spark: SparkSession, sf: str) -> DataFrame:
    """Lattice children of a set by a table function."""
    from taxomine.operators.descent import children

    t = Taxonomy(FIG1)

    @F.udtf(returnType="child string")
    class Children:
        def eval(self, s: str):
            for c in children(t, algebra.compact(t, [t.id_of[x] for x in s])):
                yield ("".join(t.labels[i] for i in c),)

    spark.udtf.register("tax_children", Children)
    _sets(spark)[1].select("s").createOrReplaceTempView("tx_sets")
    return spark.sql("SELECT s, child FROM tx_sets, LATERAL tax_children(s)")


@query("sql_entry", f"WITH {_MEMBERS} SELECT s, CAST(len(string_split(s, '')) AS INTEGER) AS members, EXISTS (SELECT 1 FROM cl WHERE cl.s = t.s AND cl.anc = 'W') AS has_w FROM {_SETS}")
def sql_entry(spark: SparkSession, sf: str) -> DataFrame:
    """The predicate as a SQL function over a view."""
    t, df = _sets(spark)
    df.createOrReplaceTempView("tx_itemsets")
    spark.createDataFrame([(t.labels[i], i, t.tout[i]) for i in range(len(t))], "label string, tin int, tout int").createOrReplaceTempView("tx_nodes")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tax_belongs(tin INT, tout INT, items ARRAY<INT>) RETURNS BOOLEAN RETURN exists(items, x -> x >= tin AND x < tout)")
    return spark.sql("SELECT s, size(items) AS members, tax_belongs(n.tin, n.tout, items) AS has_w FROM tx_itemsets JOIN tx_nodes n ON n.label = 'W'")


@query("itemset_label", mining_sql("calendar", "0.4").replace("SELECT array_to_string(list_sort(s), '|') AS itemset, CAST(len(s) AS INTEGER) AS size, CAST(c AS BIGINT) AS support_count", "SELECT array_to_string(list_sort(s), ' + ') AS label"))
def itemset_label(spark: SparkSession, sf: str) -> DataFrame:
    from taxomine.operators.partition_miner import mine_maximal

    r = mine_maximal(WORKLOADS["calendar"](spark, sf).baskets(), "0.4")
    return r.to_items_df(spark).select(F.array_join(F.array_sort("labels"), " + ").alias("label"))


# ---- level reports

LINES_GEO = "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _geo_lines(spark: SparkSession, sf: str) -> DataFrame:
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", "l_returnflag")
    return lines.join(table(spark, sf, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(table(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


for _name, _sql in {"rollup": "ROLLUP (r_name, n_name)", "cube": "CUBE (r_name, l_returnflag)", "gsets": "GROUPING SETS ((r_name), (n_name), ())"}.items():
    _cols = {"rollup": ("r_name", "n_name"), "cube": ("r_name", "l_returnflag"), "gsets": ("r_name", "n_name")}[_name]

    def _levels(spark: SparkSession, sf: str, name: str = _name, cols: tuple = _cols) -> DataFrame:
        """Distinct baskets at several levels of the taxonomy in one plan."""
        df = _geo_lines(spark, sf)
        grouped = df.rollup(*cols) if name == "rollup" else df.cube(*cols) if name == "cube" else df.groupingSets([["r_name"], ["n_name"], []], *cols)
        return grouped.agg(F.countDistinct("l_orderkey").alias("support"))

    query(f"level_{_name}", f"SELECT {_cols[0]}, {_cols[1]}, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS support FROM {LINES_GEO} GROUP BY {_sql}")(_levels)


@query("level_pivot", f"SELECT r_name, CAST(count(*) FILTER (l_returnflag = 'A') AS BIGINT) AS a, CAST(count(*) FILTER (l_returnflag = 'N') AS BIGINT) AS n, CAST(count(*) FILTER (l_returnflag = 'R') AS BIGINT) AS r FROM {LINES_GEO} GROUP BY r_name")
def level_pivot(spark: SparkSession, sf: str) -> DataFrame:
    p = _geo_lines(spark, sf).groupBy("r_name").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1)))
    return p.select("r_name", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in ("A", "N", "R")])


SUPPORT = f"s AS (SELECT r_name, n_name, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS support FROM {LINES_GEO} GROUP BY r_name, n_name)"


def _nation_support(spark: SparkSession, sf: str) -> DataFrame:
    return _geo_lines(spark, sf).groupBy("r_name", "n_name").agg(F.countDistinct("l_orderkey").alias("support"))


@query("child_rank", f"WITH {SUPPORT} SELECT *, CAST(row_number() OVER w AS INTEGER) AS place, CAST(rank() OVER v AS INTEGER) AS rnk, CAST(dense_rank() OVER v AS INTEGER) AS dense FROM s WINDOW w AS (PARTITION BY r_name ORDER BY support DESC, n_name), v AS (PARTITION BY r_name ORDER BY support DESC)")
def child_rank(spark: SparkSession, sf: str) -> DataFrame:
    v = Window.partitionBy("r_name").orderBy(F.col("support").desc())
    w = Window.partitionBy("r_name").orderBy(F.col("support").desc(), "n_name")
    return _nation_support(spark, sf).withColumns({"place": F.row_number().over(w), "rnk": F.rank().over(v), "dense": F.dense_rank().over(v)})


@query("parent_share", f"WITH {SUPPORT} SELECT r_name, n_name, support, CAST(support * 1000000 // sum(support) OVER (PARTITION BY r_name) AS BIGINT) AS millionths, coalesce(lag(support) OVER (PARTITION BY r_name ORDER BY n_name), 0) AS before FROM s")
def parent_share(spark: SparkSession, sf: str) -> DataFrame:
    s = _nation_support(spark, sf)
    w = Window.partitionBy("r_name")
    return s.withColumn("millionths", F.floor(F.col("support") * 1000000 / F.sum("support").over(w)).cast("bigint")).withColumn("before", F.coalesce(F.lag("support").over(w.orderBy("n_name")), F.lit(0)))


@query("support_running", f"WITH {SUPPORT} SELECT r_name, n_name, CAST(sum(support) OVER (PARTITION BY r_name ORDER BY n_name ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, CAST(max(support) OVER (PARTITION BY r_name ORDER BY n_name ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS near FROM s")
def support_running(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("r_name").orderBy("n_name")
    return _nation_support(spark, sf).select("r_name", "n_name", F.sum("support").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.max("support").over(w.rowsBetween(-1, 1)).alias("near"))


@query("topk_items", f"WITH {SUPPORT} SELECT n_name, support FROM s ORDER BY support DESC, n_name LIMIT 7")
def topk_items(spark: SparkSession, sf: str) -> DataFrame:
    return _nation_support(spark, sf).select("n_name", "support").orderBy(F.col("support").desc(), "n_name").limit(7)


@query("topk_maximal", f"SELECT * FROM ({mining_sql('events_userday', '0.05')}) ORDER BY support_count DESC, itemset LIMIT 5")
def topk_maximal(spark: SparkSession, sf: str) -> DataFrame:
    from taxomine.operators.partition_miner import mine_maximal

    r = mine_maximal(WORKLOADS["events_userday"](spark, sf).baskets(), "0.05")
    return r.to_df(spark).orderBy(F.col("support_count").desc(), "itemset").limit(5)


# ---- set operations, strings, dates, subqueries, sampling

_HALVES = ("SELECT DISTINCT o_custkey AS k FROM orders", "SELECT DISTINCT c_custkey AS k FROM customer WHERE c_acctbal > 0")
for _op, _word in {"union": "UNION", "intersect": "INTERSECT", "except": "EXCEPT"}.items():

    def _setop(spark: SparkSession, sf: str, op: str = _op) -> DataFrame:
        """Customers with orders, and customers in credit."""
        a = table(spark, sf, "orders").select(F.col("o_custkey").alias("k")).distinct()
        b = table(spark, sf, "customer").where("c_acctbal > 0").select(F.col("c_custkey").alias("k")).distinct()
        return a.unionByName(b).distinct() if op == "union" else a.intersect(b) if op == "intersect" else a.subtract(b)

    query(f"set_{_op}", f"{_HALVES[0]} {_word} {_HALVES[1]}")(_setop)


@query("methods_agree", "SELECT 0::BIGINT AS only_partition, 0::BIGINT AS only_lattice")
def methods_agree(spark: SparkSession, sf: str) -> DataFrame:
    """Sets that one of two methods has alone: none."""
    from taxomine.operators.descent import mine_by_descent
    from taxomine.operators.partition_miner import mine_maximal

    b = WORKLOADS["line_status"](spark, sf).baskets()
    x, y = mine_maximal(b, "0.2").to_df(spark), mine_by_descent(b, "0.2").to_df(spark)
    one = x.exceptAll(y).agg(F.count(F.lit(1)).alias("only_partition"))
    return one.join(F.broadcast(y.exceptAll(x).agg(F.count(F.lit(1)).alias("only_lattice"))))


@query("url_levels", "SELECT page_id, h AS host, array_to_string(list_reverse(string_split(h, '.')), '/') AS levels FROM (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS h FROM pages)")
def url_levels(spark: SparkSession, sf: str) -> DataFrame:
    host = F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)
    return table(spark, sf, "pages").select("page_id", host.alias("host"), F.array_join(F.reverse(F.split(host, r"\.")), "/").alias("levels"))


@query("calendar_levels", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(count(*) AS BIGINT) AS orders FROM orders GROUP BY 1, 2, 3")
def calendar_levels(spark: SparkSession, sf: str) -> DataFrame:
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").groupBy(F.year(d).alias("y"), F.quarter(d).alias("q"), F.month(d).alias("m")).agg(F.count(F.lit(1)).alias("orders"))


@query("json_items", "SELECT event_type, CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) // 10 AS BIGINT) AS bucket, CAST(count(DISTINCT user_id) AS BIGINT) AS users FROM events GROUP BY 1, 2")
def json_items(spark: SparkSession, sf: str) -> DataFrame:
    bucket = F.floor(F.get_json_object("props", "$.k").cast("int") / 10)
    return table(spark, sf, "events").groupBy("event_type", bucket.alias("bucket")).agg(F.countDistinct("user_id").alias("users"))


@query("asof_taxonomy", "WITH v(k, since, version) AS (SELECT n_regionkey, make_timestamp(1992 + (n_nationkey % 7), 1, 1, 0, 0, 0), n_nationkey FROM nation) SELECT o_orderkey, max_by(version, (since, version)) AS version FROM orders LEFT JOIN v ON v.k = o_custkey % 5 AND v.since <= o_orderdate GROUP BY o_orderkey")
def asof_taxonomy(spark: SparkSession, sf: str) -> DataFrame:
    """The taxonomy version in force at each order: versions become intervals, of which a few are broadcast, so orders are not sorted."""
    since = F.make_timestamp(F.lit(1992) + F.col("n_nationkey") % 7, F.lit(1), F.lit(1), F.lit(0), F.lit(0), F.lit(0)).cast("timestamp")
    versions = table(spark, sf, "nation").select(F.col("n_regionkey").cast("bigint").alias("k"), since.alias("since"), F.col("n_nationkey").alias("version"))
    versions = versions.groupBy("k", "since").agg(F.max("version").alias("version"))  # the later of two at one time
    versions = versions.withColumn("until", F.lead("since").over(Window.partitionBy("k").orderBy("since")))
    at = F.col("o_orderdate").cast("timestamp")
    inside = (F.col("o_custkey") % 5 == F.col("k")) & (at >= F.col("since")) & (F.col("until").isNull() | (at < F.col("until")))
    return table(spark, sf, "orders").join(F.broadcast(versions), inside, "left").select("o_orderkey", "version")  # versions of a region's nations: 25 rows


@query("subq_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def subq_exists(spark: SparkSession, sf: str) -> DataFrame:
    for t in ("customer", "orders"):
        table(spark, sf, t).createOrReplaceTempView(f"tx_{t}")
    return spark.sql("SELECT c_custkey FROM tx_customer WHERE EXISTS (SELECT 1 FROM tx_orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")


@query("subq_scalar", "WITH s AS (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1) SELECT l_suppkey, CAST(n AS BIGINT) AS n FROM s WHERE n > (SELECT avg(n) FROM s)")
def subq_scalar(spark: SparkSession, sf: str) -> DataFrame:
    table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")).createOrReplaceTempView("tx_supp")
    return spark.sql("SELECT l_suppkey, n FROM tx_supp WHERE n > (SELECT avg(n) FROM tx_supp)")


@query("lateral_items", "SELECT o_orderkey, CAST(count(*) AS BIGINT) AS lines FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def lateral_items(spark: SparkSession, sf: str) -> DataFrame:
    for t in ("orders", "lineitem"):
        table(spark, sf, t).createOrReplaceTempView(f"tx_{t}")
    return spark.sql("SELECT o_orderkey, lines FROM tx_orders, LATERAL (SELECT count(*) AS lines FROM tx_lineitem WHERE l_orderkey = o_orderkey) WHERE lines > 0")


@query("sample_support", EXT + " SELECT item, CAST(count(*) * 10 AS BIGINT) AS estimate FROM ext WHERE CAST('0x' || substr(md5(CAST(tid AS VARCHAR)), 1, 8) AS BIGINT) % 10 = 0 GROUP BY item")
def sample_support(spark: SparkSession, sf: str) -> DataFrame:
    """Supports scaled up from a tenth of the baskets, drawn by a hash of their number (sampling is the feature)."""
    ext = _ext(spark, sf)
    part = ext.where(F.conv(F.substring(F.md5(F.col("tid").cast("string")), 1, 8), 16, 10).cast("long") % 10 == 0)
    return part.groupBy("item").agg((F.count(F.lit(1)) * 10).alias("estimate"))
