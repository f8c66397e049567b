"""DuckDB SQL for the miners: extended rows, unrolled levels, antichain filter, anti-join on closures."""

from __future__ import annotations

from fractions import Fraction

LINES = "lineitem JOIN part ON l_partkey = p_partkey"
GEO = "supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
NOUN, GROUP = "split_part(p_name, ' ', 2)", "CAST(CAST(regexp_extract(p_brand, '(\\d+)$', 1) AS INTEGER) % 5 AS VARCHAR)"

#: tid, then labels from the top level to the leaf.
ROWS = {
    "parts_noun": f"SELECT l_orderkey AS tid, 'noun:' || {NOUN} AS l1, 'name:' || p_name AS l2, 'part:' || p_partkey AS l3 FROM {LINES}",
    "parts_type": f"SELECT l_orderkey AS tid, 'type:' || p_type AS l1, 'brand:' || p_brand || '@' || p_type AS l2, 'part:' || p_partkey AS l3 FROM {LINES}",
    "supp_geo": f"SELECT l_orderkey AS tid, 'region:' || r_name AS l1, 'nation:' || n_name AS l2, 'supplier:' || s_suppkey AS l3 FROM lineitem JOIN ({GEO}) ON l_suppkey = s_suppkey",
    "events_userday": "SELECT user_id || '/' || CAST(CAST(ts AS DATE) AS VARCHAR) AS tid, 'event:' || event_type AS l1, 'bucket:' || CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) // 10 AS VARCHAR) || '@' || event_type AS l2 FROM events",
    "calendar": "SELECT o_custkey AS tid, 'year:' || year(o_orderdate) AS l1, 'quarter:' || year(o_orderdate) || 'Q' || quarter(o_orderdate) AS l2, 'month:' || strftime(o_orderdate, '%Y-%m') AS l3 FROM orders",
    "hosts": "SELECT tid, 'domain:' || array_to_string(p[greatest(len(p) - 1, 1):], '.') AS l1, 'site:' || array_to_string(p[greatest(len(p) - 2, 1):], '.') AS l2, 'host:' || host AS l3 FROM (SELECT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS tid, host, string_split(host, '.') AS p FROM (SELECT html, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages)) WHERE host <> ''",
    "dims": "SELECT vec_id AS tid, 'half:' || CAST(dim // 32 AS VARCHAR) AS l1, 'block:' || CAST(dim // 8 AS VARCHAR) AS l2, 'dim:' || CAST(dim AS VARCHAR) AS l3 FROM (SELECT vec_id, unnest(embedding) AS value, generate_subscripts(embedding, 1) - 1 AS dim FROM embeddings) WHERE value > 0.1",
    "words": "WITH w AS (SELECT doc_id AS tid, unnest(regexp_extract_all(lower(text), '[a-z]{3,}')) AS word FROM documents WHERE lang = 'en'), top AS (SELECT word FROM w GROUP BY word ORDER BY count(*) DESC, word LIMIT 120) SELECT tid, 'first:' || substr(word, 1, 1) AS l1, 'two:' || substr(word, 1, 2) AS l2, 'word:' || word AS l3 FROM w WHERE word IN (SELECT word FROM top)",
    "line_status": "SELECT l_orderkey AS tid, 'flag:' || l_returnflag AS l1, 'status:' || l_linestatus || '@' || l_returnflag AS l2 FROM lineitem",
}
_LEVELS = [f"'noun:' || {NOUN}", "'name:' || p_name", f"'group:' || {GROUP} || '@' || p_name", f"'brand:' || p_brand || '@' || {GROUP} || '@' || p_name", "'part:' || p_partkey"]


def _parts_levels(k: int) -> str:
    cols = [_LEVELS[0], *_LEVELS[1 : max(1, min(k, 6) - 2)], _LEVELS[4]]
    if k >= 7:
        cols.insert(0, f"'class:' || CASE WHEN {NOUN} < 'h' THEN 'a-g' ELSE 'h-z' END")
    return f"SELECT l_orderkey AS tid, {', '.join(f'{c} AS l{i + 1}' for i, c in enumerate(cols))} FROM {LINES}"


ROWS |= {f"parts_levels{k}": _parts_levels(k) for k in range(3, 8)}
DEPTH = {"events_userday": 2, "line_status": 2, "parts_levels3": 2, "parts_levels4": 3, "parts_levels5": 4, "parts_levels6": 5, "parts_levels7": 6}


def mining_sql(workload: str, minsup: str, what: str = "maximal", levels: int = 9) -> str:
    """what: maximal, all (frequent g-itemsets) or leaves (maximal sets of leaves, no taxonomy)."""
    share, k = Fraction(minsup), DEPTH.get(workload, 3)
    cols = [f"l{i}" for i in range(1, k + 1)]
    if what == "leaves":
        cols = cols[-1:]
    ups = " UNION ".join(f"SELECT {c} AS item, [{', '.join(cols[: i + 1])}] AS up FROM rows" for i, c in enumerate(cols))
    sql = f"""
WITH rows AS MATERIALIZED ({ROWS[workload]}),
ups AS MATERIALIZED (SELECT DISTINCT item, up FROM ({ups})),
ext AS MATERIALIZED (SELECT DISTINCT tid, item FROM (SELECT tid, unnest([{', '.join(cols)}]) AS item FROM rows)),
size AS MATERIALIZED (SELECT (count(DISTINCT tid) * {share.numerator} + {share.denominator - 1}) // {share.denominator} AS least FROM rows),
c1 AS MATERIALIZED (SELECT [item] AS s, count(*) AS c FROM ext GROUP BY item HAVING count(*) >= (SELECT least FROM size)),
occ AS MATERIALIZED (SELECT tid, item FROM ext WHERE [item] IN (SELECT s FROM c1)),
kin AS MATERIALIZED (
  SELECT item, list(DISTINCT other) AS kin FROM (
    SELECT item, unnest(up) AS other FROM ups UNION SELECT unnest(up) AS item, item AS other FROM ups) GROUP BY item),
o1 AS MATERIALIZED (SELECT tid, [item] AS s FROM occ)"""
    for i in range(2, levels + 1):
        sql += f""",
m{i} AS MATERIALIZED (
  SELECT o.tid, list_append(o.s, x.item) AS s FROM o{i - 1} o JOIN occ x ON o.tid = x.tid AND x.item > o.s[-1] JOIN kin USING (item) WHERE NOT list_has_any(kin.kin, o.s)),
c{i} AS MATERIALIZED (SELECT s, count(*) AS c FROM m{i} GROUP BY s HAVING count(*) >= (SELECT least FROM size)),
o{i} AS MATERIALIZED (SELECT m.tid, m.s FROM m{i} m JOIN c{i} USING (s))"""
    every = " UNION ALL ".join(f"SELECT s, c FROM c{i}" for i in range(1, levels + 1))
    sql += f""",
found AS MATERIALIZED ({every}),
wide AS MATERIALIZED (
  SELECT s, any_value(c) AS c, list_distinct(flatten(list(up))) AS up FROM (SELECT s, c, unnest(s) AS item FROM found) JOIN ups USING (item) GROUP BY s)
SELECT array_to_string(list_sort(s), '|') AS itemset, CAST(len(s) AS INTEGER) AS size, CAST(c AS BIGINT) AS support_count FROM wide w"""
    if what != "all":
        sql += " WHERE NOT EXISTS (SELECT 1 FROM wide o WHERE len(o.up) > len(w.up) AND list_has_all(o.up, w.s))"
    return sql


def rules_sql(workload: str, minsup: str, min_confidence: str) -> str:
    """Rules between parts of frequent g-itemsets of at least that confidence."""
    share = Fraction(min_confidence)
    return f"""
WITH every AS MATERIALIZED (SELECT string_split(itemset, '|') AS s, support_count AS c FROM ({mining_sql(workload, minsup, "all")}))
SELECT array_to_string(x.s, '|') AS antecedent, array_to_string(list_filter(w.s, lambda i: NOT list_contains(x.s, i)), '|') AS consequent, w.c AS support_count, x.c AS antecedent_count
FROM every w JOIN every x ON len(x.s) < len(w.s) AND list_has_all(w.s, x.s) AND w.c * {share.denominator} >= x.c * {share.numerator}"""
