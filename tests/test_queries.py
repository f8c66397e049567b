"""Queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest

from taxomine import catalog

SF = "/root/testdata/sf0.001"
SOME = ["max_parts_noun", "max_supp_geo", "max_calendar", "levelwise_calendar", "cumulate_calendar", "estmerge_calendar", "expand_calendar", "rules_calendar", "lattice_lines", "ablate_prune2_children_line_status", "batch_num_20", "class_tree_nodes", "basket_sizes", "udtf_children", "sample_support", "set_except", "leaf_grouped", "engine_bitmap", "stream_tumbling", "stream_late", "stream_support", "stream_user_items", "anti_dominated", "closure_recursive", "interval_ancestor_join",
        "alg_compact", "alg_union", "alg_meet", "alg_subset", "pred_belongs", "pair_theta", "level_cube", "child_rank", "udaf_bitand", "vertical_bits", "asof_taxonomy", "stream_session", "stream_remine", "sql_entry", "level_prob_table", "methods_agree"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{SF}/{f}'")
    return con


@pytest.mark.parametrize("name", SOME)
def test_query(spark, duck, name):
    got, want = catalog.queries()[name](spark, SF), duck.execute(catalog.oracle_sql()[name])
    cols = [d[0] for d in want.description]
    assert sorted(cols) == sorted(got.columns)
    key = lambda rows: sorted(rows, key=repr)
    assert key([tuple(r) for r in got.select(cols).collect()]) == key(want.fetchall())


def test_every_query_has_a_name_once():
    q, s = catalog.queries(), catalog.oracle_sql()
    assert set(s) <= set(q) and len(q) > 80


def test_words_are_mined_whole(spark):
    import itertools
    import re

    docs = [r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").where("lang = 'en'").collect()]
    found = [set(re.findall("[a-z]{3,}", (x or "").lower())) for x in docs]
    baskets = [{g for w in b for g in (f"first:{w[0]}", f"two:{w[:2]}", f"word:{w}")} for b in found if b]
    least = -(-len(baskets) * 9 // 10)
    count = lambda s: sum(s <= b for b in baskets)
    up = lambda g: {f"first:{g.split(':')[1][0]}", *([f"two:{g.split(':')[1][:2]}"] if g[0] != "f" else []), g}
    items = sorted(g for g in set().union(*baskets) if count({g}) >= least)
    level, every = {frozenset(up(g)) for g in items}, set()
    while level:
        every |= level
        level = {j for s, g in itertools.product(level, items) if g not in s and (j := s | up(g)) not in every and count(j) >= least}
    top = [s for s in every if not any(s < t for t in every)]
    want = {("|".join(sorted(g for g in s if not any(g != h and g in up(h) for h in s))), count(s)) for s in top}
    got = catalog.queries()["max_words_whole"](spark, SF).collect()
    assert {("|".join(sorted(r["itemset"].split("|"))), r["support_count"]) for r in got} == want and len(got) == len(want)
    assert sum(g[0] == "f" for g in items) > 3


def test_rare_words_stay_off_the_driver(spark, tmp_path, monkeypatch):
    """More different words than a tree may have nodes here; the answer is that of the few frequent ones."""
    from taxomine import taxonomy

    rows = [(i, f"common {'often' if i else ''} " + " ".join("rare" + "".join(chr(97 + int(d)) for d in str(100 * i + k)) for k in range(30)), "en") for i in range(20)]
    spark.createDataFrame([*rows, (20, "1 2", "en"), (21, "autre mot", "fr")], "doc_id bigint, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(taxonomy, "MAX_NODES", 50)
    got = catalog.queries()["max_words_whole"](spark, str(tmp_path)).collect()
    assert {(r["itemset"], r["support_count"]) for r in got} == {("two:ra|word:common|word:often", 19)}


@pytest.mark.parametrize("name", ["alg_compact", "alg_subset", "alg_union", "alg_meet", "pred_belongs", "pair_theta"])
def test_algebra_follows_its_table(spark, tmp_path, name):
    """Two tables give two answers."""
    import datetime
    import random

    counts = []
    for years in (1, 3):
        r = random.Random(1)
        rows = [(i, r.randrange(30), datetime.date(1990 + i % years, r.randint(1, 12), 1), f"{r.randrange(2)}-P") for i in range(60)]
        sf = f"{tmp_path}/{years}"
        spark.createDataFrame(rows, "o_orderkey bigint, o_custkey bigint, o_orderdate date, o_orderpriority string").write.parquet(f"{sf}/orders.parquet")
        counts.append(sorted(map(tuple, catalog.queries()[name](spark, sf).collect())))
    assert counts[0] and counts[1] and counts[0] != counts[1]


def test_experiments_follow_their_table(spark, tmp_path):
    from taxomine.operators import experiments

    rows = [(k, flag, state) for k in range(3) for flag, state in (("N", "O"), ("R", "F"), ("A", "O"))]
    spark.createDataFrame(rows, "l_orderkey bigint, l_returnflag string, l_linestatus string").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert {r["levels"] for r in experiments.level_prob_table(spark, str(tmp_path)).collect()} == {3}
    nodes = experiments.class_tree_nodes(spark, str(tmp_path)).collect()
    assert "NO|R" in {r["widest"] for r in nodes} and not any("NF" in r["node"] for r in nodes)
