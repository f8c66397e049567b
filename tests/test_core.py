"""Golden values, brute force and edge cases of the taxonomy engine."""

import dataclasses
import random
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from taxomine.functions import algebra as al
from taxomine.operators import brute, expand, support
from taxomine.operators import class_tree as ct
from taxomine.operators import leaf_miner as lm
from taxomine.operators.descent import children, lattice_size, mine_by_descent
from taxomine.operators.frontier import level_probabilities
from taxomine.operators.levelwise import mine_levelwise
from taxomine.operators.partition_miner import mine_maximal
from taxomine.operators.search import SearchTooLarge
from taxomine.operators.support import ENGINES, SupportEngine
from taxomine.plans import measures
from taxomine.plans.chooser import choose_engine
from taxomine.sources import generator as g
from taxomine.sources.baskets import contract, from_rows, min_count
from taxomine.taxonomy import Taxonomy, TaxonomyError

FIG1 = {"X": None, "Y": "X", "Z": "X", "W": "Y", "C": "Y", "A": "W", "B": "W", "D": "Z", "E": "Z", "F": "Z"}
FIG2 = {"Y": None, "W": "Y", "C": "Y", "A": "W", "B": "W"}
BASKETS = ["BCD", "ABC", "ABCDEF", "E", "CE"]


def ids(t, text):
    return tuple(sorted(t.id_of[x] for x in text))


@pytest.fixture(scope="module")
def fig1(spark):
    t = Taxonomy(FIG1)
    return from_rows(spark.createDataFrame([(i, c) for i, b in enumerate(BASKETS) for c in b], "tid int, item string"), t)


def test_algebra_golden():
    t = Taxonomy(FIG1)
    s = lambda x: ids(t, x)
    assert al.belongs(t, t.id_of["Z"], s("WCD"))
    assert al.is_subset(t, s("WC"), s("ACD")) and not al.is_subset(t, s("ACD"), s("WC"))
    assert al.join_sets(t, s("WC"), s("BD")) == s("BCD") and al.meet_sets(t, s("WC"), s("BD")) == s("W")
    assert al.is_antichain(t, s("ACZ")) and not al.is_antichain(t, s("ACDZ")) and not al.is_antichain(t, ())


def test_lattice_children_golden():
    t = Taxonomy(FIG2)
    assert ids(t, "BC") in children(t, ids(t, "ABC")) and ids(t, "WC") in children(t, ids(t, "BC")) and children(t, ids(t, "Y")) == []


def test_class_tree_holds_each_set_once():
    t = Taxonomy(FIG2)
    nodes = ct.enumerate_all(t)
    leaves = [n.widest(t) for n, _ in nodes if not ct.children(t, n)]
    assert len(nodes) == 15 and sorted(leaves) == sorted(brute.enumerate_antichains(t)) and len(set(leaves)) == 10
    for seed in range(5):
        t = random_tree(seed, 9)
        leaves = [n.widest(t) for n, _ in ct.enumerate_all(t) if not ct.children(t, n)]
        assert sorted(leaves) == sorted(brute.enumerate_antichains(t))
    t = Taxonomy(FIG2)
    subsets = ct.enumerate_subsets(ct.ClassNode(ids(t, "A"), None, ids(t, "BC")))
    assert [t.text(n.fixed) for n in subsets] == ["A|B|C", "A|B", "A|C", "A"] and all(n.pivot is None and not n.optional for n in subsets)


def test_level_probabilities_golden():
    s = 1 + 0.2 + 0.2**2 + 0.2**3
    assert level_probabilities(4, -1) == [0, 0, 0, 1] and level_probabilities(4, 1) == [1, 0, 0, 0] and level_probabilities(4, 0) == [0.25] * 4
    assert level_probabilities(4, -0.8) == pytest.approx([0.2**3 / s, 0.2**2 / s, 0.2 / s, 1 / s])
    assert level_probabilities(4, 0.8) == pytest.approx([1 / s, 0.2 / s, 0.2**2 / s, 0.2**3 / s]) and level_probabilities(1, 0.3) == [1]


def test_lattice_sizes():
    assert lattice_size(g.balanced_tree(15)) == (676, 2653) and lattice_size(g.balanced_tree(31)) == (458329, 3592163)


def test_worked_example(spark, fig1):
    want = {"B|C": 3, "C|Z": 3, "E": 3}
    r = mine_maximal(fig1, "0.6", contracted=False)
    assert r.labelled() == want and r.metrics["candidates"] == 9
    assert SupportEngine(fig1).count_one(ids(fig1.taxonomy, "WC")) == 3
    assert len(brute.enumerate_antichains(fig1.taxonomy)) == 99
    every = expand.with_support(mine_maximal(fig1, "0.6"), SupportEngine(contract(fig1, 3)[0])).labelled()
    assert len(every) == 11 and every == mine_levelwise(fig1, "0.6").labelled()


@pytest.mark.parametrize("options", [
    {}, {"prune": ()}, {"prune": ("widest",)}, {"prune": ("children", "leaves")}, {"num": 1}, {"num": 3, "sigma": 0.5, "seed": 4}, {"num": 7, "sigma": -0.8}, {"num": 100},
    {"contracted": False, "lean": True}, {"order": "id", "lookahead": False, "contracted": False},
])
def test_options_do_not_change_the_answer(fig1, options):
    assert mine_maximal(fig1, "0.6", **options).labelled() == {"B|C": 3, "C|Z": 3, "E": 3}


def test_engines_agree(fig1):
    sets = [s for s in brute.enumerate_antichains(fig1.taxonomy)]
    want = SupportEngine(fig1, "arrow").count_batch(sets)
    assert want == brute.supports(fig1.taxonomy, [set(ids(fig1.taxonomy, b)) for b in BASKETS], sets)
    for e in ENGINES[1:]:
        assert SupportEngine(fig1, e, shortcut=False).count_batch(sets) == want
    huge = dataclasses.replace(fig1, n=10**9)
    assert choose_engine(sets[:3], fig1) == "exprs" and choose_engine(sets * 9, fig1) == "arrow" == choose_engine(sets * 9, huge) and choose_engine(sets * 9, huge, passes=9) == "bitmap"
    assert SupportEngine(fig1).count_batch(sets) == want


def test_bitmap_engine_on_weighted_baskets(fig1, monkeypatch):
    short, counts = contract(fig1, 2)
    weighted = dataclasses.replace(short, df=short.df.withColumn("w", F.col("w") * (1 + F.size("ext") * 3)), n=10**6)
    sets = brute.enumerate_antichains(short.taxonomy)
    want = SupportEngine(weighted, "exprs", shortcut=False).count_batch(sets)
    monkeypatch.setattr(SupportEngine, "_arrow", None)
    engine = SupportEngine(weighted, "bitmap", shortcut=False)
    assert engine.count_batch(sets) == want and max(want.values()) > 30 and engine.used == {"bitmap": 1}


def test_large_batches_go_in_parts(fig1, monkeypatch):
    sets = brute.enumerate_antichains(fig1.taxonomy)
    want = SupportEngine(fig1, "arrow").count_batch(sets)
    monkeypatch.setattr(support, "SETS_AT_ONCE", 40)
    engine = SupportEngine(fig1, "arrow")
    assert engine.count_batch(sets) == want and engine.scans == -(-engine.sent // 40) > 1


@pytest.mark.parametrize("max_len", [1, 2, 3])
def test_estmerge_keeps_waiting_sets_of_the_last_length(spark, max_len):
    r = random.Random(max_len)
    t = Taxonomy({"R": None, **{f"i{k}": "R" for k in range(8)}})
    rows = [(i, f"i{x}") for i in range(60) for x in r.sample(range(8), r.randint(1, 5))]
    b = from_rows(spark.createDataFrame(rows, "tid int, item string"), t)
    want = mine_levelwise(b, 6, max_len=max_len).labelled()
    for fraction in (0.05, 0.2, 0.5):
        assert mine_levelwise(b, 6, prune_related=True, estimate_fraction=fraction, seed=1, max_len=max_len).labelled() == {s: c for s, c in want.items()}
    assert max(s.count("|") + 1 for s in want) == max_len


def random_tree(seed, n):
    r = random.Random(seed)
    return Taxonomy({f"n{i}": f"n{r.randrange(max(0, i - 4), i)}" if i else None for i in range(n)})


@pytest.mark.parametrize("seed", range(3))
def test_random_against_brute_force(spark, seed):
    r, t = random.Random(seed), random_tree(seed, 11)
    baskets = [set(r.sample(t.leaves, r.randint(1, len(t.leaves)))) for _ in range(30)]
    b = from_rows(spark.createDataFrame([(i, t.labels[x]) for i, s in enumerate(baskets) for x in s], "tid int, item string"), t)
    least = r.choice([6, 9, 12])
    want = {t.text(s): c for s, c in brute.maximal(t, baskets, least).items()}
    assert {t.text(s): c for s, c in brute.closed_route(t, baskets, least).items()} == want
    assert mine_maximal(b, least).labelled() == want
    assert mine_maximal(b, least, contracted=False, num=20, sigma=0.3).labelled() == want
    d = mine_by_descent(b, least, dedupe=False)
    assert d.labelled() == want and measures.same_answer(d, mine_maximal(b, least))
    every = mine_levelwise(b, least).labelled()
    assert every == mine_levelwise(b, least, prune_related=True, trim_ancestors=True).labelled() == mine_levelwise(b, least, prune_related=True, estimate_fraction=0.4, seed=seed).labelled()


def test_leaf_miners_agree(spark, fig1):
    t, tail = fig1.taxonomy, tuple(ids(fig1.taxonomy, "ABCDEF"))
    want = lm.mine(fig1, (), tail, 2)
    assert want == lm.mine_levelwise_leaves(fig1, (), tail, 2) == lm.mine_fpgrowth(fig1, (), tail, 2)
    tasks = spark.createDataFrame([(0, [], list(tail)), (1, list(ids(t, "Z")), list(ids(t, "ABC")))], "task int, fixed array<int>, tail array<int>")
    got = {(r["task"], tuple(r["items"])): r["support_count"] for r in lm.mine_grouped(fig1, tasks, 2).collect()}
    assert {s: c for (k, s), c in got.items() if k == 0} == want
    assert {s: c for (k, s), c in got.items() if k == 1} == lm.mine(fig1, ids(t, "Z"), ids(t, "ABC"), 2)
    assert lm.mine(fig1, ids(t, "F"), ids(t, "A"), 2) == {}


def test_batches_waste_little_and_speed_up(fig1):
    one = mine_maximal(fig1, "0.6", contracted=False, num=1, replay=True)
    assert one.metrics["wasted"] == 0 and one.metrics["scans"] == one.metrics["supports_counted"]
    ten = mine_maximal(fig1, "0.6", contracted=False, num=10, replay=True)
    assert 1 < measures.scan_speedup(one, ten) <= 10 and measures.previous_best(10.0) == 2.0 and measures.compression(11, 3) == pytest.approx(11 / 3)


def test_edges(spark):
    t = Taxonomy(FIG2)
    empty = from_rows(spark.createDataFrame([], "tid int, item string"), t)
    assert empty.n == 0 and mine_maximal(empty, 1).labelled() == {}
    rows = spark.createDataFrame([(1, "A"), (1, "A"), (1, None), (2, "A"), (2, "B"), (3, None)], "tid int, item string")
    b = from_rows(rows, t, include_empty=spark.createDataFrame([(i,) for i in range(4)], "tid int"))
    assert b.n == 4 and mine_maximal(b, "0.5").labelled() == {"A": 2}
    assert mine_maximal(b, "0.5", strict=True).labelled() == {}
    assert mine_maximal(b, 1).labelled() == {"A|B": 1}
    with pytest.raises(TaxonomyError):
        from_rows(spark.createDataFrame([(1, "W")], "tid int, item string"), t)
    assert mine_maximal(from_rows(spark.createDataFrame([(1, "W")], "tid int, item string"), t, allow_internal=True), 1).labelled() == {"W": 1}
    with pytest.raises(TaxonomyError):
        from_rows(spark.createDataFrame([(1, "?")], "tid int, item string"), t, on_unknown="error")
    assert min_count("0.5", 7) == 4 and min_count(Fraction(1, 3), 9) == 3 and min_count("0.5", 8, strict=True) == 5
    for bad in (0, -1, "0", "1.5"):
        with pytest.raises(ValueError):
            min_count(bad, 10)
    one = Taxonomy({"R": None})
    assert mine_maximal(from_rows(spark.createDataFrame([(1, "R")], "tid int, item string"), one), 1).labelled() == {"R": 1}
    chain = Taxonomy({"R": None, "S": "R", "T": "S"})
    assert mine_maximal(from_rows(spark.createDataFrame([(1, "T")], "tid int, item string"), chain), 1).labelled() == {"T": 1}


def test_bad_taxonomies():
    with pytest.raises(TaxonomyError):
        Taxonomy({"a": "b", "b": "a"})
    with pytest.raises(TaxonomyError):
        Taxonomy({"r": None, "a": "b", "b": "a"})
    with pytest.raises(TaxonomyError):
        Taxonomy.from_edges([("a", "x"), ("a", "y"), ("x", None), ("y", None)])
    forest = Taxonomy.from_edges([("a", "x"), ("b", "y")])
    assert forest.is_virtual and len(forest) == 5


def test_guards(fig1):
    with pytest.raises(SearchTooLarge):
        mine_by_descent(fig1, "0.6", max_nodes=5)


def test_generators_are_stable(spark):
    t = g.balanced_tree(15)
    a, b = g.uniform_baskets(spark, t, 50).repartition(3), g.uniform_baskets(spark, t, 50)
    assert sorted(a.collect()) == sorted(b.collect())
    sizes = {r["count"] for r in b.groupBy("tid").count().collect()}
    assert sizes <= {2, 3, 4, 5}
    p = g.pattern_baskets(spark, g.levelled_tree(60, 4), n=100, n_patterns=10)
    assert p.select("tid").distinct().count() > 60


def test_scan_reads_only_what_it_needs(spark):
    from taxomine.workloads import WORKLOADS

    plan = WORKLOADS["supp_geo"](spark, "/root/testdata/sf0.001").rows._jdf.queryExecution().executedPlan().toString()
    assert "l_extendedprice" not in plan and "s_acctbal" not in plan
