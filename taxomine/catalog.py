"""Registered queries of the engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from taxomine import oracle
from taxomine.operators import experiments, relational
from taxomine.operators import leaf_miner as lm
from taxomine.operators.descent import mine_by_descent
from taxomine.operators.expand import with_support
from taxomine.operators.levelwise import mine_levelwise
from taxomine.operators.partition_miner import Result, mine_maximal
from taxomine.operators.rules import rules_df
from taxomine.operators.support import ENGINES, SupportEngine
from taxomine.sources.baskets import Baskets, contract, min_count
from taxomine.streaming import queries as streams
from taxomine.workloads import WORKLOADS

Query = Callable[[SparkSession, str], DataFrame]
#: Workload and the minimum supports at which its answer says something (FIXTURES.md).
MAXIMAL = {
    "parts_noun": "0.05", "parts_type": "0.02", "supp_geo": "0.05", "events_userday": "0.02", "calendar": "0.3", "hosts": "0.1", "dims": "0.3", "words": "0.9",
    "line_status": "0.1", "parts_levels3": "0.05", "parts_levels4": "0.05", "parts_levels5": "0.05", "parts_levels6": "0.05", "parts_levels7": "0.05",
}
LOWER = {"parts_noun": ("0.02", "0.01"), "supp_geo": ("0.1",), "events_userday": ("0.05",), "calendar": ("0.4",)}
ALL_FREQUENT = {"supp_geo": "0.1", "events_userday": "0.05", "calendar": "0.4"}
NUMS, SIGMAS = (1, 5, 10, 20, 50, 100), (-1.0, -0.8, -0.5, 0.0, 0.5, 0.8, 1.0)


def _mined(workload: str, run: Callable[[Baskets], Result]) -> Query:
    return lambda spark, sf: run(WORKLOADS[workload](spark, sf).baskets()).to_df(spark)


def _basic(b: Baskets, minsup: str, **options) -> Result:
    """Level-wise on baskets without infrequent items (they can be in no answer)."""
    return mine_levelwise(contract(b, min_count(minsup, b.n))[0], minsup, **options)


def _expanded(b: Baskets, minsup: str) -> Result:
    short, counts = contract(b, min_count(minsup, b.n))
    return with_support(mine_maximal(short, minsup, contracted=False, lean=True), SupportEngine(short, counts=counts))


def _words_whole(spark: SparkSession, sf: str) -> DataFrame:
    """Documents have more words than a driver can hold, so rare ones drop out before the tree is built."""
    often, tids = WORKLOADS["words_whole"](spark, sf).frequent("0.9")
    return mine_maximal(often.baskets(allow_internal=True, include_empty=tids), "0.9").to_df(spark)


def _leaf(spark: SparkSession, sf: str, how: str) -> DataFrame:
    b = WORKLOADS["dims"](spark, sf).baskets()
    least = min_count("0.05", b.n)
    fixed, tail = (), tuple(b.taxonomy.leaves)
    if how == "grouped":
        rows = lm.mine_grouped(b, lm.tasks_by_leaf(b, tail), least).collect()
        found = lm.maximal_only({tuple(r["items"]): r["support_count"] for r in rows})
    else:
        run = {"search": lm.mine, "levelwise": lm.mine_levelwise_leaves, "fpgrowth": lm.mine_fpgrowth}[how]
        found = run(b, fixed, tail, least)
    return Result("leaf", b.taxonomy, found, b.n).to_df(spark)


def _with_sql() -> dict[str, tuple[Query, str]]:
    sql, out = oracle.mining_sql, {}
    for w, m in MAXIMAL.items():
        out[f"max_{w}"] = (_mined(w, lambda b, m=m: mine_maximal(b, m)), sql(w, m))
    # Its SQL would be too slow; tests compare it with brute force.
    out["max_words_whole"] = (_words_whole, None)
    for w, ms in LOWER.items():
        for m in ms:
            out[f"max_{w}_{m[2:]}"] = (_mined(w, lambda b, m=m: mine_maximal(b, m)), sql(w, m))
    for w, m in ALL_FREQUENT.items():
        every = sql(w, m, "all")
        out[f"levelwise_{w}"] = (_mined(w, lambda b, m=m: _basic(b, m)), every)
        out[f"cumulate_{w}"] = (_mined(w, lambda b, m=m: _basic(b, m, prune_related=True, trim_ancestors=True)), every)
        out[f"estmerge_{w}"] = (_mined(w, lambda b, m=m: _basic(b, m, prune_related=True, estimate_fraction=0.3, seed=1)), every)
        out[f"expand_{w}"] = (_mined(w, lambda b, m=m: _expanded(b, m)), every)
        out[f"rules_{w}"] = (lambda spark, sf, w=w, m=m: rules_df(spark, _expanded(WORKLOADS[w](spark, sf).baskets(), m), "0.6"), oracle.rules_sql(w, m, "0.6"))
    out["lattice_lines"] = (_mined("line_status", lambda b: mine_by_descent(b, "0.1")), sql("line_status", "0.1"))
    out["lattice_lines_repeats"] = (_mined("line_status", lambda b: mine_by_descent(b, "0.1", dedupe=False)), sql("line_status", "0.1"))
    small = sql("events_userday", "0.05")
    for name, prune in {"1_widest": ("children", "leaves"), "2_children": ("widest", "leaves"), "3_leaves": ("widest", "children")}.items():
        for w, m, plain in (("line_status", "0.1", True), ("supp_geo", "0.1", False)):
            out[f"ablate_prune{name}_{w}"] = (_mined(w, lambda b, m=m, p=prune, plain=plain: mine_maximal(b, m, prune=p, contracted=not plain, lean=not plain)), sql(w, m))
    for n in NUMS:
        out[f"batch_num_{n}"] = (_mined("calendar", lambda b, n=n: mine_maximal(b, "0.4", num=n)), sql("calendar", "0.4"))
    for s in SIGMAS:
        name = str(s).replace("-", "m").replace(".", "_")
        out[f"batch_sigma_{name}"] = (_mined("calendar", lambda b, s=s: mine_maximal(b, "0.4", num=20, sigma=s, seed=3)), sql("calendar", "0.4"))
    out["batch_supp_geo"] = (_mined("supp_geo", lambda b: mine_maximal(b, "0.1", num=100)), sql("supp_geo", "0.1"))
    for e in ENGINES:
        out[f"engine_{e}"] = (_mined("events_userday", lambda b, e=e: mine_maximal(b, "0.05", engine=e)), small)
    for how in ("search", "levelwise", "fpgrowth", "grouped"):
        out[f"leaf_{how}"] = (lambda spark, sf, how=how: _leaf(spark, sf, how), sql("dims", "0.05", "leaves"))
    return out | relational.QUERIES


def queries() -> dict[str, Query]:
    return {k: q for k, (q, _) in _with_sql().items()} | experiments.QUERIES | streams.QUERIES


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in _with_sql().items() if s} | streams.SQL | experiments.SQL
