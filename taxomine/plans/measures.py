"""Cost measures and the experiment sweeps that report them."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession

from taxomine.operators.partition_miner import Result, mine_maximal
from taxomine.sources.baskets import Baskets


def scan_speedup(unbatched: Result, batched: Result) -> float:
    """Passes with one count a pass over passes of the batched run."""
    return unbatched.metrics["scans"] / batched.metrics["scans"]


def previous_best(basic_seconds: float) -> float:
    """The line drawn beside the basic level-wise method: a fifth of its time."""
    return basic_seconds / 5


def speed_ratio(seconds: float, of: float) -> float:
    """How many times as long as another method."""
    return seconds / max(of, 1e-9)


def compression(n_frequent: int, n_maximal: int) -> float:
    """All frequent g-itemsets for each maximal one."""
    return n_frequent / n_maximal if n_maximal else 0.0


def estimate_error(estimates: dict, exact: dict) -> float:
    """Largest difference of estimated and exact counts."""
    return max((abs(estimates[s] - exact[s]) for s in estimates), default=0.0)


def same_answer(a: Result, b: Result) -> bool:
    return a.labelled() == b.labelled()


SWEPT = "num int, sigma double, seed int, scans bigint, supports_counted bigint, wasted bigint, needed bigint, speedup double, maximal bigint"


def sweep(spark: SparkSession, baskets: Baskets, minsup: float | str | int, runs: Iterable[tuple[int, float, int]], lean: bool) -> DataFrame:
    """One row for each (num, sigma, seed): passes, counts, wasted counts, speedup over num = 1, and the answer's size.

    Passes are counted, not timed, so small baskets are counted on the driver. lean: with the two saving tests, whose counters are smaller.
    num = 1 needs as many passes as counts that are not wasted, which a replay gives without running it.
    """
    rows = []
    for num, sigma, seed in runs:
        m = mine_maximal(baskets, minsup, num=num, sigma=sigma, seed=seed, contracted=False, lean=lean, replay=True, engine="local").metrics
        rows.append((num, sigma, seed, int(m["scans"]), int(m["supports_counted"]), int(m["wasted"]), int(m["needed"]), round(m["needed"] / m["scans"], 3), int(m["maximal"])))
    return spark.createDataFrame(rows, SWEPT)
