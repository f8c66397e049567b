"""Which support engine suits a batch."""

from __future__ import annotations

from taxomine.sources.baskets import Baskets

#: Aggregate columns and members that one generated plan takes well.
FEW_SETS, FEW_MEMBERS = 24, 96
#: Baskets and passes from which a vertical layout is worth building.
MANY_BASKETS, MANY_PASSES = 50_000_000, 5


def choose_engine(sets: list[tuple[int, ...]], baskets: Baskets, passes: int = 1) -> str:
    """exprs for a few short sets (all inside generated code, no Python), bitmap where many passes read few items of very
    many baskets, arrow otherwise. passes: how many passes there have been, this one included.
    """
    if len(sets) <= FEW_SETS and sum(map(len, sets)) <= FEW_MEMBERS:
        return "exprs"
    if baskets.n >= MANY_BASKETS and passes >= MANY_PASSES:
        return "bitmap"
    return "arrow"
