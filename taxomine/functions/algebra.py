"""Set algebra with respect to a taxonomy.

A g-itemset is a non-empty set without an ancestor pair. With up(S) = S and all ancestors, S and up(S)
determine each other, so containment, union and intersection are those of upward closures.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column
from pyspark.sql import functions as F

from taxomine.taxonomy import Taxonomy

Items = tuple[int, ...]


def belongs(t: Taxonomy, item: int, items: Iterable[int]) -> bool:
    """item equals a member or is an ancestor of one."""
    return any(t.below(item, x) for x in items)


def compact(t: Taxonomy, items: Iterable[int]) -> Items:
    """Members that are no ancestor of another member. Ids are pre-order, so an ancestor's next member shows it."""
    order = sorted(set(items))
    return tuple(x for k, x in enumerate(order) if k + 1 == len(order) or not t.below(x, order[k + 1]))


def is_antichain(t: Taxonomy, items: Iterable[int]) -> bool:
    order = sorted(items)
    return bool(order) and tuple(order) == compact(t, order)


def up(t: Taxonomy, items: Iterable[int]) -> Items:
    return tuple(sorted({a for x in items for a in t.ancestors(x)}))


def is_subset(t: Taxonomy, a: Iterable[int], b: Iterable[int], proper: bool = False) -> bool:
    a, b = tuple(a), tuple(b)
    return all(belongs(t, x, b) for x in a) and not (proper and set(a) == set(b))


def join_sets(t: Taxonomy, a: Iterable[int], b: Iterable[int]) -> Items:
    """Smallest common superset."""
    return compact(t, [*a, *b])


def meet_sets(t: Taxonomy, a: Iterable[int], b: Iterable[int]) -> Items:
    """Largest common subset."""
    return compact(t, set(up(t, a)) & set(up(t, b)))


# ---- columns: arrays of structs or ints, with the touts by id as a column


def col_belongs(item: Column, items: Column, tout: Column) -> Column:
    return F.exists(items, lambda x: (x >= item) & (x < F.get(tout, item)))


def col_subset(a: Column, b: Column, tout: Column) -> Column:
    return F.forall(a, lambda i: F.exists(b, lambda x: (x >= i) & (x < F.get(tout, i))))


def col_compact(items: Column, tout: Column) -> Column:
    distinct = F.array_sort(F.array_distinct(items))
    return F.filter(distinct, lambda x: ~F.exists(distinct, lambda y: (y > x) & (y < F.get(tout, x))))


def col_up(items: Column, ancestors: Column) -> Column:
    """ancestors: map id -> array of the node and all above it."""
    return F.array_sort(F.array_distinct(F.flatten(F.transform(items, lambda x: F.element_at(ancestors, x)))))


def col_join(a: Column, b: Column, tout: Column) -> Column:
    return col_compact(F.array_union(a, b), tout)


def col_meet(a: Column, b: Column, tout: Column, ancestors: Column) -> Column:
    return col_compact(F.array_intersect(col_up(a, ancestors), col_up(b, ancestors)), tout)


def tout_map(t: Taxonomy) -> Column:
    """tout by id as an array literal, for taxonomies of up to some thousands of nodes; a look into it takes no search."""
    return F.array(*[F.lit(x) for x in t.tout])


def ancestor_map(t: Taxonomy) -> Column:
    return F.map_from_arrays(F.array(*[F.lit(i) for i in range(len(t))]), F.array(*[F.array(*[F.lit(a) for a in t.ancestors(i)]) for i in range(len(t))]))
