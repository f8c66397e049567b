"""The class tree: every g-itemset lies in exactly one leaf of it.

A node has three parts. ``fixed`` items appear literally in every set of its subtree; if there is a ``pivot`` (always an
inner g-item), something of its subtree appears; subtrees of ``optional`` items may contribute.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from itertools import combinations

from taxomine.taxonomy import Taxonomy

Items = tuple[int, ...]


@dataclass(frozen=True)
class ClassNode:
    fixed: Items
    pivot: int | None
    optional: Items

    def widest(self, t: Taxonomy) -> Items:
        """The smallest set that contains all sets of the subtree: fixed and every leaf that may come in."""
        out = set(self.fixed)
        for x in (() if self.pivot is None else (self.pivot,)) + self.optional:
            out.update(t.leaves_under(x))
        return tuple(sorted(out))

    def text(self, t: Taxonomy) -> str:
        part = lambda xs: "".join(t.labels[x] for x in xs) or "-"
        return f"{part(self.fixed)} / {'-' if self.pivot is None else t.labels[self.pivot]} / {part(self.optional)}"


def root(t: Taxonomy) -> ClassNode:
    return ClassNode((0,), None, ()) if t.is_leaf(0) else ClassNode((), 0, ())


def with_item(t: Taxonomy, node: ClassNode, item: int, optional: Items) -> ClassNode:
    """Something below ``item`` must appear; a leaf can only appear itself."""
    if t.is_leaf(item):
        return ClassNode(tuple(sorted((*node.fixed, item))), None, optional)
    return ClassNode(node.fixed, item, optional)


def split_pivot(t: Taxonomy, node: ClassNode, kids: Iterable[int]) -> list[ClassNode]:
    """One class for each child that comes first among the contributing ones, and last the pivot taken literally."""
    kids = list(kids)
    out = [with_item(t, node, k, (*kids[i + 1 :], *node.optional)) for i, k in enumerate(kids)]
    return [*out, ClassNode(tuple(sorted((*node.fixed, node.pivot))), None, node.optional)]


def split_optional(t: Taxonomy, node: ClassNode) -> list[ClassNode]:
    """With and without the first inner optional item (in pre-order)."""
    x = min(o for o in node.optional if not t.is_leaf(o))
    rest = tuple(o for o in node.optional if o != x)
    return [with_item(t, node, x, rest), ClassNode(node.fixed, None, rest)]


def all_leaves(t: Taxonomy, items: Items) -> bool:
    return all(t.is_leaf(x) for x in items)


def enumerate_subsets(node: ClassNode) -> list[ClassNode]:
    """Every subset of optional leaves added to fixed, larger ones first."""
    picks = [c for k in range(len(node.optional), -1, -1) for c in combinations(node.optional, k)]
    return [ClassNode(tuple(sorted((*node.fixed, *c))), None, ()) for c in picks]


def children(t: Taxonomy, node: ClassNode) -> list[ClassNode]:
    """Children without any pruning."""
    if node.pivot is not None:
        return split_pivot(t, node, t.children[node.pivot])
    if not node.optional:
        return []
    return enumerate_subsets(node) if all_leaves(t, node.optional) else split_optional(t, node)


def enumerate_all(t: Taxonomy) -> list[tuple[ClassNode, int]]:
    """(node, depth) of the whole tree in depth-first order; for small taxonomies."""
    out, stack = [], [(root(t), 0)]
    while stack:
        node, depth = stack.pop()
        out.append((node, depth))
        stack += [(k, depth + 1) for k in reversed(children(t, node))]
    return out
