"""The search behind the partition miner: a tree of class nodes and leaf groups that asks for counts.

A node says what it needs to know; with those counts it closes, maybe with a candidate, or gets children. The tree
never touches data, so any order of asking gives the same tree, and candidates are read off it depth first.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

from taxomine.operators import class_tree as ct
from taxomine.taxonomy import Taxonomy

Items = tuple[int, ...]
Memo = dict[Items, int]


@dataclass(frozen=True)
class LeafGroup:
    """Maximal sets among head and subsets of tail (leaves only): one group of the plugged-in leaf miner."""

    head: Items
    tail: Items
    checked: bool  # head is known to be frequent


@dataclass
class Slot:
    """A node in the tree with its state."""

    node: ct.ClassNode | LeafGroup
    depth: int
    kids: list[Slot] | None = None
    candidate: Items | None = None
    path: tuple[int, ...] = ()
    need: Items | None = None  # the first count it lacks

    @property
    def closed(self) -> bool:
        return self.kids is not None


@dataclass
class Rules:
    """What the search does at a node; prunings can be switched off one by one without changing the answer.

    lean adds two tests that only save work: a node whose least set (fixed and pivot) is infrequent closes, and optional
    items that are infrequent with the fixed part are dropped. Counters of a lean search are not those of the plain one.
    """

    taxonomy: Taxonomy
    least: int
    prune: tuple[str, ...] = ("widest", "children", "leaves")
    order: str = "support"
    lookahead: bool = True
    guard: int = 2_000_000
    lean: bool = False
    created: int = field(default=1)

    def frequent(self, memo: Memo, items: Items) -> bool:
        return memo[items] >= self.least

    # ---- what a node asks

    def asks(self, node: ct.ClassNode | LeafGroup, memo: Memo) -> Iterator[Items]:
        """Itemsets the node must know next (the ones already counted are left out)."""
        if isinstance(node, LeafGroup):
            want = [] if node.checked or not node.head else [node.head]
            if want and want[0] in memo and memo[want[0]] < self.least:
                return
            if self.lookahead and node.tail:
                want.append(tuple(sorted((*node.head, *node.tail))))
            yield from (w for w in want if w not in memo)
            if self.lookahead and node.tail and memo.get(want[-1], 0) >= self.least:
                return
            yield from (w for i in node.tail if (w := tuple(sorted((*node.head, i)))) not in memo)
            return
        if self.lean:
            node, lacking = self.trimmed(node, memo)
            if node is None:
                return
            yield from lacking
            if lacking:
                return
        widest = node.widest(self.taxonomy)
        if self._needs_widest(node):
            if widest not in memo:
                yield widest
            elif memo[widest] >= self.least:
                return
        if node.pivot is not None and "children" in self.prune:
            for k in self.taxonomy.children[node.pivot]:
                if (w := tuple(sorted((*node.fixed, k)))) not in memo:
                    yield w

    def trimmed(self, node: ct.ClassNode, memo: Memo) -> tuple[ct.ClassNode | None, list[Items]]:
        """(node without hopeless optional items, counts that this lacks); no node if its least set is infrequent."""
        base = tuple(sorted((*node.fixed, *(() if node.pivot is None else (node.pivot,)))))
        lacking = [base] if base and base not in memo else []
        if base and not lacking and memo[base] < self.least:
            return None, []
        if node.pivot is not None or not node.optional:
            return node, lacking
        ones = {x: tuple(sorted((*node.fixed, x))) for x in node.optional}
        lacking += [s for s in ones.values() if s not in memo]
        return ct.ClassNode(node.fixed, None, tuple(x for x in node.optional if memo.get(ones[x], self.least) >= self.least)), lacking

    def _needs_widest(self, node: ct.ClassNode) -> bool:
        """Without the first pruning only finished sets are tested."""
        return "widest" in self.prune or (node.pivot is None and not node.optional)

    # ---- what becomes of it

    def expand(self, node: ct.ClassNode | LeafGroup, memo: Memo, guess: bool = False) -> tuple[Items | None, list] | None:
        """(candidate, children), or None while counts lack. guess: unknown wide sets count as infrequent, unknown
        children as frequent.
        """
        has = lambda s: memo[s] >= self.least if s in memo else None
        if isinstance(node, LeafGroup):
            return self._expand_leaf(node, memo, guess)
        if self.lean:
            node, lacking = self.trimmed(node, memo)
            if node is None:
                return None, []
            if lacking and not guess:
                return None
        if self._needs_widest(node):
            known = has(node.widest(self.taxonomy))
            if known is None and not guess:
                return None
            if known:
                return node.widest(self.taxonomy), []
            if node.pivot is None and not node.optional:
                return None, []
        if node.pivot is not None:
            kids = self.taxonomy.children[node.pivot]
            if "children" in self.prune:
                states = [has(tuple(sorted((*node.fixed, k)))) for k in kids]
                if None in states and not guess:
                    return None
                kids = [k for k, s in zip(kids, states, strict=True) if s is not False]
            return None, ct.split_pivot(self.taxonomy, node, kids)
        if ct.all_leaves(self.taxonomy, node.optional):
            if "leaves" in self.prune:
                return None, [LeafGroup(node.fixed, tuple(sorted(node.optional)), self.lean)]
            return None, ct.enumerate_subsets(node)
        return None, ct.split_optional(self.taxonomy, node)

    def _expand_leaf(self, node: LeafGroup, memo: Memo, guess: bool) -> tuple[Items | None, list] | None:
        if not node.checked and node.head:
            if node.head not in memo and not guess:
                return None
            if node.head in memo and memo[node.head] < self.least:
                return None, []
        if not node.tail:
            return node.head or None, []
        whole = tuple(sorted((*node.head, *node.tail)))
        if self.lookahead:
            if whole not in memo and not guess:
                return None
            if memo.get(whole, 0) >= self.least:
                return whole, []
        ones = {i: tuple(sorted((*node.head, i))) for i in node.tail}
        if not guess and any(s not in memo for s in ones.values()):
            return None
        kept = [i for i, s in ones.items() if memo.get(s, self.least) >= self.least]
        if not kept:
            return node.head or None, []
        if self.order == "support":
            kept.sort(key=lambda i: (memo.get(ones[i], self.least), i))
        return None, [LeafGroup(ones[i], tuple(kept[k + 1 :]), True) for k, i in enumerate(kept)]


class SearchTooLarge(RuntimeError):
    """More nodes than the guard allows."""


class Search:
    """The real tree: only what counts have proved."""

    def __init__(self, rules: Rules):
        self.rules, self.memo = rules, {}
        self.root = Slot(ct.root(rules.taxonomy), 0)
        self.waiting: list[Slot] = [self.root]

    def advance(self) -> None:
        """Expand every waiting node whose counts are there, and their children in turn."""
        left, todo = [], self.waiting[::-1]
        while todo:
            slot = todo.pop()
            if slot.need is not None and slot.need not in self.memo:
                left.append(slot)
                continue
            done = self.rules.expand(slot.node, self.memo)
            if done is None:
                slot.need = next(iter(self.rules.asks(slot.node, self.memo)))
                left.append(slot)
                continue
            slot.candidate, kids = done
            slot.kids = [Slot(k, slot.depth + 1, path=(*slot.path, i)) for i, k in enumerate(kids)]
            self.rules.created += len(kids)
            if self.rules.created > self.rules.guard:
                raise SearchTooLarge(f"more than {self.rules.guard} nodes")
            todo += slot.kids[::-1]
        self.waiting = left

    def next_asks(self, most: int | None = None) -> list[Items]:
        """Counts for the leftmost waiting nodes (all of them: most None), in depth-first order."""
        out: dict[Items, None] = {}
        for slot in self.waiting:
            for s in self.rules.asks(slot.node, self.memo):
                out[s] = None
                if most and len(out) >= most:
                    return list(out)
        return list(out)

    def run(self, count: Callable[[list[Items]], Memo], batch: Callable[[Search], list[Items]]) -> None:
        """Ask, count and advance until nothing waits."""
        self.advance()
        while self.waiting:
            asks = batch(self)
            if not asks:
                raise AssertionError("a waiting node asks for nothing")
            self.memo |= count(asks)
            self.advance()

    def candidates(self) -> Iterator[Items]:
        """Candidates in depth-first order, so supersets come before their subsets."""
        stack = [self.root]
        while stack:
            slot = stack.pop()
            if slot.candidate is not None:
                yield slot.candidate
            stack += (slot.kids or [])[::-1]
