"""The mixed-order batcher: which itemsets to count in the next pass.

It walks a speculative copy of the tree. A level is drawn among the levels that still have an unexpanded child, by
weights that lean to the depth (sigma < 0) or the breadth (sigma > 0), and the leftmost open node of that level gets
its next child, whose unknown counts join the batch. After the pass the real tree is replayed with the counts, so
the answer never depends on num, sigma or seed.
"""

from __future__ import annotations

import heapq
import random
from collections.abc import Iterator

from taxomine.operators.search import LeafGroup, Search, Slot

Items = tuple[int, ...]


def level_probabilities(levels: int, sigma: float) -> list[float]:
    """Chance of each live level, shallowest first. 0 to the power 0 is 1, so sigma = 1 takes the first, -1 the last."""
    if not -1 <= sigma <= 1:
        raise ValueError("sigma lies in [-1, 1]")
    weight = [(1 - sigma) ** i if sigma >= 0 else (1 + sigma) ** (levels - 1 - i) for i in range(levels)]
    total = sum(weight)
    return [w / total for w in weight]


def _below(slot: Slot, nodes: list) -> Iterator[Slot]:
    """Speculative children, made one by one."""
    for i, node in enumerate(nodes):
        yield Slot(node, slot.depth + 1, path=(*slot.path, i))


class MixedFrontier:
    """Batches of at most ``num`` unknown itemsets."""

    def __init__(self, num: int, sigma: float = -1.0, seed: int = 0):
        if num < 1:
            raise ValueError("num must be positive")
        self.num, self.sigma, self.random = num, sigma, random.Random(seed)

    def __call__(self, search: Search) -> list[Items]:
        rules, memo = search.rules, search.memo
        batch: dict[Items, None] = {}
        # Open nodes by depth: (path, node, its unexpanded children). Real waiting nodes hang unexpanded below their parents.
        live: dict[int, list] = {}
        parents: dict[tuple, list[Slot]] = {}
        for slot in search.waiting:
            parents.setdefault(slot.path[:-1] if slot.path else (), []).append(slot)
        for path, kids in parents.items():
            depth = kids[0].depth - 1
            heapq.heappush(live.setdefault(depth, []), (path, id(kids), iter(kids)))

        def meet(slot: Slot) -> bool:
            """Add a child's unknown counts; False when the batch is full."""
            for s in rules.asks(slot.node, memo):
                if s not in batch:
                    if len(batch) >= self.num:
                        return False
                    batch[s] = None
            return len(batch) < self.num

        while live:
            depths = sorted(live)
            pick = self.random.choices(depths, level_probabilities(len(depths), self.sigma))[0] if len(depths) > 1 else depths[0]
            path, _, kids = live[pick][0]
            child = next(kids, None)
            if child is None:
                heapq.heappop(live[pick])
                if not live[pick]:
                    del live[pick]
                continue
            if not meet(child):
                break
            if isinstance(child.node, LeafGroup) and next(iter(rules.asks(child.node, memo)), None) is not None:
                continue  # the leaf miner goes on from counts, not from guesses
            _, grown = rules.expand(child.node, memo, guess=True)
            if grown:
                heapq.heappush(live.setdefault(child.depth, []), (child.path, id(child), _below(child, grown)))
        return list(batch)


def one_at_a_time(search: Search) -> list[Items]:
    """num = 1: only what the leftmost waiting node needs next, so no count is wasted."""
    return search.next_asks(1)


def everything(search: Search) -> list[Items]:
    """All counts of proved nodes, without speculation below them: few are wasted, and passes follow the depth."""
    return search.next_asks()
