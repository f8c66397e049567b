"""The taxonomy: one rooted tree of g-items with dense pre-order ids.

The tree is small beside the data: it is built on the driver from different edges or paths (their
number is checked against MAX_NODES) and goes back to Spark as a small table or a broadcast map.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MAX_NODES = 2_000_000
ROOT = "*"


class TaxonomyError(ValueError):
    """Edges that are no tree; ``nodes`` lists the offenders."""

    def __init__(self, message: str, nodes: Iterable[str]):
        self.nodes = sorted(map(str, nodes))
        super().__init__(f"{message}: {', '.join(self.nodes[:20])}")


class Taxonomy:
    """labels, parent, depth, tin and tout by id; an id is the node's pre-order position, so tin is the id itself.

    Siblings stand in the order of their edges. Node j lies in the subtree of i exactly if i <= j < tout[i].
    """

    def __init__(self, parent_of: dict[str, str | None], virtual_root: str | None = None):
        kids: dict[str, list[str]] = {}
        roots = []
        for node, up in parent_of.items():
            if up is None:
                roots.append(node)
            else:
                kids.setdefault(up, []).append(node)
        if unknown := set(kids) - set(parent_of):
            raise TaxonomyError("parents that are no nodes", unknown)
        if len(roots) != 1:
            raise TaxonomyError("a taxonomy has one root, found", roots)
        self.labels: list[str] = []
        self.parent: list[int] = []
        self.depth: list[int] = []
        stack = [(roots[0], -1, 0)]
        while stack:
            label, up, depth = stack.pop()
            me = len(self.labels)
            self.labels.append(label)
            self.parent.append(up)
            self.depth.append(depth)
            stack += [(k, me, depth + 1) for k in reversed(kids.get(label, ()))]
        if len(self.labels) != len(parent_of):
            raise TaxonomyError("nodes on a cycle", set(parent_of) - set(self.labels))
        n = len(self.labels)
        self.tout = [i + 1 for i in range(n)]
        self.children: list[list[int]] = [[] for _ in range(n)]
        for i in range(n - 1, 0, -1):
            up = self.parent[i]
            self.tout[up] = max(self.tout[up], self.tout[i])
            self.children[up].append(i)
        for c in self.children:
            c.reverse()
        self.leaves = [i for i in range(n) if not self.children[i]]
        self._leaf_rank = {i: r for r, i in enumerate(self.leaves)}
        self._first_leaf = [0] * (n + 1)
        for i in range(n):
            self._first_leaf[i + 1] = self._first_leaf[i] + (not self.children[i])
        self.id_of = {label: i for i, label in enumerate(self.labels)}
        self.is_virtual = virtual_root is not None

    def __len__(self) -> int:
        return len(self.labels)

    def is_leaf(self, i: int) -> bool:
        return not self.children[i]

    def below(self, i: int, j: int) -> bool:
        """j is i or lies below it."""
        return i <= j < self.tout[i]

    def leaves_under(self, i: int) -> list[int]:
        return self.leaves[self._first_leaf[i] : self._first_leaf[self.tout[i]]]

    def ancestors(self, i: int) -> list[int]:
        """i and all above it, lowest first."""
        out = []
        while i >= 0:
            out.append(i)
            i = self.parent[i]
        return out

    def restricted(self, keep: set[int]) -> tuple[Taxonomy, dict[int, int]]:
        """The tree of kept nodes (with every kept node its ancestors are kept), and old id -> new id."""
        t = Taxonomy({self.labels[i]: None if self.parent[i] < 0 else self.labels[self.parent[i]] for i in sorted(keep)}, ROOT if self.is_virtual else None)
        return t, {i: t.id_of[self.labels[i]] for i in keep}

    # ---- building

    @classmethod
    def from_edges(cls, edges: DataFrame | Iterable[tuple[str, str | None]], node: str = "node", parent: str = "parent", root: str | None = ROOT) -> Taxonomy:
        """From (node, parent) rows. Several roots get a virtual root named ``root`` (None: that is an error).

        A node with two parents and edges that form a cycle are errors that list the nodes.
        """
        if isinstance(edges, DataFrame):
            rows = edges.select(F.col(node).cast("string"), F.col(parent).cast("string")).where(F.col(node).isNotNull()).distinct().limit(MAX_NODES + 1).collect()
            if len(rows) > MAX_NODES:
                raise TaxonomyError("too many edges", [len(rows)])
            edges = sorted((tuple(r) for r in rows), key=lambda r: r[0])
        up: dict[str, str | None] = {}
        twice = set()
        for n, p in edges:
            if n in up and up[n] != p and up[n] is not None and p is not None:
                twice.add(n)
            if n not in up or p is not None:
                up[n] = p
        if twice:
            raise TaxonomyError("nodes with several parents", twice)
        for p in [p for p in up.values() if p is not None]:
            up.setdefault(p, None)
        roots = [n for n, p in up.items() if p is None]
        virtual = None
        if len(roots) > 1 and root is not None:
            virtual = root
            up = {n: (root if p is None else p) for n, p in up.items()} | {root: None}
        return cls(up, virtual)

    @classmethod
    def from_levels(cls, rows: DataFrame, cols: list[str], root: str = ROOT) -> Taxonomy:
        """From columns of labels, top level first, under a virtual root. Null levels are skipped."""
        paths = rows.select(F.array_compact(F.array(*[F.col(c).cast("string") for c in cols])).alias("path")).distinct()
        return cls.from_paths(paths, "path", root=root)

    @classmethod
    def from_paths(cls, rows: DataFrame, col: str, sep: str | None = None, root: str = ROOT) -> Taxonomy:
        """From a column of label arrays, or of strings to be split at ``sep``, under a virtual root."""
        path = F.split(F.col(col), sep) if sep else F.col(col)
        edges = rows.select(path.alias("p")).select(F.explode(F.arrays_zip(F.col("p").alias("node"), F.concat(F.array(F.lit(None).cast("string")), F.slice("p", 1, F.greatest(F.size("p") - 1, F.lit(0)))).alias("up"))).alias("e"))
        found = edges.select(F.col("e.node").alias("node"), F.coalesce(F.col("e.up"), F.lit(root)).alias("parent")).where("node is not null").distinct()
        tree = cls.from_edges([*sorted((r["node"], r["parent"]) for r in found.limit(MAX_NODES + 1).collect()), (root, None)], root=None)
        tree.is_virtual = True
        return tree

    # ---- tables

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(i, None if self.parent[i] < 0 else self.parent[i], self.labels[i], self.depth[i], i, self.tout[i], self.is_leaf(i)) for i in range(len(self))]
        return spark.createDataFrame(rows, "node int, parent int, label string, depth int, tin int, tout int, is_leaf boolean")

    def closure_df(self, spark: SparkSession) -> DataFrame:
        """(item, ancestor, distance), distance 0 for the node itself."""
        rows = [(i, a, d) for i in range(len(self)) for d, a in enumerate(self.ancestors(i))]
        return spark.createDataFrame(rows, "item int, ancestor int, distance int")

    def text(self, items: Iterable[int]) -> str:
        return "|".join(sorted(self.labels[i] for i in items))
