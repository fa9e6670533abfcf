"""Generalization hierarchies over public items, cuts through them, and their losses."""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Hierarchy:
    """A rooted tree. Leaves are item ids; inner nodes have ids above every item id.

    Unary chains are collapsed. Sizes are those of the item universe, so the tree is driver
    state; ``closure`` and ``nodes`` give it as tables.
    """

    root: int
    children: dict[int, tuple[int, ...]]
    names: dict[int, str]
    leaves: dict[int, frozenset[int]] = field(default_factory=dict)
    parent: dict[int, int] = field(default_factory=dict)

    def __post_init__(self):
        def visit(n: int) -> frozenset[int]:
            below = frozenset().union(*(visit(c) for c in self.children[n])) if n in self.children else frozenset([n])
            self.leaves[n] = below
            return below

        visit(self.root)
        self.parent = {c: p for p, cs in self.children.items() for c in cs}

    @property
    def size(self) -> int:
        return len(self.leaves[self.root])

    @classmethod
    def fanout(cls, names: dict[int, str], width: int = 4, first_id: int | None = None) -> "Hierarchy":
        """Consecutive groups of ``width`` ids, again and again to one root."""
        if width < 2:
            raise ValueError("fan-out must be at least two")
        if not names:
            raise ValueError("a hierarchy needs an item")
        level, children, label = sorted(names), {}, dict(names)
        new = (first_id if first_id is not None else max(names)) + 1
        depth = 0
        while len(level) > 1 or not children:
            depth += 1
            above = []
            for i in range(0, len(level), width):
                group = level[i : i + width]
                if len(group) == 1 and len(level) > 1:
                    above.append(group[0])
                    continue
                children[new] = tuple(group)
                label[new] = f"L{depth}.{i // width}"
                above.append(new)
                new += 1
            level = above
        label[level[0]] = "ALL"
        return cls(level[0], children, label)

    @classmethod
    def from_paths(cls, names: dict[int, str], paths: dict[int, tuple[str, ...]]) -> "Hierarchy":
        """A tree by each item's path of group names, widest first; single-child nodes collapse."""
        new, nodes, kids = max(names) + 1, {(): max(names) + 1}, {}
        label = {**names, new: "ALL"}
        for item in sorted(names):
            for k in range(1, len(paths[item]) + 1):
                key = paths[item][:k]
                if key not in nodes:
                    new += 1
                    nodes[key], label[new] = new, "/".join(key)
                    kids.setdefault(nodes[key[:-1]], []).append(new)
            kids.setdefault(nodes[paths[item]], []).append(item)

        def settle(n):
            while n in kids and len(kids[n]) == 1 and n != nodes[()]:
                n = kids[n][0]
            return n

        children, todo = {}, [nodes[()]]
        while todo:
            n = todo.pop()
            below = tuple(settle(c) for c in kids[n])
            if n == nodes[()]:
                while len(below) == 1 and below[0] in kids:
                    below = tuple(settle(c) for c in kids[below[0]])
            children[n] = below
            todo += [c for c in below if c in kids]
        return cls(nodes[()], children, label)

    @classmethod
    def from_columns(cls, items: DataFrame, names: dict[int, str], columns: list[str]) -> "Hierarchy":
        """From functional columns of (item, ...), widest first."""
        by_name = {v: k for k, v in names.items()}
        rows = items.select("item", *columns).distinct().collect()
        return cls.from_paths(names, {by_name[r["item"]]: tuple(str(r[c]) for c in columns) for r in rows if r["item"] in by_name})

    def check_public(self, sensitive) -> None:
        """Sensitive items are never generalized."""
        if self.leaves[self.root] & set(sensitive):
            raise ValueError("a hierarchy must not hold a sensitive item")

    def loss(self, node: int) -> Fraction:
        """Leaves below over all leaves; zero at a leaf."""
        return Fraction(len(self.leaves[node]), self.size) if node in self.children else Fraction(0)

    def mass(self, node: int, support: dict[int, int]) -> int:
        return sum(support.get(i, 0) for i in self.leaves[node])

    def generalization_loss(self, node: int, support: dict[int, int]) -> Fraction:
        return self.mass(node, support) * self.loss(node)

    def split_gain(self, node: int, support: dict[int, int]) -> Fraction:
        return self.generalization_loss(node, support) - sum(self.generalization_loss(c, support) for c in self.children[node])

    def residual(self, node: int, support: dict[int, int]) -> Fraction:
        """What suppression of a published node still loses."""
        return self.mass(node, support) * (1 - self.loss(node))

    def ancestors(self, leaf: int) -> list[int]:
        """From the leaf to the root."""
        out = [leaf]
        while out[-1] in self.parent:
            out.append(self.parent[out[-1]])
        return out

    def nodes(self, spark: SparkSession) -> DataFrame:
        """(node, name, parent, is_leaf, n_leaves, lo, hi): lo..hi numbers the leaves below, left to right."""
        order: dict[int, int] = {}

        def number(n):
            if n in self.children:
                for c in self.children[n]:
                    number(c)
            else:
                order[n] = len(order) + 1

        number(self.root)
        rows = [(n, self.names[n], self.parent.get(n), n not in self.children, len(b), min(order[i] for i in b), max(order[i] for i in b)) for n, b in sorted(self.leaves.items())]
        return spark.createDataFrame(rows, "node int, name string, parent int, is_leaf boolean, n_leaves int, lo int, hi int")

    def closure(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(n, i) for n, b in sorted(self.leaves.items()) for i in sorted(b)], "node int, leaf int")


@dataclass
class Cut:
    """What each item is published as. The hidden root publishes nothing."""

    tree: Hierarchy
    nodes: set[int]
    suppressed: set[int] = field(default_factory=set)

    @classmethod
    def initial(cls, tree: Hierarchy) -> "Cut":
        return cls(tree, {tree.root})

    def candidates(self) -> list[int]:
        return sorted(n for n in self.nodes if n in self.tree.children and n not in self.suppressed)

    def split(self, node: int) -> "Cut":
        return Cut(self.tree, (self.nodes - {node}) | set(self.tree.children[node]), set(self.suppressed))

    def published(self) -> dict[int, int]:
        """item -> node, for items that are published at all (sensitive ones are not in the tree)."""
        return {i: n for n in self.nodes if n not in self.suppressed and n != self.tree.root for i in self.tree.leaves[n]}
