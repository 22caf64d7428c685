"""The dynamic data manager: which partition each candidate is validated with, and when partitions are refined.

The static part holds the statistics of the single attributes. They say at once which attributes are constant and which left sides hold a key; and a left side
without a refined partition is validated with that of its attribute whose stripped partition is smallest. Such a partition is materialised (an anchor: the surviving
rows, hash-partitioned) when it leaves out enough rows, serves several candidates and has no class that would be a task by itself; otherwise the relation is read.

The dynamic part is an array of refined anchors, the k-th of which has the number n + k. Anchors cost a shuffle and a copy, so there are at most `max_anchors` refined ones,
chosen to serve the most candidates, and all of them together stay within `max_bytes`; single-attribute anchors make room first, the longest unused ahead.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame

from fdscope.functions.attrset import bits, is_subset
from fdscope.operators.fdtree import FDTree, Node, consistent
from fdscope.plans.classes import DEALT_FROM, deals, figures, together
from fdscope.plans.partition import anchor, batches, cardinalities
from fdscope.plans.relation import Relation

#: Bytes of persisted anchors.
MAX_BYTES = 64 << 30
#: A single-attribute anchor must hold at most this share of the rows, and its largest class at most that share.
SINGLE_SHARE, CLASS_SHARE = 0.5, 0.05
#: Candidates that a single-attribute anchor must serve.
SERVES = 2


class DataManager:
    def __init__(self, rel: Relation, max_anchors: int = 8, least_classes: int = 16, max_bytes: int = MAX_BYTES, class_share: float = CLASS_SHARE):
        self.rel, self.max_anchors, self.least_classes, self.max_bytes, self.class_share = rel, max_anchors, least_classes, max_bytes, class_share
        if rel.singles is None:  # the rows of a relation stay as they are, so one count does for every search
            rel.singles = cardinalities(rel, [1 << i for i in range(rel.n)])
        self.singles = rel.singles
        rel.values = [self.singles[1 << i][0] for i in range(rel.n)]
        self.anchors: list[tuple[int, DataFrame]] = []
        self.single_anchors: dict[int, DataFrame] = {}  # in the order of their last use
        self.updates = self.built = self.held_bytes = self.peak_bytes = 0
        self.bytes_of: dict[int, int] = {}

    @property
    def constants(self) -> int:
        """The attributes with one value."""
        return sum(m for m, s in self.singles.items() if s[0] <= 1)

    def holds_key(self, lhs: int) -> bool:
        return any(not self.singles[1 << i][2] for i in bits(lhs))

    def default_anchor(self, lhs: int) -> int:
        """The attribute of the left side whose stripped partition is smallest."""
        return min(bits(lhs), key=lambda i: (self.singles[1 << i][2], -self.singles[1 << i][0], i))

    def row_bytes(self, rows: int) -> int:
        return rows * 8 * (self.rel.n + 1 + len(self.rel.null_words))

    def partition_for(self, node: Node) -> tuple[int, DataFrame | None]:
        """The set and rows of a node's anchor; set 0 and None for the relation itself."""
        if node.id > self.rel.n:
            return self.anchors[node.id - self.rel.n - 1]
        a = self.default_anchor(node.path)
        return (1 << a, self.single_anchors[a]) if a in self.single_anchors else (0, None)

    def assign(self, nodes: Iterable[Node]) -> list[tuple[int, DataFrame | None, list[Node]]]:
        """Nodes by anchor: its set, its rows (None: the relation) and the nodes. Materialises the single-attribute anchors that pay."""
        nodes = list(nodes)
        wanted: dict[int, int] = defaultdict(int)
        for node in nodes:
            if node.id <= self.rel.n:
                wanted[self.default_anchor(node.path)] += 1
        for a, serves in sorted(wanted.items()):
            if a in self.single_anchors:
                self.single_anchors[a] = self.single_anchors.pop(a)  # now the last used
            elif serves >= SERVES and self._pays(a):
                self._hold_single(a, set(wanted))
        groups: dict[int, tuple[DataFrame | None, list[Node]]] = {}
        for node in nodes:
            fixed, rows = self.partition_for(node)
            groups.setdefault(fixed, (rows, []))[1].append(node)
        return [(fixed, rows, group) for fixed, (rows, group) in sorted(groups.items(), key=lambda g: g[0])]

    def _pays(self, a: int) -> bool:
        ndv, classes, size, largest = self.singles[1 << a]
        n = self.rel.n_rows
        return 0 < size <= SINGLE_SHARE * n and classes >= self.least_classes and largest <= max(2, self.class_share * n)

    def _hold_single(self, a: int, in_use: set[int]) -> None:
        needed = self.row_bytes(self.singles[1 << a][2])
        for old in list(self.single_anchors):
            if self.held_bytes + needed <= self.max_bytes:
                break
            if old not in in_use:
                self._let_go(1 << old, self.single_anchors.pop(old))
        if self.held_bytes + needed <= self.max_bytes:
            self.single_anchors[a] = anchor(self.rel, 1 << a)
            self._note(1 << a, needed)
            self.built += 1

    def _note(self, mask: int, size: int) -> None:
        self.bytes_of[mask] = size
        self.held_bytes += size
        self.peak_bytes = max(self.peak_bytes, self.held_bytes)

    def _let_go(self, mask: int, rows: DataFrame) -> None:
        rows.unpersist()
        self.held_bytes -= self.bytes_of.pop(mask, 0)

    def choose(self, nodes: Sequence[Node]) -> list[Node]:
        """Those reusable nodes that serve the most labels below them, as anchors."""

        def served(node: Node) -> int:
            total, stack = 0, list(node.children.values())
            while stack:
                child = stack.pop()
                total += child.rhs.bit_count()
                stack += child.children.values()
            return total

        ranked = sorted(((served(n), -n.path, n) for n in nodes if n.children), key=lambda x: x[:2], reverse=True)
        usable = [n for s, _, n in ranked if s > 1][: 4 * self.max_anchors]
        out, held = [], 0
        for some in batches(usable, max(1, self.max_anchors)):  # the later ones are counted only if the first leave room
            if len(out) >= self.max_anchors:
                break
            sizes = self._sizes([n.path for n in some])
            for node in some:
                _, classes, size, largest = sizes[node.path]
                cost = self.row_bytes(size)
                if classes >= self.least_classes and largest <= max(2, self.class_share * self.rel.n_rows) and held + cost <= self.max_bytes and len(out) < self.max_anchors:
                    out.append(node)
                    held += cost
                    self.bytes_of[node.path] = cost
        return out

    def _sizes(self, masks: Sequence[int]) -> dict[int, tuple[int, int, int, int]]:
        """The figures of sets, counted on whole classes where these fit in tasks."""
        whole = [m for m in masks if self.rel.n_rows >= DEALT_FROM and any(deals(self.rel, i) for i in bits(m))]
        rest = [m for m in masks if m not in whole]
        return (figures(self.rel, whole) if whole else {}) | (cardinalities(self.rel, rest) if rest else {})

    def update(self, nodes: Sequence[Node]) -> int:
        """Refines: new anchors for the chosen nodes, from their present ones where these fit; ids go down to all their descendants."""
        old, fresh = self.anchors, []
        for node in self.choose(nodes):
            have, rows = self.partition_for(node)
            if rows is not None and is_subset(have, node.path):
                fresh.append((node.path, anchor(self.rel, node.path, rows, have), node))
            else:
                fresh.append((node.path, anchor(self.rel, node.path), node))
        for node in nodes:  # whatever pointed to the old array points to attributes again
            self._number(node, node.attribute + 1)
        self.anchors = [(mask, rows) for mask, rows, _ in fresh]
        for k, (_, _, node) in enumerate(fresh):
            self._number(node, self.rel.n + k + 1)
        self.updates += 1
        self.built += len(fresh)
        together(self.rel, lambda f: f[1].count(), fresh)  # fill the new ones while the old ones are there
        for mask, _, _ in fresh:
            self._note(mask, self.bytes_of.get(mask, 0))
        for mask, rows in old:
            self._let_go(mask, rows)
        return len(fresh)

    def _number(self, node: Node, ident: int) -> None:
        stack = [node]
        while stack:
            at = stack.pop()
            at.id = ident if ident > self.rel.n else at.attribute + 1
            stack += at.children.values()

    def check_consistent(self, tree: FDTree) -> bool:
        return consistent(tree, {self.rel.n + k + 1: mask for k, (mask, _) in enumerate(self.anchors)})

    def close(self) -> None:
        for mask, rows in [*self.anchors, *((1 << a, r) for a, r in self.single_anchors.items())]:
            self._let_go(mask, rows)
        self.anchors, self.single_anchors = [], {}
