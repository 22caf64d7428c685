"""Prefix trees of dependencies, held on the driver: their size depends on columns and dependencies, not on rows.

`FDTree` labels only the nodes at which a left side ends; each node has an id that names the partition to validate it with: ids up to n are
attributes, larger ones are entries of the data manager. `ClassicFDTree` also labels every node on the way, as the older structure does.
"""

from __future__ import annotations

from collections.abc import Iterator

from fdscope.functions.attrset import bits, is_subset


class Node:
    __slots__ = ("attribute", "children", "id", "level", "path", "rhs")

    def __init__(self, attribute: int, path: int, level: int, ident: int):
        self.attribute, self.path, self.level, self.id = attribute, path, level, ident
        self.children: dict[int, Node] = {}
        self.rhs = 0


class FDTree:
    def __init__(self, n: int):
        self.n = n
        self.root = Node(-1, 0, 0, 0)
        self.count = 0

    def add(self, lhs: int, rhs: int, controlled: int = 0) -> Node:
        """Walks or makes the path of lhs. A new node below the controlled level takes its parent's id, others the number of their own attribute."""
        node = self.root
        for a in bits(lhs):
            child = node.children.get(a)
            if child is None:
                level = node.level + 1
                child = Node(a, node.path | 1 << a, level, node.id if level > controlled > 0 else a + 1)
                node.children[a] = child
            node = child
        self.count += (rhs & ~node.rhs).bit_count()
        node.rhs |= rhs
        return node

    def remove(self, lhs: int, rhs: int) -> None:
        """Takes labels off the end of a path; nodes that lead nowhere any more go."""
        trail, node = [], self.root
        for a in bits(lhs):
            trail.append(node)
            if (node := node.children.get(a)) is None:
                return
        self.count -= (rhs & node.rhs).bit_count()
        node.rhs &= ~rhs
        while trail and not node.rhs and not node.children:
            parent = trail.pop()
            del parent.children[node.attribute]
            node = parent

    def minimal_rhs(self, lhs: int, rhs: int) -> int:
        """The part of rhs that no left side inside lhs determines already."""
        stack = [self.root]
        while stack and rhs:
            node = stack.pop()
            rhs &= ~node.rhs
            # a path's attributes ascend: beyond the greatest of lhs there is nothing inside it
            for a, child in node.children.items():
                if lhs >> a & 1:
                    stack.append(child)
        return rhs

    def subsets(self, lhs: int, rhs: int) -> Iterator[tuple[int, int]]:
        """Labels within rhs at left sides inside lhs."""
        stack = [self.root]
        while stack:
            node = stack.pop()
            if node.rhs & rhs:
                yield node.path, node.rhs & rhs
            if len(node.children) <= lhs.bit_count():
                stack += [c for a, c in node.children.items() if lhs >> a & 1]
            else:
                stack += [node.children[a] for a in bits(lhs >> node.attribute + 1 << node.attribute + 1) if a in node.children]

    def supersets(self, lhs: int) -> Iterator[tuple[int, int]]:
        stack = [(self.root, lhs)]
        while stack:
            node, left = stack.pop()
            if not left and node.rhs:
                yield node.path, node.rhs
            least = (left & -left).bit_length() - 1 if left else self.n
            for a, child in node.children.items():
                if a < least or not left:
                    stack.append((child, left))
                elif a == least:
                    stack.append((child, left & (left - 1)))

    def nodes_at(self, level: int) -> list[Node]:
        """All nodes of a level, ends of left sides or not, in path order."""
        front = [self.root]
        for _ in range(level):
            front = [node.children[a] for node in front for a in sorted(node.children)]
        return front

    def fds(self) -> list[tuple[int, int]]:
        out, stack = [], [self.root]
        while stack:
            node = stack.pop()
            if node.rhs:
                out.append((node.path, node.rhs))
            stack += node.children.values()
        return sorted(out, key=lambda f: (f[0].bit_count(), f[0]))

    def depth(self) -> int:
        deepest, stack = 0, [self.root]
        while stack:
            node = stack.pop()
            deepest = max(deepest, node.level)
            stack += node.children.values()
        return deepest

    def remaining(self, level: int) -> int:
        """Labels below a level."""
        total, stack = 0, [self.root]
        while stack:
            node = stack.pop()
            total += node.rhs.bit_count() * (node.level > level)
            stack += node.children.values()
        return total

    def label_count(self) -> int:
        return self.count


class ClassicFDTree(FDTree):
    """Every node also carries the union of all labels at or below it, to cut searches."""

    def __init__(self, n: int):
        super().__init__(n)
        self.below: dict[int, int] = {0: 0}

    def add(self, lhs: int, rhs: int, controlled: int = 0) -> Node:
        node = super().add(lhs, rhs)
        self._relabel(lhs)
        return node

    def remove(self, lhs: int, rhs: int) -> None:
        super().remove(lhs, rhs)
        self._relabel(lhs)

    def _relabel(self, lhs: int) -> None:
        """Labels along the path anew, from its end; this upkeep is what the extended tree saves."""
        trail = [self.root]
        for a in bits(lhs):
            child = trail[-1].children.get(a)
            if child is None:
                self.below.pop(trail[-1].path | 1 << a, None)
                break
            trail.append(child)
        for node in reversed(trail):
            labels = node.rhs
            for child in node.children.values():
                labels |= self.below.get(child.path, child.rhs)
            self.below[node.path] = labels

    def find_generalisations(self, lhs: int, attribute: int) -> list[int]:
        """Left sides inside lhs that determine the attribute, through nodes that carry its label."""
        out, stack, label = [], [self.root], 1 << attribute
        while stack:
            node = stack.pop()
            if not self.below.get(node.path, 0) & label:
                continue
            if node.rhs & label:
                out.append(node.path)
            stack += [c for a, c in node.children.items() if lhs >> a & 1]
        return out

    def label_count(self) -> int:
        """Labels of all nodes, inherited ones included."""
        total, stack = 0, [self.root]
        while stack:
            node = stack.pop()
            total += self.below.get(node.path, 0).bit_count()
            stack += node.children.values()
        return total


def consistent(tree: FDTree, path_of: dict[int, int]) -> bool:
    """Does every node's id name a partition on a part of its path? path_of: set of each partition number above n."""
    stack = list(tree.root.children.values())
    while stack:
        node = stack.pop()
        held = 1 << node.id - 1 if node.id <= tree.n else path_of[node.id]
        if not is_subset(held, node.path):
            return False
        stack += node.children.values()
    return True
