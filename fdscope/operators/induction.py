"""Induction of dependencies from non-FDs, and the orders in which non-FDs are taken."""

from __future__ import annotations

from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from fdscope.functions.attrset import bits, is_subset
from fdscope.operators.fdtree import ClassicFDTree, FDTree


def synergized(tree: FDTree, lhs: int, rhs: int, controlled: int = 0) -> int:
    """Applies lhs -/-> rhs to the tree for all attributes of rhs at once; returns how many labels it took away.

    Whatever it takes from a left side inside lhs comes back one attribute longer, where nothing shorter says it already: with an attribute outside lhs that
    was not taken away (everything taken follows from it), or with one that was (the others follow).
    """
    hit = list(tree.subsets(lhs, rhs))
    outside = ((1 << tree.n) - 1) & ~lhs
    for path, taken in hit:
        tree.remove(path, taken)
    for path, taken in hit:
        for a in bits(outside & ~path):
            grown = path | 1 << a
            if fresh := tree.minimal_rhs(grown, taken & ~(1 << a)):
                tree.add(grown, fresh, controlled)
    return sum(taken.bit_count() for _, taken in hit)


def classic(tree: ClassicFDTree, lhs: int, rhs: int) -> int:
    """The same, one right-side attribute and one traversal after another."""
    outside, total = ((1 << tree.n) - 1) & ~lhs, 0
    for b in bits(rhs):
        hit = tree.find_generalisations(lhs, b)
        total += len(hit)
        for path in hit:
            tree.remove(path, 1 << b)
        for path in hit:
            for a in bits(outside & ~path & ~(1 << b)):
                grown = path | 1 << a
                if not tree.find_generalisations(grown, b):
                    tree.add(grown, 1 << b)
    return total


def sort_non_fds(masks: Iterable[int]) -> list[int]:
    """Largest first: what they leave makes most smaller ones idle."""
    return sorted(set(masks), key=lambda m: (-m.bit_count(), m))


def maximal_non_fds(masks: Iterable[int], n: int) -> list[tuple[int, int]]:
    """A non-redundant cover: (mask, attributes for which no larger mask without them contains it)."""
    ordered = sort_non_fds(masks)
    kept: list[list[int]] = [[] for _ in range(n)]
    out = []
    for m in ordered:
        rhs = 0
        for a in bits(((1 << n) - 1) & ~m):
            if not any(is_subset(m, big) for big in kept[a]):
                kept[a].append(m)
                rhs |= 1 << a
        if rhs:
            out.append((m, rhs))
    return out


def start_tree(n: int, kind: type[FDTree] = FDTree) -> FDTree:
    tree = kind(n)
    tree.add(0, (1 << n) - 1)
    return tree


def induce(masks: Iterable[int], n: int, kind: str = "synergized", order: str = "sorted") -> FDTree:
    """The tree of dependencies that contradict none of the non-FDs. order: 'sorted', 'cover' or 'none'."""
    full = (1 << n) - 1
    if order == "cover":
        non_fds = maximal_non_fds(masks, n)
    else:
        non_fds = [(m, full & ~m) for m in (sort_non_fds(masks) if order == "sorted" else masks)]
    if kind == "classic":
        tree: FDTree = start_tree(n, ClassicFDTree)
        for m, rhs in non_fds:
            classic(tree, m, rhs)
    else:
        tree = start_tree(n)
        for m, rhs in non_fds:
            synergized(tree, m, rhs)
    return tree


def sharded(spark: SparkSession, masks: DataFrame, n: int) -> DataFrame:
    """lhs_mask, rhs: induction with one task per right-side attribute; attributes are independent of each other. masks: column mask."""
    shards = masks.select("mask").distinct().crossJoin(spark.range(n).withColumnRenamed("id", "rhs"))

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        b = int(key[0])
        tree = FDTree(n)
        tree.add(0, 1 << b)
        for m in sort_non_fds(rows["mask"].tolist()):
            if not m >> b & 1:
                _one(tree, m, b, n)
        return pd.DataFrame({"lhs_mask": [lhs for lhs, _ in tree.fds()], "rhs": b})

    return shards.groupBy("rhs").applyInPandas(run, "lhs_mask long, rhs long")


def _one(tree: FDTree, mask: int, b: int, n: int) -> None:
    hit = list(tree.subsets(mask, 1 << b))
    for path, _ in hit:
        tree.remove(path, 1 << b)
    for path, _ in hit:
        for a in bits(((1 << n) - 1) & ~mask & ~path & ~(1 << b)):
            if tree.minimal_rhs(path | 1 << a, 1 << b):
                tree.add(path | 1 << a, 1 << b)
