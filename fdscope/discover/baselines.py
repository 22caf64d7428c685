"""Baselines: level-wise lattice search, row-pair induction in three modes, and the exhaustive answer by CUBE."""

from __future__ import annotations

import time
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fdscope.discover.result import FDResult, Metrics, OutOfTime
from fdscope.functions.attrset import bits, row_mask
from fdscope.operators.ddm import MAX_BYTES, DataManager
from fdscope.operators.fdtree import ClassicFDTree, Node
from fdscope.operators.induction import classic, maximal_non_fds, sort_non_fds, start_tree, synergized
from fdscope.plans import agree, validate
from fdscope.plans.relation import Relation

EXHAUSTIVE_ATTRIBUTES = 12


def lattice(rel: Relation, max_lhs: int | None = None, time_limit: float | None = None, max_bytes: int = MAX_BYTES) -> FDResult:
    """Bottom-up over left sides: each is tested against the right sides that none of its subsets determines, and the next ones are built from what failed.

    A left side with an attribute that the others determine is not built, nor one all of whose right sides are settled; so keys have no supersets. Left
    sides are validated with the stripped partition of one of their attributes, as the hybrids do.
    """
    metrics, n, full = Metrics(limit=time_limit), rel.n, rel.full
    found: list[tuple[int, int]] = []
    complete = True
    if rel.n_rows < 2:
        return FDResult.of(rel.names, [(0, full)], "lattice", metrics)
    manager: DataManager | None = None
    try:
        with metrics.limited(rel.df.sparkSession):
            manager = DataManager(rel, 0, max_bytes=max_bytes)
            found = [(0, manager.constants)] if manager.constants else []
            failed = {0: full & ~manager.constants}  # left side -> right sides it doesn't determine
            level = {1 << i: failed[0] & ~(1 << i) for i in bits(failed[0])}
            while level:
                if max_lhs is not None and next(iter(level)).bit_count() > max_lhs:
                    complete = False
                    break
                metrics.check()
                since = time.perf_counter()
                nodes = []
                for lhs, rhs in level.items():
                    node = Node(lhs.bit_length() - 1, lhs, lhs.bit_count(), lhs.bit_length())
                    node.rhs = rhs
                    nodes.append(node)
                failed = {}
                keys = [node for node in nodes if manager.holds_key(node.path)]
                verdicts = [validate.Verdict(node.path, node.rhs, 0) for node in keys]
                for fixed, rows, group in manager.assign([node for node in nodes if not manager.holds_key(node.path)]):
                    verdicts += validate.staged(rel, [(node.path, node.rhs) for node in group], rows, fixed)
                for v in verdicts:
                    metrics.count("validated", v.rhs.bit_count())
                    metrics.count("invalidated", v.invalid.bit_count())
                    if v.rhs & ~v.invalid:
                        found.append((v.lhs, v.rhs & ~v.invalid))
                    failed[v.lhs] = v.invalid
                metrics.phase("validation", since)
                level = _next_level(failed)
    except OutOfTime:
        complete = False
    finally:
        if manager:
            metrics.count("partitions_built", manager.built)
            metrics.memory = manager.peak_bytes
            manager.close()
    return FDResult.of(rel.names, found, "lattice", metrics, complete)


def _next_level(failed: dict[int, int]) -> dict[int, int]:
    """Left sides one attribute longer, with the right sides still open: those that differ in their last attribute only are joined, if none of their attributes
    follows from the others."""
    blocks: dict[int, list[int]] = {}
    for m in failed:
        top = 1 << m.bit_length() - 1
        blocks.setdefault(m & ~top, []).append(top)
    out = {}
    for prefix, tops in blocks.items():
        for a, b in combinations(sorted(tops), 2):
            m = prefix | a | b
            parts = [(1 << x, failed.get(m & ~(1 << x), 0)) for x in bits(m)]
            still = reduce(lambda p, q: p & q, (rest for _, rest in parts)) & ~m
            if still and all(x & rest for x, rest in parts):
                out[m] = still
    return dict(sorted(out.items()))


def agree_induct(rel: Relation, mode: str = "sorted", max_rows: int | None = None, time_limit: float | None = None) -> FDResult:
    """All row pairs' agree sets, then induction. mode 'classic': labels on whole paths, one right side at a time; 'cover': non-redundant non-FDs first; 'sorted'."""
    metrics, full = Metrics(limit=time_limit), rel.full
    name = f"agree_induct_{mode}"
    if rel.n_rows < 2:
        return FDResult.of(rel.names, [(0, full)], name, metrics)
    since = time.perf_counter()
    found = agree.agree_sets(rel, max_rows).collect()  # distinct masks
    masks = {row_mask(r, "mask", rel.n) for r in found}
    metrics.count("pairs_compared", rel.n_rows * (rel.n_rows - 1) // 2)
    root = validate.root(rel)
    masks = {m for m in masks if m or not (full & ~root.invalid)} | set(root.witnesses)
    metrics.phase("sampling", since)
    since, complete = time.perf_counter(), True
    tree = start_tree(rel.n, ClassicFDTree) if mode == "classic" else start_tree(rel.n)
    todo = maximal_non_fds(masks, rel.n) if mode == "cover" else [(m, full & ~m) for m in sort_non_fds(masks)]
    try:
        for m, rhs in todo:
            hit = classic(tree, m, rhs) if mode == "classic" else synergized(tree, m, rhs)
            metrics.count("useless_non_fds", int(not hit))
            metrics.check()
    except OutOfTime:
        complete = False
    metrics.count("non_fds", len(todo))
    metrics.count("tree_labels", tree.label_count())
    metrics.phase("induction", since)
    return FDResult.of(rel.names, tree.fds(), name, metrics, complete)


def cube_cardinalities(rel: Relation) -> DataFrame:
    """lhs_mask, ndv for every attribute set, by one CUBE."""
    if rel.n > EXHAUSTIVE_ATTRIBUTES:
        raise ValueError(f"{rel.n} attributes make {1 << rel.n} groupings; at most {EXHAUSTIVE_ATTRIBUTES}")
    cube = rel.df.select(*rel.codes).cube(*rel.codes).agg(F.grouping_id().alias("absent"))
    counted = cube.groupBy("absent").agg(F.count(F.lit(1)).alias("ndv"))
    mask = reduce(lambda a, b: a.bitwiseOR(b), (F.when(F.col("absent").bitwiseAND(F.lit(1 << rel.n - 1 - i).cast("long")) == 0, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i in range(rel.n)))
    return counted.select(mask.alias("lhs_mask"), "ndv")


def exhaustive(rel: Relation) -> FDResult:
    metrics = Metrics()
    if rel.n_rows < 2:
        return FDResult.of(rel.names, [(0, rel.full)], "exhaustive", metrics)
    ndv = {r["lhs_mask"]: r["ndv"] for r in cube_cardinalities(rel).collect()}  # 2 ** n rows, n <= 12
    found = []
    for m in range(rel.full + 1):
        for a in bits(rel.full & ~m):
            if ndv[m] == ndv[m | 1 << a] and all(ndv[m & ~(1 << b)] != ndv[m & ~(1 << b) | 1 << a] for b in bits(m)):
                found.append((m, 1 << a))
    return FDResult.of(rel.names, found, "exhaustive", metrics)
