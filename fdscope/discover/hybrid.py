"""The two hybrids: `dynamic` refines partitions while it validates, `sampled` goes back and forth between sampling and validation."""

from __future__ import annotations

import time

from fdscope.discover.result import FDResult, Metrics, OutOfTime
from fdscope.operators.ddm import MAX_BYTES, DataManager
from fdscope.operators.fdtree import FDTree, Node
from fdscope.operators.induction import maximal_non_fds, sort_non_fds, start_tree, synergized
from fdscope.operators.policy import DEFAULT_THRESHOLD, efficiency, inefficiency, ratio, should_refine
from fdscope.plans import agree, validate
from fdscope.plans.classes import together
from fdscope.plans.relation import Relation


def _apply(tree: FDTree, non_fds: set[int], metrics: Metrics, order: str = "sorted", controlled: int = 0) -> None:
    since = time.perf_counter()
    full = (1 << tree.n) - 1
    if order == "cover":
        todo = maximal_non_fds(non_fds, tree.n)
    else:
        todo = [(m, full & ~m) for m in (sort_non_fds(non_fds) if order == "sorted" else non_fds)]
    for mask, rhs in todo:
        if not synergized(tree, mask, rhs, controlled):
            metrics.count("useless_non_fds")
        metrics.check()
    metrics.count("non_fds", len(todo))
    metrics.phase("induction", since)


def _labelled(nodes: list[Node], max_lhs: int | None) -> list[Node]:
    return [n for n in nodes if n.rhs and (max_lhs is None or n.level <= max_lhs)]


def _root(manager: DataManager) -> set[int]:
    """The empty left side, from the statistics of the attributes: those with more than one value are refuted by the constants' mask."""
    return {manager.constants} if manager.constants != manager.rel.full else set()


def _validated(manager: DataManager, live: list[Node], metrics: Metrics, staged_from: int) -> list[validate.Verdict]:
    """Verdicts of a level, each with the partition at hand; left sides that hold a key need no rows."""
    out = [validate.Verdict(n.path, n.rhs, 0) for n in live if manager.holds_key(n.path)]
    groups = manager.assign([n for n in live if not manager.holds_key(n.path)])
    for verdicts in together(manager.rel, lambda g: validate.staged(manager.rel, [(n.path, n.rhs) for n in g[2]], g[1], g[0], staged_from), groups):
        out += verdicts
    metrics.count("shuffles_avoided", sum(fixed != 0 for fixed, _, _ in groups))
    metrics.count("validated", sum(v.rhs.bit_count() for v in out))
    metrics.count("invalidated", sum(v.invalid.bit_count() for v in out))
    metrics.count("witnesses", sum(len(v.witnesses) for v in out))
    return out


def dynamic(
    rel: Relation, threshold: float = DEFAULT_THRESHOLD, refine: str = "ratio", order: str = "sorted", sample_rows: int = agree.SAMPLE_ROWS, max_lhs: int | None = None,
    time_limit: float | None = None, max_anchors: int = 8, staged_from: int = validate.STAGED_FROM, max_bytes: int = MAX_BYTES, first_only: bool = False,
) -> FDResult:
    """Induction from one sample; then level after level: validate with the partitions at hand, induct from what failed, and refine if that promises to pay.

    first_only: stop after the first level that has a dependency. A cut search returns what it has validated, and says that it isn't complete.
    """
    metrics = Metrics(limit=time_limit)
    tree = start_tree(rel.n)
    if rel.n_rows < 2:
        return FDResult.of(rel.names, tree.fds(), "dynamic_hybrid", metrics)
    manager: DataManager | None = None
    done, complete = -1, True  # the last level that has been validated
    try:
        with metrics.limited(rel.df.sparkSession):
            since = time.perf_counter()
            manager = DataManager(rel, max_anchors, max_bytes=max_bytes)
            metrics.phase("statistics", since)
            since = time.perf_counter()
            sample = agree.neighbour_sample(rel, max_rows=sample_rows)
            metrics.count("pairs_compared", sample.pairs)
            metrics.count("sampled_non_fds", len(sample.masks))
            metrics.phase("sampling", since)
            _apply(tree, sample.masks | _root(manager), metrics, order)
            done, level, controlled = 0, 1, 1
            while (nodes := tree.nodes_at(level)) and (max_lhs is None or level <= max_lhs) and not (first_only and any(len_ <= done for len_ in _sizes(tree))):
                metrics.check()
                live = _labelled(nodes, max_lhs)
                before = sum(n.rhs.bit_count() for n in live)
                since = time.perf_counter()
                witnesses = {z for v in _validated(manager, live, metrics, staged_from) for z in v.witnesses}
                metrics.phase("validation", since)
                _apply(tree, witnesses, metrics, order, controlled)
                done = level
                nodes = tree.nodes_at(level)  # induction may have led new paths through this level
                after = sum(n.rhs.bit_count() for n in _labelled(nodes, max_lhs))
                reusable = [n for n in nodes if n.children]
                remaining = tree.remaining(level)
                eff, ineff = efficiency(after, before), inefficiency(len(reusable), remaining)
                go = should_refine(level, eff, ineff, threshold, refine) and (max_lhs is None or level < max_lhs)
                metrics.trace.append((level, before, after, eff, len(reusable), remaining, ineff, ratio(eff, ineff), go))
                if go:
                    since = time.perf_counter()
                    metrics.count("partitions_refined", manager.update(reusable))
                    controlled = level
                    metrics.phase("refinement", since)
                level += 1
    except OutOfTime:
        complete = False
    finally:
        if manager:
            metrics.count("partitions_built", manager.built)
            metrics.memory = max(metrics.memory, manager.peak_bytes)
            manager.close()
    metrics.count("tree_labels", tree.label_count())
    return FDResult.validated(rel.names, tree.fds(), "dynamic_hybrid", metrics, done, complete)


def _sizes(tree: FDTree) -> list[int]:
    return [lhs.bit_count() for lhs, _ in tree.fds()]


def sampled(
    rel: Relation, yield_threshold: float = 0.01, invalid_threshold: float = 0.2, max_window: int = 12, sample_rows: int = agree.SAMPLE_ROWS, max_lhs: int | None = None,
    time_limit: float | None = None, staged_from: int = validate.STAGED_FROM, max_bytes: int = MAX_BYTES,
) -> FDResult:
    """Sampling widens the window of each column while that column's pairs bring enough new non-FDs; validation goes on, level by level and with partitions of single
    columns, until too many candidates fail; then sampling is taken up again where it stood."""
    metrics = Metrics(limit=time_limit)
    tree = start_tree(rel.n)
    if rel.n_rows < 2:
        return FDResult.of(rel.names, tree.fds(), "sampled_hybrid", metrics)
    known: set[int] = set()
    windows = dict.fromkeys(range(rel.n), 0)
    manager: DataManager | None = None
    done, complete = -1, True

    def sample_phase() -> bool:
        """Widens the windows of the columns whose yield is high; says whether anything new was found."""
        active, found_any = [a for a, w in windows.items() if w < max_window], False
        while active:
            since = time.perf_counter()
            fresh_all, still = set(), []
            for window in sorted({windows[a] + 1 for a in active}):
                some = [a for a in active if windows[a] + 1 == window]
                for a, sample in agree.neighbour_samples(rel, window, some, sample_rows).items():
                    fresh = sample.masks - known
                    windows[a] = window
                    metrics.count("pairs_compared", sample.pairs)
                    fresh_all |= fresh
                    if sample.pairs and len(fresh) / sample.pairs >= yield_threshold and window < max_window:
                        still.append(a)
            known.update(fresh_all)
            metrics.phase("sampling", since)
            if fresh_all:
                _apply(tree, fresh_all, metrics)
                found_any = True
            active = still
        return found_any

    try:
        with metrics.limited(rel.df.sparkSession):
            manager = DataManager(rel, 0, max_bytes=max_bytes)
            known |= _root(manager)
            _apply(tree, set(known), metrics)
            sample_phase()
            done, level = 0, 1
            while (nodes := tree.nodes_at(level)) and (max_lhs is None or level <= max_lhs):
                metrics.check()
                since = time.perf_counter()
                verdicts = _validated(manager, _labelled(nodes, max_lhs), metrics, staged_from)
                tested, failed = sum(v.rhs.bit_count() for v in verdicts), sum(v.invalid.bit_count() for v in verdicts)
                metrics.phase("validation", since)
                since = time.perf_counter()
                for v in verdicts:  # only what was tested and failed is used, not whole agree sets
                    if v.invalid:
                        synergized(tree, v.lhs, v.invalid)
                metrics.phase("induction", since)
                done = level
                metrics.trace.append((level, tested, tested - failed, efficiency(tested - failed, tested), 0, tree.remaining(level), 0.0, 0.0, False))
                if tested and failed / tested > invalid_threshold and any(w < max_window for w in windows.values()):
                    metrics.count("switches")
                    sample_phase()
                level += 1
    except OutOfTime:
        complete = False
    finally:
        if manager:
            metrics.count("partitions_built", manager.built)
            metrics.memory = max(metrics.memory, manager.peak_bytes)
            manager.close()
    metrics.count("tree_labels", tree.label_count())
    return FDResult.validated(rel.names, tree.fds(), "sampled_hybrid", metrics, done, complete)
