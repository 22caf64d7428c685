"""discover(): one call for all algorithms."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame

from fdscope.discover import baselines, hybrid
from fdscope.discover.result import FDResult
from fdscope.functions.attrset import bits
from fdscope.operators.induction import sort_non_fds, start_tree, synergized
from fdscope.plans.relation import Relation, encode

ALGORITHMS: dict[str, Callable[..., FDResult]] = {
    "dynamic_hybrid": hybrid.dynamic,
    "sampled_hybrid": hybrid.sampled,
    "lattice": baselines.lattice,
    "agree_classic": lambda rel, **k: baselines.agree_induct(rel, "classic", **k),
    "agree_cover": lambda rel, **k: baselines.agree_induct(rel, "cover", **k),
    "agree_sorted": lambda rel, **k: baselines.agree_induct(rel, "sorted", **k),
    "exhaustive": baselines.exhaustive,
}
#: For algorithm='auto': row pairs pay off up to so many rows if there are many columns, the lattice for few columns.
FEW_ROWS, MANY_COLUMNS = 1_000, 20


def choose(rel: Relation, max_lhs: int | None = None) -> str:
    if rel.n_rows <= FEW_ROWS and rel.n >= MANY_COLUMNS:
        return "agree_sorted"
    return "lattice" if max_lhs is not None and max_lhs <= 2 else "dynamic_hybrid"


def discover(df: DataFrame | Relation, algorithm: str = "dynamic_hybrid", null_policy: str = "eq", include: Sequence[str] | None = None, dedupe: bool = False, **options: Any) -> FDResult:
    """All minimal dependencies X -> A of a table. options are those of the algorithm (max_lhs, time_limit, threshold, ...)."""
    rel = df if isinstance(df, Relation) else encode(df, null_policy, include=include, dedupe=dedupe)
    if algorithm == "auto":
        algorithm = choose(rel, options.get("max_lhs"))
    return ALGORITHMS[algorithm](rel, **options)


def exists_fd(rel: Relation, k: int) -> bool:
    """Is there a dependency X -> A, A not in X, with at most k attributes on the left? One search, which stops at the first level that has one."""
    return bool(hybrid.dynamic(rel, max_lhs=k, first_only=True).fds)


def local_fds(values: Sequence[Sequence[Any]], n: int, names: Sequence[str]) -> list[tuple[str, str, int]]:
    """Minimal dependencies of a small table in memory, from its row pairs; nulls equal each other."""
    full, masks = (1 << n) - 1, set()
    codes = []
    for column in values:
        seen: dict[Any, int] = {}
        codes.append([seen.setdefault(None if v is None or v != v else v, len(seen)) for v in column])
    rows = sorted(set(zip(*codes, strict=True)))
    for i, a in enumerate(rows):
        for b in rows[:i]:
            masks.add(sum(1 << k for k in range(n) if a[k] == b[k]))
    tree = start_tree(n)
    for m in sort_non_fds(masks - {full}):
        synergized(tree, m, full & ~m)
    return [(",".join(names[i] for i in bits(lhs)), names[b], lhs.bit_count()) for lhs, rhs in tree.fds() for b in bits(rhs)]


def discover_by(df: DataFrame, key: str, columns: Sequence[str], max_group_rows: int = 2_000) -> DataFrame:
    """Dependencies within each value of a key column: one task per group, for groups of bounded size; larger groups raise."""
    names = list(columns)

    def run(group: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        if len(rows) > max_group_rows:
            raise ValueError(f"group {group[0]!r} has {len(rows)} rows; discover() it by itself")
        found = local_fds([rows[c].tolist() for c in names], len(names), names)
        return pd.DataFrame({key: [group[0]] * len(found), "lhs": [f[0] for f in found], "rhs": [f[1] for f in found], "lhs_size": [f[2] for f in found]})

    return df.select(key, *names).groupBy(key).applyInPandas(run, f"{key} {dict(df.dtypes)[key]}, lhs string, rhs string, lhs_size bigint")
