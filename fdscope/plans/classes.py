"""Candidates tested on whole classes, many of them in one pass over the rows.

Rows are dealt into parts by the values of one attribute, so that every class of a left side with that attribute lies within one part; the copies that move are as many as such
attributes, not as candidates. A part is held by one task as columns of codes. Per candidate its rows are ordered by a hash of the left side, and neighbours of one hash are compared:
if no such two differ in a right-side attribute, that attribute is constant in each hash, hence in each class. Those that differ are compared on the left side
as well, so that only real pairs refute; where rows of one hash turn out to be of several classes, they are ordered by their values instead. Both answers are exact.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from functools import partial
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.util import inheritable_thread_target

from fdscope.functions.attrset import WORD, bits, code, row_mask, word_names
from fdscope.plans.relation import RID, Relation

#: Rows from which on a relation is dealt into parts, rows of a part, and rows of one class that a task may hold.
DEALT_FROM, PART_ROWS, CLASS_ROWS = 20_000, 400_000, 2_000_000
#: Values that an attribute must have for rows to be dealt by it, and copies of rows that one job moves.
DEAL_VALUES, MOVED_ROWS = 256, 40_000_000
#: Independent jobs that run at the same time.
AT_A_TIME = 8
#: Pairs per candidate and violated attribute whose agree sets a task makes, and agree sets it returns per candidate and set of refuted attributes.
PAIRS, KEPT = 2_048, 8

Candidate = tuple[int, int, int]  # its number, left side, right side


def deals(rel: Relation, attribute: int) -> bool:
    """Do the attribute's classes fit in tasks, and are they enough for many?"""
    ndv, _, _, largest = rel.singles[1 << attribute]
    return ndv >= DEAL_VALUES and largest <= CLASS_ROWS


def grouped(rel: Relation, candidates: Sequence[Candidate]) -> tuple[list[tuple[int, list[Candidate]]], list[Candidate]]:
    """Few attributes that deal rows for the candidates, each with its candidates, and those without such an attribute."""
    usable = [a for a in range(rel.n) if deals(rel, a)]
    left, out = list(candidates), []
    while left:
        serves = {a: sum(lhs >> a & 1 for _, lhs, _ in left) for a in usable}
        best = max(usable, key=lambda a: (serves[a], rel.singles[1 << a][0], -a), default=None)
        if best is None or not serves[best]:
            break
        out.append((best, [c for c in left if c[1] >> best & 1]))
        left = [c for c in left if not c[1] >> best & 1]
    return out, left


def _tasks(rel: Relation) -> int:
    return rel.df.sparkSession.sparkContext.defaultParallelism


def dealt(rel: Relation, rows: DataFrame, by: Sequence[str], share: int = 1) -> DataFrame:
    """_part, c0 ..: rows once per column of `by`, in partitions numbered by place in `by` and hash of that column's value. share: one of so many values only."""
    per = max(_tasks(rel), -(-rel.n_rows // share // PART_ROWS))
    parts = [f"{g * per} + pmod(xxhash64('part', {c}), {per})" for g, c in enumerate(by)]
    at = parts[0] if len(by) == 1 else f"explode(array({', '.join(parts)}))"
    if share > 1:  # rows that no column deals go before anything is made of them
        chosen = [f"pmod(xxhash64('share', {c}), {share}) = 0" for c in by]
        rows = rows.where(" OR ".join(chosen))
        if len(by) > 1:
            at = f"explode(array_compact(array({', '.join(f'CASE WHEN {w} THEN {p} END' for w, p in zip(chosen, parts, strict=True))})))"
    once = rows.selectExpr(*rel.codes, f"{at} AS _at")
    return once.selectExpr(f"CAST(_at div {per} AS INT) AS _part", "CAST(_at AS INT) AS _at", *rel.codes).repartitionById(per * len(by), F.col("_at")).drop("_at")


def refuted(rel: Relation, rows: DataFrame, groups: Sequence[tuple[str, Sequence[Candidate]]], share: int = 1, in_place: bool = False) -> list[tuple[int, int]]:
    """(candidate's number, agree set) of pairs of rows that refute candidates: at least one for every attribute that is violated within a part. Each group's column is one of
    its left sides', or else the row id, which only tells what some rows refute. in_place: one group, whose classes each lie within one partition of `rows` already."""
    if in_place:  # partitions put together keep whole classes
        moved = rows.selectExpr("0 AS _part", *rel.codes).coalesce(max(_tasks(rel), -(-rel.n_rows // PART_ROWS)))
    else:
        moved = dealt(rel, rows, [by for by, _ in groups], share)
    words = word_names("mask", rel.n)
    found = moved.mapInArrow(partial(_per_part, partial(_refuting, [list(c) for _, c in groups], rel.n)), "at int, " + ", ".join(f"{w} long" for w in words))
    out = {(r["at"], row_mask(r, "mask", rel.n)) for r in found.collect()}  # bounded by candidates, parts and KEPT
    return sorted(out, key=lambda x: (x[0], -x[1].bit_count(), x[1]))


def figures(rel: Relation, masks: Sequence[int]) -> dict[int, tuple[int, int, int, int]]:
    """mask -> (ndv, classes, size, largest) of sets that each have an attribute that deals rows."""
    groups, rest = grouped(rel, [(at, m, 0) for at, m in enumerate(masks)])
    if rest:
        raise ValueError("sets without an attribute that deals rows")
    out = {}
    for some in jobs(rel, groups):
        moved = dealt(rel, rel.df, [code(a) for a, _ in some])
        per = moved.mapInArrow(partial(_per_part, partial(_counted, [c for _, c in some])), "at int, ndv long, classes long, size long, largest long")
        whole = per.groupBy("at").agg(*(F.sum(c).alias(c) for c in ("ndv", "classes", "size")), F.max("largest").alias("largest"))
        out |= {masks[r["at"]]: (r["ndv"], r["classes"], r["size"], r["largest"]) for r in whole.collect()}
    return out


def jobs(rel: Relation, groups: Sequence) -> Iterator[Sequence]:
    """The groups of one job after another: so many that their copies of the rows stay within MOVED_ROWS."""
    step = max(1, MOVED_ROWS // max(1, rel.n_rows))
    for at in range(0, len(groups), step):
        yield groups[at : at + step]


def together(rel: Relation, work: Callable[[Any], Any], items: Sequence) -> list:
    """Results of independent jobs on a relation, in order; as many at a time as `jobs` would put into one, for small jobs leave cores idle."""
    width = min(len(items), AT_A_TIME, max(1, MOVED_ROWS // max(1, rel.n_rows)))
    if width < 2:
        return [work(x) for x in items]
    with ThreadPoolExecutor(width) as pool:
        # the threads see the caller's job group, so that a time limit reaches their jobs
        futures = [pool.submit(inheritable_thread_target(rel.df.sparkSession)(work), x) for x in items]
        return [f.result() for f in futures]


def _per_part(test: Callable, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One partition's rows, all together, through a test of its part."""
    table = [b for b in batches if b.num_rows]
    if not table:
        return
    held = pa.Table.from_batches(table)
    del table
    part = held.column(0)[0].as_py()
    columns = []
    for i in range(1, held.num_columns):
        columns.append(held.column(i).to_numpy())
    found = test(part, columns)
    if found:
        kinds = [pa.int32(), *[pa.int64()] * (len(found[0]) - 1)]
        arrays = [pa.array([row[j] for row in found], kinds[j]) for j in range(len(kinds))]
        names = ["at", *word_names("mask", len(columns))] if test.func is _refuting else ["at", "ndv", "classes", "size", "largest"]
        yield pa.RecordBatch.from_arrays(arrays, names)


class _Part:
    """Rows of a part, ordered by the hash of any attribute set."""

    def __init__(self, columns: list[np.ndarray]):
        self.columns, self.rows = columns, len(columns[0])
        self.hashes: dict[int, np.ndarray] = {}
        self.width = np.uint64(max(1, self.rows.bit_length()))
        self.numbers = np.arange(self.rows, dtype=np.uint64)

    def hashed(self, i: int) -> np.ndarray:
        if i not in self.hashes:
            z = self.columns[i].view(np.uint64) + np.uint64((i + 1) * 0x9E3779B97F4A7C15 % (1 << 64))
            z = (z ^ z >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
            z = (z ^ z >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
            self.hashes[i] = z ^ z >> np.uint64(31)
        return self.hashes[i]

    def ordered(self, mask: int) -> tuple[np.ndarray, np.ndarray]:
        """Row numbers by hash, and the bits of the hash that a word holds beside a row number."""
        h = np.zeros(self.rows, np.uint64)
        for i in bits(mask):
            h ^= self.hashed(i)
        h <<= self.width
        h |= self.numbers
        h.sort()
        return (h & np.uint64((1 << int(self.width)) - 1)).astype(np.int64), h >> self.width

    def agree(self, mask: int, one: np.ndarray, other: np.ndarray) -> np.ndarray:
        same = np.ones(len(one), bool)
        for i in bits(mask):
            same &= self.columns[i][one] == self.columns[i][other]
        return same

    def by_value(self, mask: int, rows: np.ndarray) -> np.ndarray:
        return rows[np.lexsort([self.columns[i][rows] for i in bits(mask)])] if mask else rows


def _refuting(groups: list[list[Candidate]], n: int, part: int, columns: list[np.ndarray]) -> list[tuple[int, ...]]:
    held, out = _Part(columns), []
    for at, lhs, rhs in groups[part]:
        order, key = held.ordered(lhs)
        next_ = np.flatnonzero(key[1:] == key[:-1])
        one, other = order[next_], order[next_ + 1]
        differ = {a: held.columns[a][one] != held.columns[a][other] for a in bits(rhs)}
        differ = {a: d for a, d in differ.items() if d.any()}
        if not differ:
            continue
        some = np.flatnonzero(np.logical_or.reduce(list(differ.values())))
        real = held.agree(lhs, one[some], other[some])
        pairs = [_few(one[some[real]], other[some[real]], d[some[real]]) for d in differ.values()]
        if not real.all():  # chance put several classes in one hash: these by value
            mixed = held.by_value(lhs, order[np.isin(key, key[next_[some[~real]]])])
            one, other = mixed[:-1], mixed[1:]
            same = held.agree(lhs, one, other)
            one, other = one[same], other[same]
            pairs += [_few(one, other, held.columns[a][one] != held.columns[a][other]) for a in differ]
        one, other = (np.concatenate(side) for side in zip(*pairs, strict=True))
        out += [(at, *words) for words in _agree_sets(held, n, rhs, one, other)]
    return out


def _few(one: np.ndarray, other: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """At most PAIRS of those pairs, spread over all of them."""
    chosen = np.flatnonzero(which)
    chosen = chosen[:: max(1, -(-len(chosen) // PAIRS))]
    return one[chosen], other[chosen]


def _agree_sets(held: _Part, n: int, rhs: int, one: np.ndarray, other: np.ndarray) -> list[tuple[int, ...]]:
    """Words of the agree sets of these pairs, the largest KEPT for each set of refuted attributes."""
    words = np.zeros((len(one), len(word_names("", n))), np.int64)
    for i in range(n):
        words[:, i // WORD] |= (held.columns[i][one] == held.columns[i][other]).astype(np.int64) << i % WORD
    masks = {sum(w << WORD * k for k, w in enumerate(row)): tuple(row) for row in np.unique(words, axis=0).tolist()}
    out, taken = [], {}
    for mask in sorted(masks, key=lambda m: (-m.bit_count(), m)):
        killed = rhs & ~mask
        taken[killed] = taken.get(killed, 0) + 1
        if killed and taken[killed] <= KEPT:
            out.append(masks[mask])
    return out


def _counted(groups: list[list[Candidate]], part: int, columns: list[np.ndarray]) -> list[tuple[int, ...]]:
    held, out = _Part(columns), []
    for at, mask, _ in groups[part]:
        order, key = held.ordered(mask)
        again = key[1:] == key[:-1]
        next_ = np.flatnonzero(again)
        if not (same := held.agree(mask, order[next_], order[next_ + 1])).all():
            mixed = np.isin(key, key[next_[~same]])
            order[mixed] = held.by_value(mask, order[mixed])  # whole hashes, so they fill the places they leave
            again = held.agree(mask, order[:-1], order[1:])
        sizes = np.diff(np.flatnonzero(np.concatenate(([True], ~again, [True]))))
        big = sizes[sizes >= 2]
        out.append((at, len(sizes), len(big), int(big.sum()), int(sizes.max())))
    return out
