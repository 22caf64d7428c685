"""Candidates tested on whole classes against brute force, and how many jobs that takes."""

from __future__ import annotations

import random
from collections import Counter
from itertools import combinations

import numpy as np
import pytest

from fdscope.discover.api import discover
from fdscope.functions.attrset import bits
from fdscope.operators.ddm import DataManager
from fdscope.plans import classes, validate
from fdscope.plans.partition import anchor
from fdscope.plans.relation import encode


@pytest.fixture
def small_parts(monkeypatch):
    """Every relation is dealt into parts."""
    monkeypatch.setattr(classes, "DEALT_FROM", 1)
    monkeypatch.setattr(classes, "DEAL_VALUES", 20)
    monkeypatch.setattr(classes, "PART_ROWS", 50)


@pytest.fixture(scope="module")
def data(spark):
    rng = random.Random(6)
    rows = [(n // 2, rng.randrange(60), rng.randrange(40), None if n % 9 == 0 else n // 2 % 5, rng.randrange(3), n % 50 // 10) for n in range(600)]
    return rows, encode(spark.createDataFrame(rows, "a long, b long, c long, d long, e long, f long"))


def violated(rows, lhs, rhs):
    seen, bad = {}, 0
    for r in rows:
        first = seen.setdefault(tuple(r[i] for i in bits(lhs)), r)
        bad |= sum(1 << i for i in bits(rhs) if r[i] != first[i])
    return bad


def test_verdicts_and_witnesses_equal_brute_force_without_a_sieve(spark, data, small_parts, monkeypatch):
    rows, rel = data
    manager = DataManager(rel)
    agreed = {sum(1 << i for i in range(6) if x[i] == y[i]) for x, y in combinations(rows, 2)}
    pairs = [(lhs, 63 & ~lhs) for lhs in range(1, 63) if lhs & 7]  # a, b and c deal rows
    monkeypatch.setattr(validate, "_batch", None)  # candidates are not dealt out one by one
    held = anchor(rel, 2)
    for given, base, fixed in ((pairs, None, 0), ([p for p in pairs if p[0] & 2], held, 2)):
        for v, (lhs, rhs) in zip(validate.candidates(rel, given, base, fixed), given, strict=True):
            assert (v.lhs, v.rhs, v.invalid) == (lhs, rhs, violated(rows, lhs, rhs))
            assert set(v.witnesses) <= agreed and all(w & lhs == lhs for w in v.witnesses)
            assert not v.invalid & ~sum({1 << i for w in v.witnesses for i in bits(rhs & ~w)})
    held.unpersist()
    manager.close()


@pytest.mark.parametrize("name", ["dynamic_hybrid", "sampled_hybrid", "lattice"])
def test_discovery_on_parts_finds_the_same(data, small_parts, name, monkeypatch):
    rows, rel = data
    want = {(lhs, a) for a in range(6) for lhs in range(64) if not lhs >> a & 1 and not violated(rows, lhs, 1 << a) and all(violated(rows, lhs & ~(1 << i), 1 << a) for i in bits(lhs))}
    monkeypatch.setattr(validate, "SHARE_ROWS", 1)
    found = discover(rel, name, **({} if name == "lattice" else {"staged_from": 0}))
    assert found.complete and set(found.fds) == want


def test_figures_count_classes(data, small_parts):
    rows, rel = data
    DataManager(rel).close()
    masks = [m for m in range(1, 64) if m & 7]
    for mask, got in classes.figures(rel, masks).items():
        sizes = Counter(tuple(r[i] for i in bits(mask)) for r in rows).values()
        assert got == (len(sizes), sum(w > 1 for w in sizes), sum(w for w in sizes if w > 1), max(sizes)), mask


def test_classes_of_one_hash_are_told_apart(monkeypatch):
    rng = np.random.default_rng(3)
    columns = [rng.integers(0, 30, 400), rng.integers(0, 4, 400), rng.integers(0, 2, 400), rng.integers(0, 30, 400) * 0]
    columns[3] = columns[0] * 7
    monkeypatch.setattr(classes._Part, "hashed", lambda self, i: (self.columns[i] % 3).astype(np.uint64))
    rows = list(zip(*(c.tolist() for c in columns), strict=True))
    asked = [(at, lhs, 15 & ~lhs) for at, lhs in enumerate(range(1, 15))]
    found = Counter()
    for at, mask in classes._refuting([asked], 4, 0, columns):
        assert asked[at][1] & ~mask == 0
        found[at] |= asked[at][2] & ~mask
    assert all(found[at] == violated(rows, lhs, rhs) for at, lhs, rhs in asked)
    for at, ndv, *_ in classes._counted([asked], 0, columns):
        assert ndv == len({tuple(r[i] for i in bits(asked[at][1])) for r in rows})
