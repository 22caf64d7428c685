"""Discovery against brute force on random and hand-made tables; trees, induction, policy, covers and ranking."""

from __future__ import annotations

import itertools
import random

import pytest

from fdscope.discover import baselines, hybrid
from fdscope.discover.api import ALGORITHMS, choose, discover, exists_fd, local_fds
from fdscope.functions.attrset import bits, mask_of, names_of
from fdscope.operators import cover, ddm, induction, measures, policy, rank
from fdscope.operators.fdtree import ClassicFDTree, FDTree
from fdscope.plans import agree, partition, validate
from fdscope.plans.relation import encode, fragment, incompleteness


def brute_fds(rows: list[tuple], n: int, null_policy: str = "eq") -> list[tuple[int, int]]:
    def key(row, at, mask):
        return tuple(("null", at) if row[i] is None and null_policy == "neq" else row[i] for i in bits(mask))

    def holds(mask, a):
        seen: dict = {}
        for at, row in enumerate(rows):
            if seen.setdefault(key(row, at, mask), key(row, at, 1 << a)) != key(row, at, 1 << a):
                return False
        return True

    out = []
    for size in range(n):
        for c in itertools.combinations(range(n), size):
            m = mask_of(c)
            out += [(m, a) for a in range(n) if not m >> a & 1 and holds(m, a) and not any(b == a and s & ~m == 0 for s, b in out)]
    return sorted(out, key=lambda f: (f[0].bit_count(), f[0], f[1]))


def random_table(seed: int, n: int, rows: int, values: int, nulls: bool) -> list[tuple]:
    rng = random.Random(seed)
    return [tuple(None if nulls and rng.random() < 0.15 else rng.randint(0, values if c else 2) for c in range(n)) for _ in range(rows)]


def frame(spark, rows, n):
    return spark.createDataFrame(rows, ", ".join(f"a{i} int" for i in range(n)))


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("null_policy", ["eq", "neq"])
def test_all_algorithms_agree_with_brute_force(spark, seed, null_policy):
    rows = random_table(seed, 4, 25, 3 + seed, seed > 0)
    want = brute_fds(rows, 4, null_policy)
    rel = encode(frame(spark, rows, 4), null_policy)
    names = ALGORITHMS if seed == 1 else ("dynamic_hybrid", "agree_sorted")
    for name in names:
        assert discover(rel, name).fds == want, name


def test_options_change_work_not_answers(spark):
    rel = encode(frame(spark, random_table(9, 5, 60, 4, False), 5))
    want = hybrid.dynamic(rel)
    for options in ({"threshold": 0.1}, {"refine": "always"}, {"refine": "never"}, {"order": "cover"}, {"order": "none"}, {"staged_from": 0}, {"max_bytes": 0}, {"sample_rows": 5}):
        assert hybrid.dynamic(rel, **options).fds == want.fds, options
    assert all(f in want.fds for f in hybrid.dynamic(rel, max_lhs=2).fds)
    assert not hybrid.dynamic(rel, time_limit=0.0).complete
    assert measures.precision_recall(set(want.fds), set(baselines.exhaustive(rel).fds)) == (1.0, 1.0)


def test_small_and_degenerate_tables(spark):
    for rows in ([], [(1, 2, 3)], [(1, None, 3)] * 3, [(1, 1, 1), (1, 2, 1)], [(None, None, None), (None, None, 1)]):
        rel = encode(frame(spark, rows, 3))
        want = brute_fds(rows, 3)
        for name in ("dynamic_hybrid", "sampled_hybrid", "lattice", "agree_sorted", "exhaustive"):
            assert discover(rel, name).fds == want, (rows, name)


def test_encoding_keeps_equality_for_every_type(spark):
    df = spark.sql(
        """SELECT * FROM VALUES (1, true, date'2020-01-01', timestamp'2020-01-01 00:00:01', 1.5D, CAST('nan' AS DOUBLE), 'x', 'a long string value', 1.25, array(1, 2), map('k', 1)),
        (2, false, date'2020-01-02', timestamp'2020-01-01 00:00:02', -0.0D, CAST('nan' AS DOUBLE), '', 'another string value', 1.26, array(2), map('k', 2)),
        (2, null, null, null, 0.0D, null, null, null, null, null, null) AS t(i, b, d, ts, f, nan, s, long_s, dec, arr, m)"""
    )
    for mode in ("auto", "dense"):
        rel = encode(df, mode=mode)
        rows = rel.df.orderBy("_rid").collect()
        for i, name in enumerate(rel.names):
            values = [r[f"c{i}"] for r in rows]
            assert (values[0] == values[1]) == (name == "nan"), name
            assert (values[1] == values[2]) == (name in ("i", "f")), name
            if name not in ("i", "f"):
                assert values[2] == 0 and rows[2]["_nulls"] >> i & 1
    dense = encode(df.select("i", "long_s"), mode="dense").df
    assert sorted(r.c1 for r in dense.collect()) == [0, 1, 2]


def test_partitions(spark):
    rows = random_table(4, 4, 60, 3, False)
    rel = encode(frame(spark, rows, 4))

    def truth(mask):
        groups: dict = {}
        for r in rows:
            groups.setdefault(tuple(r[i] for i in bits(mask)), []).append(r)
        return groups

    for m, found in partition.cardinalities(rel, list(range(16))).items():
        sizes = [len(g) for g in truth(m).values()]
        assert found == (len(sizes), sum(n > 1 for n in sizes), sum(n for n in sizes if n > 1), max(sizes))
    direct = {r._rid for r in partition.stripped(rel, 0b0111).collect()}
    refined = partition.refine(partition.refine(partition.anchor(rel, 0b0001), 0b0001, 1), 0b0011, 2)
    assert {r._rid for r in refined.collect()} == direct == {r._rid for r in partition.product(partition.stripped(rel, 0b0011), partition.stripped(rel, 0b0101)).collect()}


def test_no_exchange_above_an_anchor(spark):
    rel = encode(frame(spark, random_table(4, 4, 200, 40, False), 4))
    rows = partition.anchor(rel, 0b0010)
    rows.count()
    plan = validate.verdict_plan(rel, [(0b0110, 0b1001), (0b1010, 0b0001)], rows, 0b0010)
    classes = plan._jdf.queryExecution().sparkPlan().toString()
    assert "Exchange" not in classes.split("InMemoryTableScan")[0].replace("Exchange hashpartitioning(gid", "")
    executed = plan._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0]
    assert executed.count("Exchange hashpartitioning") == 1  # of one row per candidate and task


def test_witnesses_refute(spark):
    rows = random_table(7, 5, 40, 2, False)
    rel = encode(frame(spark, rows, 5))
    truth = set(brute_fds(rows, 5))
    pairs = {sum(1 << i for i in range(5) if a[i] == b[i]) for a, b in itertools.combinations(rows, 2)}
    for v in validate.candidates(rel, [(m, 31 & ~m) for m in range(1, 31)]):
        for a in bits(v.rhs):
            valid = any(b == a and s & ~v.lhs == 0 for s, b in truth)
            assert valid != bool(v.invalid >> a & 1)
        for z in v.witnesses:
            assert z & v.lhs == v.lhs and v.rhs & ~z and z in pairs


def test_agree_sets_and_samples(spark):
    rows = random_table(5, 4, 30, 3, False)
    rel = encode(frame(spark, rows, 4))
    want: dict = {}
    for a, b in itertools.combinations(rows, 2):
        m = sum(1 << i for i in range(4) if a[i] == b[i])
        want[m] = want.get(m, 0) + 1
    want.pop(15, None)
    assert {r["mask"]: r["pairs"] for r in agree.agree_sets(rel).collect()} == want
    assert agree.neighbour_sample(rel).masks <= set(want)
    with pytest.raises(ValueError, match="pairs"):
        agree.agree_sets(rel, max_rows=10)


def test_trees():
    tree, classic = FDTree(5), ClassicFDTree(5)
    for t in (tree, classic):
        for lhs, rhs in ((0b00010, 0b00001), (0b00011, 0b01100), (0b11000, 0b00001)):
            t.add(lhs, rhs)
    assert tree.label_count() == 4 and classic.label_count() > 4
    assert tree.minimal_rhs(0b00110, 0b01001) == 0b01000
    assert dict(tree.subsets(0b00011, 0b11111)) == {0b00010: 0b00001, 0b00011: 0b01100}
    assert sorted(p for p, _ in tree.supersets(0b00010)) == [0b00010, 0b00011]
    assert sorted(classic.find_generalisations(0b11010, 0)) == [0b00010, 0b11000]
    tree.remove(0b11000, 0b00001)
    assert [n.path for n in tree.nodes_at(2)] == [0b00011]


def test_induction_kinds_and_orders_agree():
    rng = random.Random(2)
    for n in (4, 6):
        masks = [rng.randrange((1 << n) - 1) for _ in range(25)]
        results = [induction.induce(masks, n, kind, order).fds() for kind in ("synergized", "classic") for order in ("sorted", "cover", "none")]
        assert all(r == results[0] for r in results)
        for lhs, rhs in results[0]:  # nothing contradicts a non-FD
            assert all(lhs & ~m or not rhs & ~m for m in masks)


def test_ids_stay_consistent(spark):
    rel = encode(frame(spark, random_table(3, 5, 80, 5, False), 5))
    manager, tree = ddm.DataManager(rel, least_classes=2), induction.start_tree(5)
    for m in (0b00001, 0b00110, 0b01010):
        induction.synergized(tree, m, 31 & ~m)
        assert manager.check_consistent(tree)
    manager.update(tree.nodes_at(1))
    induction.synergized(tree, 0b00011, 0b11100, 1)
    assert manager.check_consistent(tree)
    manager.close()


def test_policy():
    assert policy.ratio(policy.efficiency(1, 1), policy.inefficiency(2, 5)) == pytest.approx(2.5)
    assert not policy.should_refine(2, 1.0, 0.4) and policy.should_refine(2, 1.0, 0.3) and not policy.should_refine(1, 1.0, 0.1)
    assert policy.ratio(0.5, policy.inefficiency(2, 3)) == pytest.approx(0.75)
    assert not policy.should_refine(3, 1.0, policy.inefficiency(4, 0)) and not policy.should_refine(3, 1.0, 0.1, policy="never")


def test_covers():
    fds = [(0b0001, 0b0010), (0b0010, 0b0100), (0b0001, 0b0100), (0b0011, 0b1000)]
    small = cover.canonical(fds)
    assert small == [(0b0001, 0b1010), (0b0010, 0b0100)] and cover.is_canonical(small) and cover.equivalent(fds, small)
    assert not cover.is_nonredundant(fds) and not cover.is_left_reduced(fds) and cover.implies(fds, (0b0001, 0b1111))
    assert cover.canonical(small) == small and cover.occurrences(small) == 5
    assert cover.keys_of(small, 4) == [0b0001] and cover.violates_bcnf(small, 4) == [(0b0010, 0b0100)]
    assert cover.decompose(small, 4) == [0b0110, 0b1011]
    rng = random.Random(1)
    for _ in range(40):
        some = [(rng.randrange(64), 1 << rng.randrange(6)) for _ in range(8)]
        c = cover.canonical(some)
        assert cover.equivalent(some, c) and cover.is_canonical(c)


def test_ranking(spark):
    rows = [(1, "a", None, 5), (1, "a", None, 5), (2, "b", "x", 5), (2, "b", "x", 5), (3, "c", None, 5)]
    rel = encode(spark.createDataFrame(rows, "k int, v string, w string, one int"))
    counts = {(lhs, i): c for lhs, i, *c in rank.redundancy_counts(rel, [(0b0001, 0b0110), (0, 0b1000), (0b0100, 0b1000)])}
    assert counts == {(1, 1): [4, 4, 4], (1, 2): [4, 2, 2], (0, 3): [5, 5, 5], (4, 3): [5, 5, 2]}
    r = rank.dataset_redundancy(rel, [(0b0001, 0b0110), (0b0010, 0b0001), (0, 0b1000)]).first()
    assert (r.n_values, r.red_with_null, r.red) == (20, 4 * 3 + 5, 4 * 2 + 2 + 5)
    full = hybrid.dynamic(rel).left_reduced()
    assert rank.dataset_redundancy(rel, full).first() == rank.dataset_redundancy(rel, cover.canonical(full, reduced=True)).first()
    assert incompleteness(spark.createDataFrame(rows, "k int, v string, w string, one int")).first()[:] == (3, 1, 3)


def test_fragments_and_choice(spark):
    rel = encode(frame(spark, random_table(8, 5, 50, 3, False), 5))
    part = fragment(rel, ["a3", "a1"])
    assert part.names == ["a3", "a1"] and hybrid.dynamic(part).fds == baselines.exhaustive(part).fds
    assert choose(rel) == "dynamic_hybrid" and choose(rel, max_lhs=1) == "lattice"
    assert exists_fd(rel, 4) == bool(baselines.exhaustive(rel).fds)
    assert local_fds([[1, 1, 2], [3, 3, 4]], 2, ["x", "y"]) == [("x", "y", 1), ("y", "x", 1)]
    assert names_of(0b101, ["p", "q", "r"]) == "p,r"
    assert measures.pir(10, 4) == pytest.approx(0.6) and measures.mir(10, 4) == pytest.approx(0.6)


def test_times_without_a_zone_in_a_zone_with_gaps(spark):
    zone = spark.conf.get("spark.sql.session.timeZone")
    try:
        spark.conf.set("spark.sql.session.timeZone", "America/New_York")
        df = spark.sql("SELECT * FROM VALUES (timestamp_ntz'2024-03-10 02:30:00', 1), (timestamp_ntz'2024-03-10 03:30:00', 2), (timestamp_ntz'2024-03-10 03:30:00.000001', 3), (timestamp_ntz'1969-12-31 23:59:59.5', 4) AS t(ts, v)")
        rel = encode(df)
        assert len({r.c0 for r in rel.df.collect()}) == 4
        assert (0b01, 1) in hybrid.dynamic(rel).fds
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)


def test_cut_searches_say_so(spark):
    rel = encode(frame(spark, random_table(1, 5, 14, 4, False), 5))
    want = hybrid.dynamic(rel)
    deepest = max(lhs.bit_count() for lhs, _ in want.fds)
    for name in ("dynamic_hybrid", "sampled_hybrid", "lattice"):
        for most in (0, 1, deepest):
            found = discover(rel, name, max_lhs=most)
            assert found.fds == [f for f in want.fds if f[0].bit_count() <= most]
            assert found.complete or most < 5
        assert not discover(rel, name, max_lhs=0).complete and discover(rel, name).complete


def test_hashes_that_clash_are_not_taken(spark, monkeypatch):
    from pyspark.sql import functions as F

    from fdscope.plans import relation

    df = spark.createDataFrame([(f"a long value {i % 7}", i) for i in range(20)], "s string, i int")
    monkeypatch.setattr(relation, "hashed_code", lambda c, seed: F.lit(5).cast("long"))
    rel = encode(df)
    assert rel.kinds == ["dense", "native"] and sorted({r.c0 for r in rel.df.collect()}) == list(range(1, 8))


def test_chance_collisions_of_the_sieve(spark, monkeypatch):
    """With a hash of two values nearly all classes share one; verdicts stay exact."""
    from fdscope.plans import partition

    rows = random_table(7, 4, 40, 3, False)
    rel = encode(frame(spark, rows, 4))
    truth = set(brute_fds(rows, 4))
    plain = partition.combined
    monkeypatch.setattr(validate, "combined", lambda mask, which="h": f"(({plain(mask, which)}) & 1)")
    for v in validate.candidates(rel, [(m, 15 & ~m) for m in (0b0001, 0b0011, 0b0110, 0b0111, 0b1110)]):
        for a in bits(v.rhs):
            assert any(b == a and s & ~v.lhs == 0 for s, b in truth) != bool(v.invalid >> a & 1)


def test_more_columns_than_one_mask_word(spark):
    n = 70
    rows = [tuple((r * (i + 1)) % (2 + i % 5) for i in range(n - 1)) + (r,) for r in range(12)]
    rel = encode(frame(spark, rows, n))
    assert rel.null_words == ["_nulls", "_nulls_1"]
    found = {f for f in discover(rel, "agree_sorted").fds if f[0].bit_count() <= 1}
    assert set(discover(rel, max_lhs=1).fds) == found and (1 << n - 1, 0) in found
    assert rank.dataset_redundancy(rel, [(1, 1 << 65)]).first().red == 12


def test_worked_examples():
    # a new left side shares the path that is there; what is below the controlled level takes over its id
    tree = FDTree(6)
    tree.add(0b000011, 0b000100)
    tree.root.children[0].children[1].id = 9
    made = tree.add(0b001011, 0b000100, 2)
    assert made.id == 9 and made.path == 0b001011 and tree.add(0b100000, 1, 2).id == 6
    # one non-dependency against one right side gives one longer left side an outside attribute; against two it also gives each the other
    tree = FDTree(4)
    tree.add(0b0001, 0b0010)
    assert induction.synergized(tree, 0b0001, 0b1110) == 1 and tree.fds() == [(0b0101, 0b0010), (0b1001, 0b0010)]
    tree = FDTree(4)
    tree.add(0b0001, 0b0110)
    assert induction.synergized(tree, 0b0001, 0b1110) == 2
    assert tree.fds() == [(0b0011, 0b0100), (0b0101, 0b0010), (0b1001, 0b0110)]
