"""Near copies against brute force on all pairs."""

from __future__ import annotations

import itertools
import random

import numpy as np
import pytest

from fdscope.llm import near_copies

SCHEMA = "doc_id long, text string, lang string, sketch int"


def _jaccard(a: str, b: str, words: int = 5) -> float:
    def own(text: str) -> set[tuple[str, ...]]:
        w = text.lower().split()
        return {tuple(w[i : i + words]) for i in range(max(1, len(w) - words + 1))} if w else set()

    x, y = own(a), own(b)
    return len(x & y) / max(1, len(x | y))


@pytest.fixture(scope="module")
def corpus() -> list[tuple]:
    rng = random.Random(3)
    rows, n = [], 0
    for _ in range(60):
        base = [f"w{rng.randrange(4000)}" for _ in range(rng.randrange(60, 300))]
        rows.append((n, " ".join(base), "x", 1))
        for share in (0.005, 0.015, 0.02, 0.08):
            n += 1
            rows.append((n, " ".join(f"q{rng.randrange(10**6)}" if rng.random() < share else w for w in base), "x", 1))
        n += 1
    return rows


def test_pairs_against_brute_force(spark, corpus):
    docs = spark.createDataFrame(corpus, SCHEMA)
    texts = {r[0]: r[1] for r in corpus}
    near = {(a, b) for a, b in itertools.combinations(texts, 2) if texts[a] != texts[b] and _jaccard(texts[a], texts[b]) >= 0.8}
    pairs = near_copies.near_pairs(near_copies.with_sketches(docs).select("doc_id", "sketch"), docs)
    got = {(r.a, r.b) for r in pairs.collect()}
    assert len(near) > 80
    assert all(_jaccard(texts[a], texts[b]) >= 0.8 for a, b in got)
    # the first of a group may stand for its members, so what counts is which texts end in one group
    parent = {d: d for d in texts}

    def root(x: int) -> int:
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in got:
        x, y = root(a), root(b)
        parent[max(x, y)] = min(x, y)
    assert sum(root(a) == root(b) for a, b in near) >= 0.9 * len(near)


def test_one_of_each_group(spark, corpus):
    rows = [*corpus, corpus[0], (9001, None, None, None), (9002, "", "x", 1), (9003, "one two three", "x", 1), (9004, "One  two three", "x", 1), (None, "lost", "x", 1), (None, "lost", "x", 1)]
    docs = spark.createDataFrame(rows, SCHEMA)
    kept = near_copies.one_of_each_group(docs)
    assert kept.columns == docs.columns
    got = kept.collect()
    ids = [r.doc_id for r in got]
    assert sorted(i for i in ids if i is not None and i > 9000) == [9001, 9003] and ids.count(None) == 1
    assert len([i for i in ids if i is not None]) == len({i for i in ids if i is not None})
    texts = {r[0]: r[1] for r in corpus}
    left = [i for i in ids if i in texts]
    for d in set(texts) - set(left):  # nothing goes that has no near copy
        assert max(_jaccard(texts[d], texts[e]) for e in texts if e != d) >= 0.8
    assert sum(_jaccard(texts[a], texts[b]) >= 0.8 for a, b in itertools.combinations(left, 2)) <= 6
    assert near_copies.one_of_each_group(docs.limit(0)).collect() == []


def test_slices_give_the_same_links():
    rng = np.random.default_rng(5)
    subs = rng.integers(0, 1 << 32, 300)
    subs = np.concatenate([subs, subs ^ (1 << rng.integers(0, 32, 300)), subs])
    ids = rng.permutation(len(subs))
    for value in range(16):
        whole, cut = (set(zip(*(x.tolist() for x in near_copies.links_in_slice(subs, ids, 4, value, most)), strict=True)) for most in (4_000_000, 500))
        assert whole == cut


def test_links_name_all_that_meet():
    rng = np.random.default_rng(12)
    base = rng.integers(0, 1 << 32, 60)
    subs = np.unique(np.concatenate([base, *(base ^ (1 << rng.integers(0, 32, 60)) ^ (1 << rng.integers(0, 32, 60)) for _ in range(6))]))
    ids = rng.permutation(len(subs))
    for value in range(16):
        met = {(min(p), max(p)) for x, y in near_copies.pairs_in_slice(subs, ids, ids, 4, value) for p in zip(x.tolist(), y.tolist(), strict=True)}
        a, b, cluster = near_copies.links_in_slice(subs, ids, 4, value)
        assert set(zip(a.tolist(), b.tolist(), strict=True)) <= met
        assert {*a.tolist(), *b.tolist()} == {i for p in met for i in p} and len(a) <= len({*a.tolist(), *b.tolist()})
        place = {i: c for x in (a, b) for i, c in zip(x.tolist(), cluster.tolist(), strict=True)}
        assert all(place[x] == place[y] for x, y in met) and all(c <= i for i, c in place.items())


def test_similarity_is_exact(spark):
    a, b = "a b c d e f g h", "a b c d e f g x"
    sets = {r.doc_id: r.shingles for r in near_copies.with_shingles(spark.createDataFrame([(1, a), (2, b), (3, None)], "doc_id long, text string")).collect()}
    pair = spark.createDataFrame([(sets[1], sets[2])], "set_a array<long>, set_b array<long>")
    assert pair.select(near_copies.similarity().alias("s")).first().s == pytest.approx(_jaccard(a, b))
    assert sets[3] == [] and len(near_copies.shingles(b"a b")) == 1


def test_template_family_against_brute_force(spark):
    """Documents about 0.7 alike overshadow each other's near copies: whatever meets must be compared, not only with the smallest that is there."""
    rng = random.Random(11)
    template = [f"t{rng.randrange(5000)}" for _ in range(300)]
    rows: list[tuple] = []

    def changed(words: list[str], places: int) -> list[str]:
        out = list(words)
        for at in rng.sample(range(len(words)), places):
            out[at] = f"q{rng.randrange(10**9)}"
        return out

    late = []
    for n in range(400):
        words = changed(template, 6)
        rows.append((n, " ".join(words), "x", 1))
        if n % 8 == 0:
            late.append(changed(words, 3))
    rows += [(1000 + i, " ".join(w), "x", 1) for i, w in enumerate(late)]
    docs = spark.createDataFrame(rows, SCHEMA)
    texts = {r[0]: r[1] for r in rows}
    marked = near_copies.with_sketches(docs).select("doc_id", "sketch").collect()
    subs = {r.doc_id: np.array(r.sketch, np.int64).view(np.uint32) for r in marked}
    sketches = {r.doc_id: np.array(r.sketch, np.int64).view(np.uint64) for r in marked}
    parent = {d: d for d in texts}

    def root(x: int) -> int:
        while parent[x] != x:
            x = parent[x]
        return x

    for r in near_copies.near_pairs(near_copies.with_sketches(docs).select("doc_id", "sketch"), docs).collect():
        assert _jaccard(texts[r.a], texts[r.b]) >= 0.8
        x, y = root(r.a), root(r.b)
        parent[max(x, y)] = min(x, y)
    expected = 0
    for a, b in itertools.combinations(sorted(texts), 2):
        meet = (np.bitwise_count(subs[a] ^ subs[b]) <= near_copies.TABLE_RADIUS).any()
        within = np.bitwise_count(sketches[a] ^ sketches[b]).sum() <= int(near_copies.MOST_DIFFERING * near_copies.SKETCH_WORDS * 64)
        if meet and within and _jaccard(texts[a], texts[b]) >= 0.8:
            expected += 1
            assert root(a) == root(b), (a, b)
    assert expected > 40


def test_second_pass_pairs_all_of_different_components():
    rng = np.random.default_rng(8)
    subs = rng.integers(0, 1 << 32, 60)
    subs = np.concatenate([subs, subs ^ (1 << rng.integers(0, 32, 60)), subs, subs ^ (1 << rng.integers(0, 32, 60))])
    ids, groups = rng.permutation(len(subs)), rng.integers(0, 90, len(subs))
    want = {(min(ids[i], ids[j]), max(ids[i], ids[j])) for i, j in itertools.combinations(range(len(subs)), 2) if groups[i] != groups[j] and int(subs[i] ^ subs[j]).bit_count() <= 2}
    for most in (4_000_000, 40):
        got = {(min(a, b), max(a, b)) for value in range(16) for x, y in near_copies.pairs_in_slice(subs, ids, groups, 4, value, most) for a, b in zip(x.tolist(), y.tolist(), strict=True)}
        assert got == want


def test_smallest_holder_hides_no_pair(spark):
    """One sketch for all, so that all meet: near copies that are unlike the smallest holder, and a chain of which its first link alone holds to the smallest."""
    base = [f"w{i}" for i in range(200)]
    other = lambda words, begin, n: [*words[:begin], *(f"{begin}x{i}" for i in range(n)), *words[begin + n :]]
    texts = {1: base, 2: other(base, 20, 50), 3: other(other(base, 20, 50), 100, 8), 4: other(base, 150, 15), 5: other(other(base, 150, 15), 110, 15)}
    docs = spark.createDataFrame([(d, " ".join(w), "x", 1) for d, w in texts.items()], SCHEMA)
    near = {(a, b) for a, b in itertools.combinations(texts, 2) if _jaccard(" ".join(texts[a]), " ".join(texts[b])) >= 0.8}
    assert near == {(1, 4), (2, 3), (4, 5)}
    sketches = spark.createDataFrame([(d, list(range(near_copies.SKETCH_WORDS))) for d in texts], "doc_id long, sketch array<long>")
    assert {(r.a, r.b) for r in near_copies.near_pairs(sketches, docs).collect()} == near


def test_near_copy_of_a_member_that_is_not_the_smallest(spark, monkeypatch):
    """11 and 12 are a group by their fingerprints; 13 is a near copy of 12, not of 11, and 14 of 13: one group. 15 has the words of 12 in their order, but another id."""
    base = [f"w{i}" for i in range(200)]
    other = lambda words, begin, n: [*words[:begin], *(f"{begin}x{i}" for i in range(n)), *words[begin + n :]]
    texts = {11: base, 12: other(base, 20, 50), 13: other(other(base, 20, 50), 100, 8), 14: other(other(other(base, 20, 50), 100, 8), 150, 6)}
    texts |= {15: texts[12], 16: [f"other{i}" for i in range(90)]}
    joined = {d: " ".join(w) for d, w in texts.items()}
    own = near_copies.simhash_ball.fingerprint
    far = {joined[d].encode(): f for d, f in ((11, 0), (12, 1), (13, 0xFFFF << 40), (14, 0xFFFF << 20), (16, 0xFFFFF))}
    assert _jaccard(joined[11], joined[12]) < 0.8 > _jaccard(joined[11], joined[13]) and _jaccard(joined[12], joined[13]) >= 0.8 <= _jaccard(joined[13], joined[14])

    def marked(docs):
        rows = [(r.doc_id, far.get((r.text or "").encode(), own((r.text or "").encode()))) for r in docs.collect()]
        sketched = [(d, f, [7] * near_copies.SKETCH_WORDS, near_copies.set_key(near_copies.shingles(joined[d].encode()))) for d, f in rows]
        return spark.createDataFrame(sketched, "doc_id long, fp long, sketch array<long>, key binary")

    monkeypatch.setattr(near_copies, "with_sketches", marked)
    docs = spark.createDataFrame([(d, t, "x", 1) for d, t in joined.items()], SCHEMA)
    assert sorted(r.doc_id for r in near_copies.one_of_each_group(docs).collect()) == [11, 16]


def test_unsettled_places_hold_all_that_meet(spark):
    """Whatever two meet and are of different components meet again in a place that both go to; texts of settled clusters go nowhere."""
    rng = np.random.default_rng(4)
    base = rng.integers(0, 1 << 32, (40, near_copies.TABLES), dtype=np.uint32)
    words = np.concatenate([base, base, base, base])
    for row in words[80:]:  # of each base two rows are equal, two have some tables of their own and some that differ in a bit or two
        row[:12] = rng.integers(0, 1 << 32, 12, dtype=np.uint32)
        row[12:18] ^= np.uint32(1) << rng.integers(0, 32, 6, dtype=np.uint32)
        row[15:18] ^= np.uint32(1) << rng.integers(0, 32, 3, dtype=np.uint32)
    roots = {d: (d % 40 if d % 40 < 20 else int(rng.choice([d, d % 40]))) for d in range(len(words))}
    rows = spark.createDataFrame([(d, w.view(np.int64).tolist()) for d, w in enumerate(words)], "doc_id long, sketch array<long>")
    lead = 4
    met = near_copies.candidates(rows, lead).persist()
    got = {r.doc_id: set(r.places) for r in near_copies.unsettled(met, spark.createDataFrame(list(roots.items()), "doc_id long, root long"), lead).collect()}
    met.unpersist()
    wanted = 0
    for x, y in itertools.combinations(range(len(words)), 2):
        for t in np.flatnonzero(np.bitwise_count(words[x] ^ words[y]) <= near_copies.TABLE_RADIUS):
            if roots[x] != roots[y]:
                wanted += 1
                shared = got[x] & got[y]
                own = [int(w[t]) for w in (words[x], words[y])]
                apart = own[0] ^ own[1]
                variants = [v for v in (own[0] ^ (apart & -apart), own[0], own[1]) if all((v ^ w).bit_count() <= 1 for w in own)]
                assert any(int(t) << lead | v >> (near_copies.TABLE_BITS - lead) in shared for v in variants)
    assert wanted > 500 and not any(d % 40 < 20 for d in got)
