"""Different texts without a doc_id whose checksums are equal stay different documents."""

from __future__ import annotations

import random
import zlib

from fdscope.llm import simhash_ball, suffix_dedup

SCHEMA = "doc_id long, text string, n_chars int"


def _clash(bits: int, begin: str) -> tuple[str, str]:
    """Two texts with the same first bits of CRC32."""
    rng, seen = random.Random(4), {}
    while True:
        text = begin + f"{rng.getrandbits(64):016x}"
        key = zlib.crc32(text.encode()) >> (32 - bits)
        if key in seen and seen[key] != text:
            return seen[key], text
        seen[key] = text


def test_suffix_dedup_of_equal_tags(spark):
    run = "".join(random.Random(5).choices("abcdefghij klm", k=150))
    a, b = _clash(30, run)
    docs = spark.createDataFrame([(None, a, len(a)), (None, b, len(b)), (3, "short", 5)], SCHEMA)
    tags = {(r._order, r._tag) for r in suffix_dedup.with_tags(docs).collect()}
    assert len(tags) == 3
    got = sorted(r.text for r in suffix_dedup.without_repeats(docs).collect())
    # the run stays in one of the two texts and goes from the other; neither text is lost
    assert got in (sorted([a, b[len(run) :], "short"]), sorted([a[len(run) :], b, "short"]))
    assert sorted(r.n_removed for r in suffix_dedup.digests(suffix_dedup.with_repeats(docs)).collect()) == [0, 0, 150]


def test_named_rows_of_equal_checksums(spark):
    a, b = _clash(32, "some words ")
    docs = spark.createDataFrame([(None, a, 1), (None, b, 1), (None, a, 1), (7, a, 1), (7, b, 1), (7, b, 1)], SCHEMA)
    kept = simhash_ball.named_rows(docs, docs.where("doc_id = 7").select("doc_id").distinct())
    assert sorted((r.doc_id or 0, r.text) for r in kept.collect()) == sorted([(0, a), (0, b), (7, a), (7, b)])
