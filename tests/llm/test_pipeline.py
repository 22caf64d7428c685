"""run() against a pipeline by brute force, on a small table with copies, shared passages, nulls and clashing column names."""

from __future__ import annotations

import itertools
import random
import re
import zlib

import numpy as np
from fdscope import _tokenizer_assets
import pytest
import tokenizers
import xxhash

import corpus_pipeline
from fdscope.llm import packing, pairwise_quality, quality_rules
from test_corpus_operators import brute_repeats, brute_statistics

SMALL = "/root/testdata/sf0.001"
EXTRA = ("score", "predicted", "_order", "_tag", "_digest", "_stays", "key")


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    from pyspark.sql import functions as F

    folder = str(tmp_path_factory.mktemp("corpus"))
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    rng = random.Random(4)
    long = [r for r in rows.values() if r.text and 150 < len(r.text.split()) < 2000]
    passage = " ".join(f"shared{i}" for i in range(70))
    added = [(900_000, None), (900_001, ""), (900_002, long[0].text), (900_003, long[0].text)]
    for k, r in enumerate(long[:6]):
        words = r.text.split(" ")
        words[rng.randrange(len(words))] = "altered"
        added.append((900_010 + k, " ".join(words)))
    for k, r in enumerate(long[6:9]):
        added.append((900_020 + k, f"{r.text[: len(r.text) // 2]} {passage} {rng.random()}"))
    more = spark.createDataFrame([(i, t, "en", "made", None) for i, t in added], docs.schema)
    whole = docs.unionByName(more)
    for c in EXTRA:
        whole = whole.withColumn(c, F.concat(F.lit(c), F.col("doc_id").cast("string")))
    whole.write.parquet(f"{folder}/documents.parquet")
    spark.read.parquet(f"{SMALL}/labels.parquet").write.parquet(f"{folder}/labels.parquet")
    return folder


def brute_verdict(text: str, rules) -> bool:
    n, chars, symbols, again, repeated = brute_statistics(text)
    words = re.findall("[^\x20\x09-\x0d]+", text)
    lines = [x for x in text.split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    if n < 20 or 100 * repeated > 30 * n:
        return False
    per = lambda a, b: round(a / max(b, 1), 6)
    value = {
        "n_words": n, "mean_word_chars": per(chars, n), "symbols_per_word": per(symbols, n), "dup_line_share": per(again, len(lines)), "repeat_share": per(repeated, n),
        "upper_share": per(len(re.findall("[A-Z]", text)), chars), "distinct_share": per(len(set(words)), n), "words_per_line": per(n, len(lines)),
    }
    return not any(all((value[c.feature] <= c.threshold) == c.at_most for c in rule) for rule in rules)


def brute_fingerprint(text: str) -> int:
    words = re.findall(b"[^\x20\x09-\x0d]+", re.sub(b"[A-Z]+", lambda m: m.group().lower(), text.encode()))
    if not words:
        return 0
    hashes = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 4]), 42) for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def shingles(text: str) -> frozenset:
    w = text.lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute_firsts(texts: dict[int, str]) -> set[int]:
    parent = {d: d for d in texts}

    def root(x: int) -> int:
        while parent[x] != x:
            x = parent[x]
        return x

    fps, sets = {d: brute_fingerprint(t) for d, t in texts.items()}, {d: shingles(t) for d, t in texts.items()}
    for a, b in itertools.combinations(sorted(texts), 2):
        both = sets[a] & sets[b]
        if (fps[a] ^ fps[b]).bit_count() <= 4 or both and len(both) >= 0.8 * len(sets[a] | sets[b]):
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    return {d for d in texts if root(d) == d}


def brute_cut(texts: dict[int, str]) -> dict[int, str]:
    out = {}
    for d, mask in brute_repeats([(d, t.encode()) for d, t in texts.items()]).items():
        at, kept = 0, []
        for ch in texts[d]:
            n = len(ch.encode())
            if not all(mask[at : at + n]):
                kept.append(ch)
            at += n
        out[d] = "".join(kept)
    return out


def test_run_against_brute_force(spark, tables):
    docs, labels = (spark.read.parquet(f"{tables}/{t}.parquet") for t in ("documents", "labels"))
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    model = pairwise_quality.learn(docs, labels)
    scores = model.scores(pairwise_quality.features([t.encode() for t in texts.values()]))
    after_scores = {d: t for (d, t), s in zip(texts.items(), scores, strict=True) if s >= 0.3}
    rules = quality_rules.learn(docs, labels)
    after_rules = {d: t for d, t in after_scores.items() if brute_verdict(t, rules)}
    firsts = brute_firsts(after_rules)
    after_copies = {d: t for d, t in after_rules.items() if d in firsts}
    after_cuts = brute_cut(after_copies)

    stages, got = [texts, after_scores, after_rules, after_copies], docs
    for (name, stage), want in zip(corpus_pipeline.STAGES[:-1], [after_scores, after_rules, after_copies, after_cuts], strict=True):
        got = stage(spark, got, tables)
        assert got.columns == docs.columns, name
        rows = got.collect()
        assert {r.doc_id: r.text or "" for r in rows} == want and len(rows) == len(want), name
        assert all(r[c] == f"{c}{r.doc_id}" for r in rows for c in EXTRA), name
        got = spark.createDataFrame(rows, docs.schema)
    assert [len(s) for s in stages] == sorted((len(s) for s in stages), reverse=True) and len(after_copies) < len(after_rules) < len(texts)

    encode = tokenizers.Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")).encode_batch
    pieces = []
    for (d, _), e in zip(after_cuts.items(), encode(list(after_cuts.values()), add_special_tokens=False), strict=True):
        ids = [*e.ids, 0]
        pieces += [(d, s, n, zlib.crc32(np.array(ids[s : s + n], "<u4").tobytes()), len(ids)) for s, n in packing.binary_pieces(len(ids))]
    rows = corpus_pipeline.run(spark, tables).collect()
    assert sorted((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in rows) == sorted(pieces)
    assert sorted(r.sequence_id for r in rows) == list(range(len(rows))) and all(r.offset == 0 and r.length == 1 << r.bucket for r in rows)


def test_empty_tables(spark, tables):
    docs = spark.read.parquet(f"{tables}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, tables).collect() == [], name
