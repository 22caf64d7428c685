"""Corpus operators against brute force, round trips and edge cases, on small tables."""

from __future__ import annotations

import hashlib
import random
import re
import struct
import zlib
from collections import Counter

import numpy as np
import pytest

from fdscope.llm import chat_format, lattice_sampling, packing, pairwise_quality, quality_rules, simhash_ball, slot_sharding, suffix_dedup, telephony, token_counts

SMALL = "/root/testdata/sf0.001"
ODD = [
    (1, None), (2, ""), (3, " "), (4, "a"), (5, "one two  three\n\n four"), (6, "same text of a few words that is long enough to be linked, and to be cut as well, as it has a hundred bytes and more"),
    (7, "same text of a few words that is long enough to be linked, and to be cut as well, as it has a hundred bytes and more"), (8, "=" * 3000), (9, "word " * 4000), (10, "▁ é 日本 \0\t<|endoftext|> ² x²."), (10, "▁ other text, same id"), (None, "no id"), (None, "no id"),
]


@pytest.fixture(scope="module")
def odd(spark):
    from pyspark.sql import functions as F

    rows = spark.createDataFrame(ODD, "doc_id long, text string")
    extra = {c: F.lit("clash") for c in ("key", "fp", "tag", "score", "n_words", "shard", "size", "lang", "source")}
    return rows.withColumns(extra).withColumn("n_chars", F.char_length("text").cast("long"))


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


def texts_of(df) -> list[tuple]:
    return [(r.doc_id, (r.text or "")) for r in df.select("doc_id", "text").collect()]


def brute_repeats(rows: list[tuple[int, bytes]], w: int = 100) -> dict[int, bytes]:
    seen, out = set(), {}
    for i, t in sorted(rows):
        mask = bytearray(len(t))
        for k in range(len(t) - w + 1):
            if t[k : k + w] in seen:
                mask[k : k + w] = b"\1" * w
            else:
                seen.add(t[k : k + w])
        out[i] = bytes(mask)
    return out


def test_repeats_match_brute_force(docs):
    rows = [(i, t.encode()) for i, t in texts_of(docs)]
    want = brute_repeats(rows)
    got = {r.doc_id: r for r in suffix_dedup.digests(suffix_dedup.with_repeats(docs)).collect()}
    for i, t in rows:
        mask = want[i]
        kept = bytes(c for c, m in zip(t, mask, strict=True) if not m)
        assert (got[i].n_removed, got[i].n_spans, got[i].kept_sha256) == (sum(mask), len(re.findall(b"\1+", mask)), hashlib.sha256(kept).hexdigest())


def test_two_stage_order_on_random_texts():
    rng = random.Random(3)
    for most in (4 * suffix_dedup.SORT_BYTES, 3000):
        for alphabet in (b"ab", b"a", b"\0a\xff", bytes(range(256))):
            passages = [bytes(rng.choice(alphabet) for _ in range(rng.randint(80, 300))) for _ in range(3)]
            docs = []
            for i in range(10):
                parts = [rng.choice(passages) if rng.random() < 0.5 else bytes(rng.choice(alphabet) for _ in range(rng.randint(0, 120))) for _ in range(4)]
                docs.append((i, b"".join(parts)))
            rows = [(0, i, 0, 0, t) for i, t in docs if len(t) >= 100]
            got = {i: bytearray(len(t)) for i, t in docs}
            for d, _, b, e in zip(*suffix_dedup.repeats_among(rows, 100, most), strict=True):
                got[int(d)][b:e] = b"\1" * (e - b)
            assert {k: bytes(v) for k, v in got.items()} == brute_repeats(docs)


def test_repeats_edge_cases(odd, spark):
    got = suffix_dedup.digests(suffix_dedup.with_repeats(odd)).collect()
    assert len(got) == len(ODD)
    by = {r.doc_id: r for r in got if r.doc_id not in (None, 10)}
    assert by[6].n_removed == 0 and by[7].n_removed == by[7].n_bytes and by[8].n_removed == 2999 and by[1].n_bytes == 0
    cut = suffix_dedup.without_repeats(odd)
    assert cut.columns == odd.columns and cut.count() == len(ODD)
    assert suffix_dedup.digests(suffix_dedup.with_repeats(odd.limit(0))).count() == 0


def brute_fingerprint(text: str) -> int:
    import xxhash

    lowered = "".join(c.lower() if "A" <= c <= "Z" else c for c in text)
    words = re.findall("[^\x20\x09-\x0d]+", lowered)
    if not words:
        return 0
    hashes = [xxhash.xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(fps: list[int]) -> list[int]:
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 4:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


def test_components_match_brute_force(docs):
    rows = sorted(texts_of(docs))
    fps = [brute_fingerprint(t) for _, t in rows]
    roots = brute_components(fps)
    got = {r.doc_id: r for r in simhash_ball.components(simhash_ball.with_fingerprints(docs)).collect()}
    assert all(got[i].fp & (1 << 64) - 1 == f for (i, _), f in zip(rows, fps, strict=True))
    assert [got[i].component_id for i, _ in rows] == [rows[r][0] for r in roots]


def test_links_at_the_radius():
    rng = np.random.default_rng(1)
    fps = [int(x) for x in rng.integers(0, 1 << 63, 30, dtype=np.uint64)]
    for x in list(fps):
        for _ in range(6):
            y = x
            for bit in rng.choice(64, int(rng.integers(1, 8)), replace=False):
                y ^= 1 << int(bit)
            fps.append(y)
    fps = np.unique(np.array(fps, np.uint64))
    for at_once in (simhash_ball.SLICE_VARIANTS, 3000):
        forest = simhash_ball.Forest(len(fps))
        for value in range(256):
            near = fps[np.bitwise_count((fps >> np.uint64(56)) ^ np.uint64(value)) <= 2]
            if len(near):
                for a, b in zip(*simhash_ball.links_in_slice(near, 8, value, 4, at_once), strict=True):
                    forest.join(int(np.searchsorted(fps, a)), int(np.searchsorted(fps, b)))
        assert [forest.find(i) for i in range(len(fps))] == brute_components([int(x) for x in fps])


def test_components_edge_cases(odd):
    got = simhash_ball.components(simhash_ball.with_fingerprints(odd)).collect()
    assert len(got) == len(ODD)
    by = {r.doc_id: r for r in got}
    assert by[1].component_id == by[2].component_id == by[3].component_id == 1 and by[6].component_id == by[7].component_id
    kept = simhash_ball.one_of_each_group(odd)
    assert kept.columns == odd.columns and sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == [1, 4, 5, 6, 8, 9, 10, 10]


def test_packing_round_trip(docs):
    from tokenizers import Tokenizer

    from fdscope import _tokenizer_assets

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    pieces = packing.pack(docs, with_ids=True).collect()
    assert sorted(p.sequence_id for p in pieces) == list(range(len(pieces)))
    by = {}
    for p in pieces:
        assert p.length & (p.length - 1) == 0 and p.length <= 1024 and p.offset == 0 and zlib.crc32(p.ids) == p.ids_crc32
        by.setdefault(p.doc_id, []).append(p)
    for i, t in texts_of(docs):
        own = sorted(by[i], key=lambda p: p.start)
        ids = [x for p in own for x in struct.unpack(f"<{p.length}I", p.ids)]
        assert ids == [*library.encode(t, add_special_tokens=False).ids, 0] and own[-1].doc_tokens == len(ids)


def test_cached_tokenizer_equals_library():
    rng = random.Random(5)
    parts = ["ab", " ", "\n", "é", "日本", ".", "'s", "12", "  ", "\t", "<|endoftext|>", "!", "\x1c", " "]
    texts = ["", " ", "a ", " a", "\n", *("".join(rng.choice(parts) for _ in range(rng.randint(0, 25))) for _ in range(800))]
    for most in (10**6, 50):
        encoder = packing.CachedTokenizer(most=most)
        for some in (texts[i : i + 100] for i in range(0, len(texts), 100)):
            flat, bounds = encoder.encode(some)
            for k, t in enumerate(some):
                assert flat[bounds[k] : bounds[k + 1]].tolist() == encoder.library.encode(t, add_special_tokens=False).ids


def test_packing_edge_cases(odd):
    assert packing.pack(odd).where("doc_id = 1").first().length == 1
    assert packing.pack(odd.limit(0)).count() == 0
    assert packing.binary_pieces(1300) == [(0, 1024), (1024, 256), (1280, 16), (1296, 4)]


def test_long_texts_are_counted_as_the_library_does():
    rng = random.Random(1)
    model = token_counts.processor()
    for t in ["".join(rng.choice("abc de\n\t☃é▁  xyz0189日本語_-=") for _ in range(2000)), "a" * 4000, " " * 2500, "日本" * 1500, "=" * 9000, "ab cd " * 1500]:
        for chunk, overlap in ((700, 16), (1500, 8)):
            assert token_counts.encode_long(t, chunk, overlap) == list(model.encode(t))


def test_token_counts_edge_cases(odd):
    got = token_counts.with_token_counts(odd).collect()
    model = token_counts.processor()
    assert sorted((r.n_bytes, r.n_tokens, r.over_limit) for r in got) == sorted((len((t or "").encode()), len(model.encode(t or "")), len(model.encode(t or "")) > 4096) for _, t in ODD)


def test_sampling_is_lossless_and_reproducible(odd, docs):
    for rows in (odd, docs):
        got = lattice_sampling.digests(rows).collect()
        assert all(r.lossless for r in got)
        assert sorted((r.doc_id or -1, r.ids_crc32) for r in got) == sorted((r.doc_id or -1, r.ids_crc32) for r in lattice_sampling.digests(rows.repartition(5)).collect())
    other = {r.doc_id: r.ids_crc32 for r in lattice_sampling.digests(docs, seed=1).collect()}
    assert sum(other[r.doc_id] != r.ids_crc32 for r in lattice_sampling.digests(docs).collect()) > 150
    back = {r.doc_id: r.text for r in lattice_sampling.decoded(lattice_sampling.encoded(docs)).collect()}
    assert back == dict(texts_of(docs))


def test_samples_follow_path_weights():
    """Frequencies of the segmentations of one word against the product weights of its pieces."""
    s = lattice_sampling.Sampler()
    n = 20000
    flat, bounds = s.sample(["the"] * n, lattice_sampling.mixed(np.arange(1, n + 1, dtype=np.uint64)))
    seen = Counter(tuple(flat[bounds[i] : bounds[i + 1]].tolist()) for i in range(n))
    weight = {p: w for p, w in s.vocabulary.weight.items()}

    def paths(rest):
        if not rest:
            yield (), 1.0
        for k in range(1, len(rest) + 1):
            if rest[:k] in weight:
                w, i = weight[rest[:k]]
                for tail, v in paths(rest[k:]):
                    yield (i, *tail), w * v

    truth = dict(paths("▁the"))
    total = sum(truth.values())
    assert all(abs(seen[p] / n - w / total) < 0.02 for p, w in truth.items())


def test_runs_of_spaces_and_long_words():
    s = lattice_sampling.Sampler()
    v, keys = s.vocabulary, np.arange(2000).astype(np.uint64) * np.uint64(977)
    flat, _ = s.sample([" " * 16 + "x"] * 2000, keys)
    drawn = {v.pieces[i] for i in flat.tolist()}
    assert {p for p in v.weight if set(p) == {"▁"} and len(p) in (2, 4, 8, 16)} <= drawn
    word = "internationalisation" * 30
    for text in (word, f"a {word}  b\n\n  c ▁ é日", " " * 700):
        flat, bounds = s.sample([text, "x", text], np.array([7, 8, 7], np.uint64))
        parts = [flat[a:b] for a, b in zip(bounds, bounds[1:], strict=False)]
        assert lattice_sampling.decode(parts[0]) == text and parts[0].tolist() == parts[2].tolist()
    short = lattice_sampling.Sampler().sample([word[:200]], keys[5:6])[0]
    old, lattice_sampling.LONG_WORD = lattice_sampling.LONG_WORD, 4
    try:  # the way of filtering changes nothing
        assert lattice_sampling.Sampler().sample([word[:200]], keys[5:6])[0].tolist() == short.tolist()
    finally:
        lattice_sampling.LONG_WORD = old


def test_long_unbroken_texts_cost_in_proportion():
    import time

    def seconds(n: int) -> float:
        since = time.perf_counter()
        assert token_counts.count_tokens(["b" * n]) == [len(token_counts.processor().encode("b" * n))]
        return time.perf_counter() - since

    seconds(50_000)
    assert seconds(800_000) < 16 * max(0.1, seconds(100_000))


def test_megabytes(spark):
    rng = np.random.default_rng(6)
    text = " ".join(f"w{x}" for x in rng.integers(0, 10**6, 250_000).tolist()) + "z" * 300_000
    rows = spark.createDataFrame([(1, text), (2, text), (3, None)], "doc_id long, text string")
    got = {r.doc_id: r for r in lattice_sampling.digests(rows).collect()}
    assert got[1].lossless and got[1].n_bytes == len(text) and got[3].n_pieces == 0
    assert token_counts.with_token_counts(rows).where("doc_id = 1").first().n_tokens == len(token_counts.processor().encode(text))
    media = {r.doc_id: r for r in telephony.digests(telephony.as_media(rows)).collect()}
    assert media[1].payload_sha256 == hashlib.sha256(text.encode() + bytes(-len(text) % 64)).hexdigest() and media[1].media_sha256 == media[2].media_sha256
    cut = {r.doc_id: r.n_removed for r in suffix_dedup.digests(suffix_dedup.with_repeats(rows)).collect()}
    assert cut[2] == len(text) and cut[1] >= 300_000 - 200
    assert {r.doc_id: r.n_words for r in quality_rules.with_statistics(rows).select("_given.doc_id", "n_words").collect()} == {1: 250_000, 2: 250_000, 3: 0}
    found = {r.doc_id: r.component_id for r in simhash_ball.components(simhash_ball.with_fingerprints(rows)).collect()}
    assert found[1] == found[2] == 1


def test_empty_tables(spark):
    rows = spark.createDataFrame([], "doc_id long, text string, score string")
    turns = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    for found in (
        lattice_sampling.digests(rows), lattice_sampling.encoded(rows), telephony.digests(telephony.as_media(rows)), chat_format.digests(chat_format.format_conversations(turns)),
        token_counts.with_token_counts(rows), quality_rules.apply_rules(rows, []), pairwise_quality.with_scores_only(rows, None), simhash_ball.components(simhash_ball.with_fingerprints(rows)),
        suffix_dedup.digests(suffix_dedup.with_repeats(rows)), packing.pack(rows), slot_sharding.shard_documents(rows),
    ):
        assert found.collect() == []


def test_links_at_an_odd_radius():
    rng = np.random.default_rng(8)
    base = rng.integers(0, 1 << 63, 40).astype(np.uint64)
    fps = np.unique(np.concatenate([base, *(base ^ np.uint64(int(m)) for m in rng.choice(simhash_ball.flips(64, 3), 60))]))
    parent = list(range(len(fps)))

    def root(parent: list, x: int) -> int:
        while parent[x] != x:
            x = parent[x]
        return x

    at = {f: i for i, f in enumerate(fps.tolist())}
    got = list(range(len(fps)))
    for value in range(256):
        for a, b in zip(*simhash_ball.links_in_slice(fps, 8, value, 3), strict=True):
            assert (int(a) ^ int(b)).bit_count() <= 3
            x, y = root(got, at[int(a)]), root(got, at[int(b)])
            got[max(x, y)] = min(x, y)
    for i in range(len(fps)):
        for j in np.flatnonzero(np.bitwise_count(fps[:i] ^ fps[i]) <= 3).tolist():
            x, y = root(parent, i), root(parent, j)
            parent[max(x, y)] = min(x, y)
    assert [root(got, i) for i in range(len(fps))] == [root(parent, i) for i in range(len(fps))]


def test_places_stay_small():
    for n in (10**6, 10**8, 10**10):
        lead = simhash_ball.leading_bits(n)
        assert n * len(simhash_ball.flips(lead, 2)) >> lead <= simhash_ball.PER_LEADING_VALUE


def test_one_key_of_very_many_runs():
    rng = np.random.default_rng(9)
    rows = [(7, d, 0, 0, bytes(rng.integers(97, 101, 60).astype(np.uint8)) + b"k" * 60 + bytes(rng.integers(97, 99, 40).astype(np.uint8))) for d in range(60)]
    rows += [(7, 100 + d, 0, 5, rows[d][4]) for d in range(20)]
    whole = suffix_dedup.repeats_among(rows)
    cut = suffix_dedup.repeats_among(rows, most=500)
    assert len(whole[0]) and all((a == b).all() for a, b in zip(whole, cut, strict=True))


def test_media_round_trip(odd):
    got = {r.doc_id: r for r in telephony.digests(telephony.as_media(odd)).collect()}
    for i, t in ODD:
        if i in (None, 10):
            continue
        payload = telephony.payload_of((t or "").encode())
        assert (got[i].payload_bytes, got[i].payload_sha256, got[i].tail_crc32) == (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    assert got[6].media_sha256 == got[7].media_sha256 and got[6].feature == got[7].feature
    for codec in telephony.CODECS:
        payload = telephony.payload_of(b"some text")
        assert telephony.stored_payload(telephony.store_payload(payload, codec)) == (codec, payload)
    assert telephony.with_resampled(telephony.as_media(odd)).count() == len(ODD)


def test_companding_and_adpcm():
    assert telephony.mulaw_table()[[0, 127, 128, 255]].tolist() == [-32124, 0, 32124, 0]
    assert telephony.alaw_table()[[0x55, 0xD5, 0x2A, 0xAA]].tolist() == [-8, 8, -32256, 32256]
    for codec in ("mulaw", "alaw"):
        codes = np.arange(256, dtype=np.uint8)
        again = telephony.expand(telephony.compress(telephony.expand(codes, codec), codec), codec)
        assert (again == telephony.expand(codes, codec)).all()
    blocks = np.random.default_rng(2).integers(0, 256, (5, 68)).astype(np.uint8)
    got = telephony.decode_adpcm_blocks(blocks)
    for row, block in zip(got, blocks, strict=True):  # one sample after another
        sample, index = int.from_bytes(block[:2].tobytes(), "little", signed=True), min(int(block[2]), 88)
        out = [sample]
        for byte in block[4:].tolist():
            for nibble in (byte & 15, byte >> 4):
                step = int(telephony.STEPS[index])
                size = (step >> 3) + (step >> 2) * (nibble & 1) + (step >> 1) * (nibble >> 1 & 1) + step * (nibble >> 2 & 1)
                sample = max(-32768, min(32767, sample - size if nibble & 8 else sample + size))
                index = max(0, min(88, index + int(telephony.INDEX_CHANGES[nibble])))
                out.append(sample)
        assert row.tolist() == out
    tone = (8000 * np.sin(np.arange(800) * 0.1)).astype(np.int16)
    up = telephony.resample(tone, 8000, 16000)
    assert len(up) == 1600 and np.abs(up[::2].astype(int)[8:-8] - tone[8:-8]).max() <= 2


def brute_statistics(text: str) -> tuple:
    words = re.findall("[^\x20\x09-\x0d]+", text)
    windows = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    again = {j for i in range(len(words) - 7) if windows[tuple(words[i : i + 8])] > 1 for j in range(i, i + 8)}
    lines = [x for x in text.split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(again)


def test_statistics_match_brute_force(odd, docs):
    for rows in (odd, docs):
        got = quality_rules.with_statistics(rows).collect()
        want = sorted((r.doc_id or -1, *brute_statistics(r.text or "")) for r in rows.collect())
        assert sorted((r._given.doc_id or -1, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got) == want


def test_decision_list(spark, docs, odd):
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    rules = quality_rules.learn(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet"))
    assert rules
    marked = quality_rules.apply_rules(docs, rules).selectExpr("_given.doc_id", "kept", "base_failed").join(labels, "doc_id").collect()
    good = [r.kept for r in marked if r.quality == 1 and not r.base_failed]
    bad = [r.kept for r in marked if r.quality == 0]
    assert sum(good) >= 0.98 * len(good) and sum(bad) <= 0.3 * len(bad)
    assert quality_rules.learn(docs, labels.limit(0)) == []
    assert quality_rules.kept_documents(odd, rules).columns == odd.columns


def test_native_operators_run_no_python(docs, spark):
    plans = [quality_rules.apply_rules(docs, []), chat_format.digests(chat_format.format_conversations(spark.read.parquet(f"{SMALL}/conversations.parquet")))]
    for df in plans:
        assert not re.search("Python|Pandas|Arrow", df._jdf.queryExecution().executedPlan().toString())


def test_pairwise_scores(spark, odd):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    model = pairwise_quality.learn(docs, labels)
    held = pairwise_quality.with_scores_only(docs, model).join(labels, "doc_id").where(pairwise_quality.held_out()).collect()
    good, bad = [r.score for r in held if r.quality == 1], [r.score for r in held if r.quality == 0]
    wins = np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad])
    assert wins > 0.95 and all((r.predicted == 1) == (r.score >= 0.3) for r in held)
    scored = pairwise_quality.with_scores(odd, model, "_s", "_p")
    assert scored.columns == [*odd.columns, "_s", "_p"] and {r.score for r in scored.collect()} == {"clash"} and scored.count() == len(ODD)
    with pytest.raises(ValueError, match="score"):
        pairwise_quality.with_scores(odd, model)
    assert {r.score for r in pairwise_quality.kept_documents(odd, model).collect()} <= {"clash"}
    assert pairwise_quality.learn(docs, labels.limit(0)) is None
    assert {r.score for r in pairwise_quality.with_scores_only(odd, None).collect()} == {0.5}


def test_shards(docs, odd):
    for rows in (docs, odd):
        got = slot_sharding.shard_documents(rows, n_shards=7, n_slots=64).collect()
        by = {}
        for r in got:
            by.setdefault(r.shard, []).append(r.slot)
        assert len(got) == rows.count() and all(sorted(v) == list(range(len(v))) for v in by.values())
        measured = sorted((r.doc_id or -1, r.size, r.text_crc32) for r in got)
        assert measured == sorted((r.doc_id or -1, len((r.text or "").encode()) + 16, zlib.crc32((r.text or "").encode())) for r in rows.collect())
    loads = Counter()
    for r in slot_sharding.shard_documents(docs, n_shards=5).collect():
        loads[r.shard] += r.size
    assert max(loads.values()) - min(loads.values()) < 0.02 * sum(loads.values())
    assert slot_sharding.shard_documents(docs.limit(0)).count() == 0


def test_slot_map_versions(spark, tmp_path):
    m = slot_sharding.SlotMap.uniform(64, 4)
    n = m.rebalanced({s: (s + 1) ** 2 for s in range(64)})
    loads = [sum((s + 1) ** 2 for s in range(64) if n.current[s] == k) for k in range(4)]
    assert max(loads) - min(loads) < 0.01 * sum(loads) and n.versions[0] == m.current
    g = n.grown()
    assert all(b in (a, 4) for a, b in zip(n.current, g.current, strict=True)) and g.current.count(4) == 12
    g.store(spark, str(tmp_path / "map"))
    assert slot_sharding.SlotMap.load(spark, str(tmp_path / "map"), 5).versions == g.versions


def test_chat_folding(spark):
    log = spark.createDataFrame(
        [
            (1, (0, 1), 0, "delta", "user", "dra"), (1, (0, 1), 1, "edit", "user", "hello"), (1, (1, 1), 0, "delta", "assistant", "bad"), (1, (1, 1), 1, "regenerate", "assistant", ""),
            (1, (1, 1), 2, "delta", "assistant", "a </turn>\n"), (1, (1, 1), 3, "delta", "assistant", "\\1 <b>"), (1, (2, 1), 0, "delta", "user", "gone"), (1, (2, 1), 1, "withdraw", "user", None),
        ],
        "conv_id long, message struct<turn: long, copy: int>, seq int, kind string, role string, text string",
    )
    back = chat_format.read_back(chat_format.render(chat_format.fold_messages(log), segment_turns=1)).first()
    assert [(t.role, t.text) for t in back.turns] == [("user", "hello"), ("assistant", "a </turn>\n\\1 <b>")] and back.learnt == ["a </turn>\n\\1 <b>"]


def test_chat_digests(spark):
    rows = [(1, 0, "user", None), (1, 1, "assistant", "x: # < \\ y"), (1, 1, "assistant", "x: # < \\ y"), (None, None, None, None), (2, 0, "user", "only")]
    got = {r.conv_id: r for r in chat_format.digests(chat_format.format_conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()}
    assert got[1].n_turns == 3 and got[1].loss_chars == 20 and got[2].loss_sha256 == hashlib.sha256(b"").hexdigest() and got[None].n_turns == 1
    assert got[1].turns_sha256 == hashlib.sha256(b"user\n\n" + b"assistant\nx: # < \\ y\n" * 2).hexdigest()


def test_pipeline_stages_keep_columns(spark, tmp_path):
    import corpus_pipeline

    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality classifier", "quality rules", "simhash near-duplicates", "suffix-array dedup", "packing"]
    count = docs.count()
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        stage(spark, docs, sf).write.parquet(str(tmp_path / f"{k}"))
        docs = spark.read.parquet(str(tmp_path / f"{k}"))
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"] and 0.5 * count < docs.count() <= count
