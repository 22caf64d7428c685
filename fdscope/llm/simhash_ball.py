"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two fingerprints within `radius` bits have a variant in common that is within half the radius of both. Every distinct fingerprint emits all
its variants of at most radius / 2 flipped bits (2,081 of 64 bits for radius 4), and fingerprints that emit the same variant are linked.
The variants meet by their leading bits: a fingerprint is sent once to each value of the leading bits that one of its variants has,
and the variants themselves are made there, in slices of bounded memory, and sorted. Shuffled are thus the fingerprints times a small number, not
times 2,081.

All holders of one variant are within the radius of each other by the triangle inequality (each pair is still verified), so a variant with k
holders gives k - 1 links to its smallest holder, never k * k. Links found in one place are thinned to a spanning forest before they leave it.
Equal fingerprints are collapsed first, with partial aggregation. Components come from repeated large-star and small-star
steps between DataFrames; no fingerprint, link or component passes through the driver.

For an odd radius the larger half is emitted on both sides, so holders of one variant may be a bit more than the radius apart, and the triangle inequality no longer
links a group through its smallest holder: all holders of a variant are then compared, in slices.

Defined results: null text counts as empty; texts without a word have fingerprint zero and are linked like any other; ties and repeated rows
share a component with the smallest doc_id; rows with a null doc_id keep a null id (their texts join components, but don't name them); an
empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import itertools
import math
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import partitions, releasing, slices, staged, table, unused, whole_text

BITS = 64
RADIUS = 4
SHINGLE_WORDS = 4
SEED = 42
#: Fingerprints, copies that come for their variants included, that one leading value may hold on average before more leading bits are taken.
PER_LEADING_VALUE = 4_000_000
#: Variants that are held in memory at once.
SLICE_VARIANTS = 4_000_000


def fingerprint(text: bytes, words: int = SHINGLE_WORDS, seed: int = SEED) -> int:
    import xxhash

    found = text.lower().split()
    if not found:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(found) <= words:
        hashes = [digest(b" ".join(found), seed)]
    else:
        joined = b" ".join(found)
        ends = list(itertools.accumulate([len(w) + 1 for w in found]))
        begins = [0, *ends[: len(found) - words]]
        hashes = [digest(joined[b : e - 1], seed) for b, e in zip(begins, ends[words - 1 :], strict=True)]
    return majority(np.array(hashes, np.uint64))


def majority(hashes: np.ndarray, at_once: int = 1 << 16) -> int:
    counts = np.zeros(BITS, np.int64)
    for i in range(0, len(hashes), at_once):
        counts += np.unpackbits(hashes[i : i + at_once].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(hashes)).tobytes(), "big")


def with_fingerprints(docs: DataFrame, words: int = SHINGLE_WORDS, seed: int = SEED) -> DataFrame:
    """doc_id, fp: the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = part.column("text").cast(pa.binary()).to_pylist()
                fps = np.array([fingerprint(t, words, seed) for t in texts], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(fps)], ["doc_id", "fp"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(releasing(run), "doc_id long, fp long")


def flips(bits: int, most: int) -> np.ndarray:
    """All masks of `bits` bits with at most `most` set."""
    one = [np.uint64(1 << i) for i in range(bits)]
    return np.array([np.bitwise_or.reduce(np.array(c, np.uint64)) if c else np.uint64(0) for k in range(most + 1) for c in itertools.combinations(one, k)], np.uint64)


def leading_bits(n_distinct: int, radius: int = RADIUS, per_value: int = PER_LEADING_VALUE, least: int = 8) -> int:
    """At least `least`, and so many that one value holds at most about `per_value` fingerprints, those included that reach it by flipping leading bits."""
    half = (radius + 1) // 2
    lead = least
    while lead < 40 and n_distinct * sum(math.comb(lead, k) for k in range(half + 1)) >> lead > per_value:
        lead += 1
    return lead


def links_in_slice(fps: np.ndarray, lead: int, value: int, radius: int = RADIUS, at_once: int = SLICE_VARIANTS) -> tuple[np.ndarray, np.ndarray]:
    """Links between the fingerprints (sorted, distinct) through variants whose leading bits are `value`: (smaller, larger) arrays."""
    half = (radius + 1) // 2
    rest = BITS - lead
    spent = np.bitwise_count((fps >> np.uint64(rest)) ^ np.uint64(value))
    low_mask = np.uint64((1 << rest) - 1)
    low = fps & low_mask
    forest = Forest(len(fps))
    usable = [np.flatnonzero(spent <= half - k) for k in range(half + 1)]
    # Lower variants are made and matched class by class of their next bits, so that a slice of them fits in memory.
    total = sum(len(usable[k]) * len(_exact_flips(rest, k)) for k in range(half + 1))
    deeper = max(0, (max(1, total) // at_once).bit_length())
    for part in range(1 << deeper):
        variants, owner = [], []
        for k in range(half + 1):
            at = usable[k]
            if not len(at):
                continue
            masks = _exact_flips(rest, k)
            if deeper:
                top = (masks >> np.uint64(rest - deeper)).astype(np.int64)
                own_top = (low[at] >> np.uint64(rest - deeper)).astype(np.int64)
                for t in np.unique(top):
                    some = at[own_top == (part ^ int(t))]
                    mine = masks[top == t]
                    if len(some):
                        variants.append((low[some][:, None] ^ mine[None, :]).ravel())
                        owner.append(np.repeat(some, len(mine)))
            else:
                variants.append((low[at][:, None] ^ masks[None, :]).ravel())
                owner.append(np.repeat(at, len(masks)))
        if variants:
            _meet(np.concatenate(variants), np.concatenate(owner), fps, radius, forest)
    return forest.links(fps)


_flip_cache: dict[tuple[int, int], np.ndarray] = {}


def _exact_flips(bits: int, k: int) -> np.ndarray:
    if (bits, k) not in _flip_cache:
        everything = flips(bits, k)
        _flip_cache[bits, k] = everything[np.bitwise_count(everything) == k]
    return _flip_cache[bits, k]


def _meet(variants: np.ndarray, owner: np.ndarray, fps: np.ndarray, radius: int, forest: Forest) -> None:
    """Joins the owners of equal variants to the smallest of them."""
    ranked = np.sort(variants)
    twice = np.unique(ranked[1:][ranked[1:] == ranked[:-1]])
    if not len(twice):
        return
    at = np.searchsorted(twice, variants)
    at[at == len(twice)] = 0
    hit = twice[at] == variants
    group, own = at[hit], owner[hit]
    order = np.lexsort((own, group))
    group, own = group[order], own[order]
    first = np.concatenate([[True], group[1:] != group[:-1]])
    if radius % 2:
        met, step = [], 1
        while (same := group[step:] == group[:-step]).any():
            met.append((own[:-step][same], own[step:][same]))
            step += 1
        a, b = (np.concatenate(x) for x in zip(*met, strict=True))
    else:
        head = own[np.flatnonzero(first)[np.cumsum(first) - 1]]
        a, b = head[~first], own[~first]
    pairs = np.unique(a.astype(np.int64) << 32 | b.astype(np.int64))
    a, b = pairs >> 32, pairs & 0xFFFFFFFF
    near = np.bitwise_count(fps[a] ^ fps[b]) <= radius
    for x, y in zip(a[near].tolist(), b[near].tolist(), strict=True):
        forest.join(x, y)


class Forest:
    """Union-find that remembers the links that joined two trees."""

    def __init__(self, n: int):
        self.parent = array("q", range(n))
        self.kept: list[tuple[int, int]] = []

    def find(self, x: int) -> int:
        parent = self.parent
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    def join(self, a: int, b: int) -> None:
        x, y = self.find(a), self.find(b)
        if x != y:
            self.parent[max(x, y)] = min(x, y)
            self.kept.append((a, b))

    def links(self, names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        kept = np.array(self.kept, np.int64).reshape(-1, 2)
        return names[kept[:, 0]], names[kept[:, 1]]


def ball_links(distinct: DataFrame, radius: int = RADIUS, lead: int = 8) -> DataFrame:
    """a, b: links that span the groups of fingerprints within the radius. distinct: column fp."""
    half = (radius + 1) // 2
    shift = BITS - lead
    own = F.shiftrightunsigned("fp", shift)
    masks = [int(m) for m in flips(lead, half)]
    near = F.transform(F.lit(masks).cast("array<bigint>"), lambda m: own.bitwiseXOR(m))
    sent = distinct.select("fp", F.explode(near).alias("lead"))
    n = partitions(distinct.sparkSession)
    met = sent.repartition(n, "lead").sortWithinPartitions("lead")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def close(value: int, parts: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            fps = np.unique(np.concatenate(parts))
            a, b = links_in_slice(fps, lead, value, radius)
            if len(a):
                yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], ["a", "b"])

        current, held = None, []
        for batch in batches:
            values = batch.column("lead").to_numpy(zero_copy_only=False)
            fps = batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            if not len(values):
                continue
            cuts = [0, *(np.flatnonzero(np.diff(values)) + 1).tolist(), len(values)]
            for begin, end in itertools.pairwise(cuts):
                if values[begin] != current:
                    if held:
                        yield from close(int(current), held)
                    current, held = values[begin], []
                held.append(fps[begin:end].copy())
        if held:
            yield from close(int(current), held)

    return met.mapInArrow(releasing(run), "a long, b long")


def connected(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node, root: the smallest node (signed order) of every node's component, for all nodes that have a link.

    Large-star then small-star, staged each round, until a round changes nothing.
    """
    edges = staged(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    for _ in range(most_rounds):
        both = edges.union(edges.select("v", "u"))
        # every node's larger neighbours go to the smallest of its neighbourhood
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        # every node's smaller neighbours, and itself, go to the smallest of them
        small_low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(small_low, "u").select(F.explode(F.array(F.struct(F.col("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        following = staged(small.where("u <> v").distinct())
        before, after = _signature(edges), _signature(following)
        edges = following
        if before == after:
            break
    else:
        raise RuntimeError("components did not settle")
    return edges.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root")).select("node", "root")


def _signature(edges: DataFrame) -> tuple:
    """Count and checksums of the links, as two staged rounds are compared."""
    h = F.xxhash64("u", "v")
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(h), F.sum(h.bitwiseAND(F.lit((1 << 31) - 1)))).first())


def components(fingerprinted: DataFrame, radius: int = RADIUS) -> DataFrame:
    """doc_id, fp, component_id of every row of `fingerprinted` (doc_id, fp)."""
    rows = staged(fingerprinted)
    distinct = staged(rows.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    links = ball_links(distinct.select("fp"), radius, leading_bits(distinct.count(), radius))
    roots = connected(links)
    named = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    smallest = named.groupBy("root").agg(F.min("first_id").alias("component_id"))
    by_fp = named.join(smallest, "root").select("fp", "component_id")
    return rows.join(by_fp, "fp")


def named_rows(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """The rows of `docs` whose doc_id is in `ids` (column doc_id), one of repeated rows, and one of each text among those without a doc_id."""
    digest, stays, own = F.sha2(whole_text().cast("binary"), 256), unused(docs.columns, "_stays"), unused(docs.columns, "_digest")
    wanted = ids.select(F.col("doc_id").alias(stays))
    kept = docs.join(wanted, F.col("doc_id").cast("long") == F.col(stays), "left_semi").withColumn(own, digest)
    nameless = docs.where("doc_id is null").withColumn(own, digest)
    kept = kept.dropDuplicates(["doc_id", own])
    return kept.unionByName(nameless.dropDuplicates([own])).drop(own)


def one_of_each_group(docs: DataFrame, words: int = SHINGLE_WORDS, radius: int = RADIUS) -> DataFrame:
    """The documents whose doc_id names their group, one of repeated rows. Rows without a doc_id can't be named: one of each text stays."""
    found = components(with_fingerprints(docs, words), radius)
    return named_rows(docs, found.where("doc_id = component_id").select("doc_id").distinct())


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = components(with_fingerprints(table(spark, sf_dir, "documents")))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
