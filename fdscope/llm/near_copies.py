"""Near copies of a stated similarity, by ball hashing over several short fingerprints.

Two texts of Jaccard similarity 0.8 on 5-word shingles differ in about 15 % of their SimHash bits, too many for one ball around a 64-bit fingerprint. A
sketch of 768 bits over the distinct shingles is therefore cut into TABLES fingerprints of 32 bits. In each table every fingerprint emits its variants of at most
half the table's radius (1 of 2 bits), and holders of one variant meet, by table and leading bits, as in `simhash_ball`. At similarity 0.8 two texts meet in a table
with probability 0.12, in some table with 0.95, and more above.

Pairs that meet are verified: first on their sketches, then exactly, by the Jaccard similarity of their shingle sets. Two holders of a variant may
both be unlike its smallest holder and yet near copies of each other, or one like it and the other not, so there are two passes. In the first, each text is paired in each
place with the smallest that it meets there: at most one pair a text and place, which joins most groups. Texts of a place that are connected by meeting are its clusters. The
second pass takes the clusters that did not end in one component. Their texts travel with their sketches to the places of these clusters only, and all holders of different components are compared where they meet; only pairs whose sketches are alike leave the place. So every two that meet are
in one component or have been compared, while what is shuffled grows with the texts, not with the pairs. Comparisons of texts that stay unlike grow with the square
of those that share a variant. Chance links are 6e-8 of all pairs of distinct texts a table; they end at the sketch comparison. Beyond some hundred million distinct
texts, take wider tables.

Defined results: null text counts as empty; texts without a word have no near copies here; texts under five words have their word sequence as one shingle; rows
with a null doc_id take no part; repeated rows and rows that share a doc_id share their fate; an empty table gives no pairs; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fdscope.llm import simhash_ball
from fdscope.llm.common import mixed, partitions, release_unused, slices, staged, whole_text

WORDS = 5
SIMILARITY = 0.8
TABLES = 24
TABLE_BITS = 32
TABLE_RADIUS = 2
SKETCH_WORDS = TABLES * TABLE_BITS // 64
#: Pairs that differ in a larger share of the sketch aren't compared exactly: three standard deviations above the share at 0.8.
MOST_DIFFERING = 0.19
MOST_BITS = int(MOST_DIFFERING * SKETCH_WORDS * 64)
#: Variants that are held in memory at once.
SLICE_VARIANTS = 2_000_000
#: Pairs whose sketches are compared at once.
SLICE_PAIRS = 100_000
#: Sketches whose fingerprints for one place travel in one row.
SPREAD_ROWS = 1024
_STEPS = np.arange(1, SKETCH_WORDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)


def shingles(text: bytes, words: int = WORDS) -> np.ndarray:
    """Distinct 64-bit hashes of the word shingles, sorted."""
    import xxhash

    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(w) for w in text.lower().split()], np.uint64)
    n = max(1, len(hashes) - words + 1) if len(hashes) else 0
    total = np.zeros(n, np.uint64)
    for k in range(min(words, len(hashes))):
        total = mixed(total + hashes[k : k + n])
    return np.unique(total)


def sketch(hashes: np.ndarray) -> np.ndarray:
    counts = np.zeros(SKETCH_WORDS * 64, np.int64)
    for at in range(0, len(hashes), 255 * 64):
        part = hashes[at : at + 255 * 64]
        bits = np.unpackbits(mixed(part[:, None] + _STEPS[None, :]).view(np.uint8).reshape(len(part), -1), axis=1)
        for b in range(0, len(part), 255):  # sums of 255 bits fit in a byte
            counts += np.add.reduce(bits[b : b + 255], axis=0, dtype=np.uint8)
    return np.packbits(2 * counts > len(hashes)).view(np.uint64)


def set_key(hashes: np.ndarray) -> bytes | None:
    """128 bits that stand for the set of shingles."""
    return hashlib.blake2b(hashes.tobytes(), digest_size=16).digest() if len(hashes) else None


def with_sketches(docs: DataFrame) -> DataFrame:
    """doc_id, fp (of `simhash_ball`), sketch and key of the shingle set (null for texts without a word)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = part.column("text").cast(pa.binary()).to_pylist()
                fps = np.array([simhash_ball.fingerprint(t) for t in texts], np.uint64).view(np.int64)
                found = [shingles(t) for t in texts]
                sketches = pa.array([sketch(h).view(np.int64) if len(h) else None for h in found], pa.list_(pa.int64()))
                keys = pa.array([set_key(h) for h in found], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(fps), sketches, keys], ["doc_id", "fp", "sketch", "key"])
        release_unused()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(run, "doc_id long, fp long, sketch array<long>, key binary")


def _meeting(low: np.ndarray, spent: np.ndarray, rest: int, at_once: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Variants in order, and the places of the distinct fingerprints that have them; each variant comes whole, in one of several parts."""
    half = TABLE_RADIUS // 2
    made = [(np.flatnonzero(spent <= half - int(m).bit_count()), int(m)) for m in simhash_ball.flips(rest, half)]
    total = sum(len(at) for at, _ in made)
    deeper = max(0, (max(1, total) // at_once).bit_length())
    for part in range(1 << deeper):
        variants, owner = [], []
        for at, m in made:
            v = low[at] ^ m
            pick = (v >> (rest - deeper)) == part
            variants.append(v[pick])
            owner.append(at[pick])
        v, o = np.concatenate(variants), np.concatenate(owner)
        order = np.lexsort((o, v))
        if len(v):
            yield v[order], o[order]


def links_in_slice(subs: np.ndarray, ids: np.ndarray, lead: int, value: int, at_once: int = SLICE_VARIANTS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the ids whose fingerprints have a variant in common that begins with the bits of `value`: each with the smallest that it meets, and the smallest of its cluster. Every
    fingerprint that meets another is named, by its smallest id, with at most one link an id."""
    rest = TABLE_BITS - lead
    order = np.lexsort((ids, subs))
    subs, ids = subs[order], ids[order]
    first = np.concatenate([[True], subs[1:] != subs[:-1]])
    head = np.flatnonzero(first)[np.cumsum(first) - 1]
    equal = ~first & ((subs >> rest) == value)
    left, right = [ids[head[equal]]], [ids[equal]]
    fps, names = subs[first], ids[first]
    for v, o in _meeting(fps & ((1 << rest) - 1), np.bitwise_count((fps >> rest) ^ value), rest, at_once):
        o = names[o]
        order = np.lexsort((o, v))
        v, o = v[order], o[order]
        opens = np.concatenate([[True], v[1:] != v[:-1]])
        head = np.flatnonzero(opens)[np.cumsum(opens) - 1]
        left.append(o[head[~opens]])
        right.append(o[~opens])
    b, a = np.unique(np.stack([np.concatenate(right), np.concatenate(left)]), axis=1)
    chosen = np.concatenate([[True], b[1:] != b[:-1]])[: len(b)]
    # whose holders all meet a smaller one, and who meets no smaller one itself, is named by its first link
    left_out = np.flatnonzero(~np.isin(a, np.concatenate([a[chosen], b[chosen]])))
    chosen[left_out[np.unique(a[left_out], return_index=True)[1]]] = True
    return a[chosen], b[chosen], clusters(a, b)[chosen]


def clusters(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For each link the smallest node that it is connected with."""
    nodes, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    least = np.arange(len(nodes))
    while True:
        low = np.minimum(least[x], least[y])
        following = least.copy()
        np.minimum.at(following, x, low)
        np.minimum.at(following, y, low)
        following = following[following]  # as far as is known already
        if (following == least).all():
            return nodes[least[x]]
        least = following


def pairs_in_slice(
    subs: np.ndarray, ids: np.ndarray, groups: np.ndarray, lead: int, value: int, at_once: int = SLICE_VARIANTS, sketches: np.ndarray | None = None
) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs of ids of different groups whose fingerprints have a variant in common that begins with the bits of `value`, in pieces of bounded size; with
    sketches (a row of words per id) those whose sketches are alike."""
    rest = TABLE_BITS - lead
    order = np.lexsort((ids, groups, subs))
    subs, ids, groups = subs[order], ids[order], groups[order]
    sketches = sketches[order] if sketches is not None else None
    other = np.concatenate([[True], subs[1:] != subs[:-1]])
    units = np.flatnonzero(other | np.concatenate([[True], groups[1:] != groups[:-1]]))  # one a fingerprint and group
    size, of = np.diff(np.append(units, len(subs))), groups[units]
    begins, firsts = np.flatnonzero(other), np.flatnonzero(other[units])
    held = np.diff(np.append(firsts, len(units)))
    least, most = of[firsts], of[firsts + held - 1]
    fps = subs[begins]
    own = np.flatnonzero(((fps >> rest) == value) & (held > 1))
    met = [np.stack([own, own])]
    for v, o in _meeting(fps & ((1 << rest) - 1), np.bitwise_count((fps >> rest) ^ value), rest, at_once):
        for step in range(1, TABLE_BITS + 1):  # a variant has at most TABLE_BITS + 1 different fingerprints in its ball
            same = np.flatnonzero(v[step:] == v[:-step])
            if not len(same):
                break
            met.append(np.unique(np.stack([o[same], o[same + step]]), axis=1))
    x, y = np.unique(np.concatenate(met, axis=1), axis=1)
    open_ = np.minimum(least[x], least[y]) != np.maximum(most[x], most[y])
    at_most = max(1, min(SLICE_PAIRS, at_once // 4))
    for one, two in _products(firsts, held, x[open_], y[open_], at_most):
        apart = (of[one] != of[two]) & ((subs[units[one]] != subs[units[two]]) | (one < two))
        for left, right in _products(units, size, one[apart], two[apart], at_most):
            if sketches is not None:
                alike = np.bitwise_count(sketches[left] ^ sketches[right]).sum(axis=1, dtype=np.int64) <= MOST_BITS
                left, right = left[alike], right[alike]
            if len(left):
                yield ids[left], ids[right]


def _products(begins: np.ndarray, held: np.ndarray, x: np.ndarray, y: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Each member of x[i] with each of y[i], in pieces of about `most`; a group g has held[g] members from begins[g] on."""

    def pieces(counts: np.ndarray) -> Iterator[tuple[int, int]]:
        reach, at = np.cumsum(counts), 0
        while at < len(counts):
            end = max(at + 1, int(np.searchsorted(reach, (reach[at - 1] if at else 0) + most, side="right")))
            yield at, end
            at = end

    def members(groups: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = held[groups]
        row = np.repeat(np.arange(len(groups)), n)
        return row, np.arange(len(row)) - (np.cumsum(n) - n)[row] + begins[groups][row]

    for at, end in pieces(held[x]):
        row, left = members(x[at:end])
        right_of = y[at:end][row]
        for begin, stop in pieces(held[right_of]):
            at_left, right = members(right_of[begin:stop])
            yield left[begin:stop][at_left], right


def _equal(subs: np.ndarray, ids: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether the fingerprints of a and b are the same."""
    order = np.argsort(ids)
    at = lambda x: subs[order[np.searchsorted(ids, x, sorter=order)]]
    return at(a) == at(b)


def _packed(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """Binaries that hold the values between neighbouring bounds."""
    offsets = (bounds * values.itemsize).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(values))])


def _by_place(places: np.ndarray, subs: np.ndarray, ids: np.ndarray) -> pa.RecordBatch:
    """One row a place, with the fingerprints and the carried words of those that go there."""
    order = np.argsort(places, kind="stable")
    cuts = np.flatnonzero(np.diff(places[order], prepend=-1))
    packed = [_packed(v, np.append(cuts, len(order)) * (v.size // max(1, len(v)))) for v in (subs[order], ids[order])]
    return pa.RecordBatch.from_arrays([pa.array(places[order[cuts]].astype(np.int32)), *packed], ["place", "subs", "ids"])


def candidates(sketches: DataFrame, lead: int = 4) -> DataFrame:
    """a, b (a < b): pairs that meet in some table. sketches: doc_id, sketch, and for the second pass root, the component of the row, and the
    places it goes to.

    Without root each row goes to all its places and is paired with the smallest that it meets in each; place, cluster and whether the fingerprints are equal are told. With it all rows
    that meet, are of different components and have sketches that are alike are paired."""
    second = "root" in sketches.columns
    carried = ["doc_id", "root"] if second else ["doc_id"]
    masks = [int(m) for m in simhash_ball.flips(lead, TABLE_RADIUS // 2)]

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for begin in range(0, whole.num_rows, SPREAD_ROWS):
                batch = whole.slice(begin, SPREAD_ROWS)
                ids = np.stack([batch.column(c).to_numpy(zero_copy_only=False) for c in carried], axis=1)
                words = batch.column("sketch").flatten().to_numpy(zero_copy_only=False)
                subs = words.view(np.uint32).reshape(len(ids), TABLES)
                if second:
                    ids = np.concatenate([ids, words.reshape(len(ids), SKETCH_WORDS)], axis=1)
                    places = batch.column("places").flatten().to_numpy(zero_copy_only=False).astype(np.int64)
                    row = np.repeat(np.arange(len(ids)), batch.column("places").value_lengths().to_numpy(zero_copy_only=False))
                    yield _by_place(places, subs[row, places >> lead], ids[row])
                    continue
                for t in range(TABLES):
                    own = subs[:, t].astype(np.int64) >> (TABLE_BITS - lead)
                    places = np.concatenate([t << lead | own ^ m for m in masks])
                    yield _by_place(places, np.tile(subs[:, t], len(masks)), np.tile(ids, (len(masks), 1)))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def close(place: int, held: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
            subs, ids, value = np.concatenate([s for s, _ in held]), np.concatenate([i for _, i in held]), place & ((1 << lead) - 1)
            if second:
                for a, b in pairs_in_slice(subs, ids[:, 0], ids[:, 1], lead, value, sketches=ids[:, 2:]):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])
                return
            a, b, cluster = links_in_slice(subs, ids[:, 0], lead, value)
            if len(a):
                told = [pa.array(np.full(len(a), place, np.int32)), pa.array(cluster), pa.array(_equal(subs, ids[:, 0], a, b))]
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), *told], ["a", "b", "place", "cluster", "equal"])

        current, held = None, []
        for batch in batches:
            places = batch.column("place").to_numpy(zero_copy_only=False)
            if not len(places):
                continue
            cuts = [0, *(np.flatnonzero(np.diff(places)) + 1).tolist(), len(places)]
            for begin, end in itertools.pairwise(cuts):
                if places[begin] != current:
                    if held:
                        yield from close(int(current), held)
                    current, held = places[begin], []
                raw = [b"".join(batch.column(c).slice(begin, end - begin).to_pylist()) for c in ("subs", "ids")]
                held.append((np.frombuffer(raw[0], np.uint32).astype(np.int64), np.frombuffer(raw[1], np.int64).reshape(-1, len(carried) + SKETCH_WORDS * second)))
        if held:
            yield from close(int(current), held)
        release_unused()

    sent = sketches.select(*carried, "sketch", *["places"] * second).mapInArrow(spread, "place int, subs binary, ids binary")
    met = sent.repartition(partitions(sketches.sparkSession), "place").sortWithinPartitions("place").mapInArrow(meet, "a long, b long" + ", place int, cluster long, equal boolean" * (not second))
    if not second:
        return met
    return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()


def similarity() -> Column:
    """Jaccard similarity of the columns set_a and set_b."""
    common = F.size(F.array_intersect("set_a", "set_b"))
    return common / F.greatest(F.size("set_a") + F.size("set_b") - common, F.lit(1))


def with_shingles(docs: DataFrame) -> DataFrame:
    """doc_id, shingles: the distinct hashes of the text's shingles, and key, which stands for them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, most=1 << 20):
                found = [shingles(t).view(np.int64) for t in part.column("text").cast(pa.binary()).to_pylist()]
                columns = [part.column("doc_id"), pa.array(found, pa.list_(pa.int64())), pa.array([set_key(h) for h in found], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "shingles", "key"])
        release_unused()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(run, "doc_id long, shingles array<long>, key binary")


def sets_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """doc_id, shingles, key of the documents whose doc_id is in `ids` (column doc_id)."""
    wanted = ids.select(F.col("doc_id").alias("_wanted"))
    return with_shingles(docs.join(wanted, F.col("doc_id").cast("long") == F.col("_wanted"), "left_semi"))


def verified(pairs: DataFrame, sets: Callable[[DataFrame], DataFrame], least: float = SIMILARITY) -> DataFrame:
    """The pairs (a, b) whose texts have at least this Jaccard similarity. sets: from ids (doc_id) to doc_id, shingles. Sets are made once a document, and compared
    row by row in the JVM."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    made = staged(sets(ids).select("doc_id", "shingles"))
    side = lambda name: made.select(F.col("doc_id").alias(name), F.col("shingles").alias(f"set_{name}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").where(similarity() >= least).select("a", "b").distinct()


def near_pairs(sketches: DataFrame, docs: DataFrame) -> DataFrame:
    """a, b: verified pairs of near copies among the rows of `sketches` (doc_id, sketch), whose texts are in `docs`."""
    return pairs_by_sets(sketches, lambda ids: sets_of(docs, ids))


def unsettled(met: DataFrame, roots: DataFrame, lead: int) -> DataFrame:
    """doc_id, places: where each text has to be compared again, for what it may meet there is not all of one component.

    Texts of equal fingerprint are named in its own place; elsewhere the smallest of them, `rep`, stands for all."""
    named = F.explode(F.array(F.struct(F.col("a").alias("doc_id"), F.col("a").alias("rep")), F.struct(F.col("b").alias("doc_id"), F.when(F.col("equal"), F.col("a")).otherwise(F.col("b")).alias("rep"))))
    members = met.select("place", "cluster", named.alias("m")).select("place", "cluster", "m.*").distinct().join(roots, "doc_id", "left")
    members = staged(members.select("place", F.shiftright("place", lead).alias("table"), "cluster", "doc_id", "rep", F.coalesce("root", "doc_id").alias("root")))
    apart = lambda *by: members.groupBy(*by).agg(F.min("root").alias("least"), F.max("root").alias("most")).where("least <> most").select(*by)
    open_ = apart("place", "cluster").union(members.join(apart("table", "rep"), ["table", "rep"]).select("place", "cluster")).distinct()
    reps = staged(members.join(open_, ["place", "cluster"]).select("place", "table", "rep").distinct())
    others = members.where("doc_id <> rep").select("table", "rep", "doc_id")
    wanted = reps.select("place", F.col("rep").alias("doc_id")).union(reps.join(others, ["table", "rep"]).select("place", "doc_id"))
    return wanted.groupBy("doc_id").agg(F.collect_set("place").alias("places"))


def pairs_by_sets(sketches: DataFrame, sets: Callable[[DataFrame], DataFrame]) -> DataFrame:
    rows = staged(sketches.where("doc_id is not null and sketch is not null"))
    lead = min(TABLE_BITS - 8, simhash_ball.leading_bits(rows.count(), TABLE_RADIUS, least=4))
    side = lambda name: rows.select(F.col("doc_id").alias(name), F.col("sketch").alias(f"s_{name}"))
    differing = F.aggregate(F.zip_with("s_a", "s_b", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda n, x: n + x)

    met = staged(candidates(rows, lead))
    pairs = met.select("a", "b").distinct()
    first = staged(pairs.join(side("a"), "a").join(side("b"), "b").where(differing <= MOST_BITS).select("a", "b").distinct())
    found = staged(verified(first, sets))
    roots = staged(simhash_ball.connected(found).withColumnRenamed("node", "doc_id"))
    again = staged(rows.join(unsettled(met, roots, lead), "doc_id").join(roots, "doc_id", "left").select("doc_id", "sketch", "places", F.coalesce("root", "doc_id").alias("root")))
    rest = staged(candidates(again, lead).join(first, ["a", "b"], "left_anti"))
    return found.union(verified(rest, sets))


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """One document of each group stays, that of the smallest doc_id. Two links make the groups, together: fingerprints within 4 bits (`simhash_ball`), and near
    copies among all texts, of which one stands for each shingle set. A doc_id with several texts stays if it is the smallest of any of their groups. Rows without
    a doc_id can't be named: one of each text stays."""
    marked = staged(with_sketches(docs))
    # a node is a fingerprint with a shingle set; nodes are numbered, as a doc_id may have several
    nodes = staged(marked.groupBy("fp", "key").agg(F.min("doc_id").alias("first_id"), F.first("sketch").alias("sketch")).withColumn("node", F.monotonically_increasing_id()))
    by_fp = staged(nodes.groupBy("fp").agg(F.min("node").alias("of_fp")))
    sets = nodes.where("key is not null and first_id is not null")
    by_key = staged(sets.groupBy("key").agg(F.min(F.struct("node", "first_id")).alias("least")).select("key", F.col("least.node").alias("of_key"), F.col("least.first_id").alias("named")))

    def shingle_sets(ids: DataFrame) -> DataFrame:
        wanted = by_key.join(ids.withColumnRenamed("doc_id", "of_key"), "of_key")
        made = sets_of(docs, wanted.select(F.col("named").alias("doc_id"))).withColumnRenamed("doc_id", "named")
        return made.join(wanted, ["named", "key"]).select(F.col("of_key").alias("doc_id"), "shingles").dropDuplicates(["doc_id"])

    near = pairs_by_sets(sets.join(by_key, F.col("node") == F.col("of_key")).select(F.col("node").alias("doc_id"), "sketch"), shingle_sets)
    distinct = by_fp.select("fp")
    balls = simhash_ball.ball_links(distinct, lead=simhash_ball.leading_bits(by_fp.count()))
    end = lambda name: by_fp.select(F.col("fp").alias(name), F.col("of_fp").alias(f"_{name}"))
    links = balls.join(end("a"), "a").join(end("b"), "b").select(F.col("_a").alias("a"), F.col("_b").alias("b"))
    links = links.union(nodes.join(by_fp, "fp").select("node", "of_fp")).union(sets.join(by_key, "key").select("node", "of_key")).union(near)
    roots = simhash_ball.connected(links)
    rooted = staged(nodes.join(roots, "node", "left").select("fp", "key", "first_id", F.coalesce("root", "node").alias("root")))
    names = rooted.groupBy("root").agg(F.min("first_id").alias("name"))
    # the name of a group is the least first_id of its nodes, so only the doc_id a node has first can be a name
    stays = rooted.join(names, "root").where("first_id = name").select(F.col("first_id").alias("doc_id")).distinct()
    return simhash_ball.named_rows(docs, stays)
