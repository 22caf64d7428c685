"""Exact substring deduplication with suffix arrays.

Every byte covered by a 100-byte string that also starts earlier in the corpus (smaller doc_id, or earlier in the same document) is
removed; strings are judged on the input.

1. Each window of 100 bytes gets a key, the least hash of the 32-byte strings in it: equal windows have equal keys, and neighbouring windows mostly
   share one, so a text falls into runs of about 35 windows. Only runs whose key or whose least string occurs twice can hold repeats.
2. Runs are dealt out by key. A key that a batch holds many times is sent once from there, the other runs pass by under a random key, so
   no task gets more than one run of a key from each batch.
3. The runs with a repeated key fetch their bytes, meet again by key and are sorted as suffixes, in two stages: suffixes smaller than
   their successors are sorted directly (to 100 bytes), all others are induced by one scan of the buckets of first bytes. Adjacent
   common prefixes of 100 bytes form classes; every window but the earliest of its class is a repeat. Copies of a whole run
   within a batch are collapsed before this, and a key with very many different runs is sorted class by class of its windows' heads.
4. Repeats are united per document and cut out. Texts are shuffled once, by document; both joins read the same exchange.

Defined results: null text counts as empty; texts under 100 bytes lose nothing unless a longer text's rule applies (never); null doc_id comes
before all others and stays null in the result; repeated rows (equal doc_id and text) are one document and get equal results; rows of equal doc_id
and different text are ordered by the text's checksum, and where it is equal by a second one; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import partitions, releasing, slices, staged, table, whole_text

WINDOW = 100
GRAM = 32
SPAN_BYTES = 1 << 20
SORT_BYTES = 3 << 20
NO_ID = -(1 << 63)
#: Kinds of runs: the first of a key that a batch holds several times, the others of it, and those that may hold repeats by themselves.
LEADS, PASSES, INSIDE = 1, 2, 3


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE_VALUES = _mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE = 0xD1342543DE82EF95


def window_keys(data: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """The key of each window of the bytes, and the hash of the gram at its beginning; gram must be a power of two."""
    n = len(data)
    if n < window:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    h, length, factor = _BYTE_VALUES[data], 1, _BASE
    while length < gram:
        h = h[:-length] * np.uint64(factor) + h[length:]
        length, factor = 2 * length, factor * factor & 0xFFFFFFFFFFFFFFFF
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    grams = h[: n - window + 1]
    width, have = window - gram + 1, 1
    while 2 * have <= width:
        h = np.minimum(h[:-have], h[have:])
        have *= 2
    if have < width:
        h = np.minimum(h[: len(h) - (width - have)], h[width - have :])
    return h, grams


def key_runs(texts: list[bytes], window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """Runs of windows of equal key: which text, first window, number of windows, key, and whether the key's gram occurs twice (then windows may repeat inside)."""
    found: list[tuple] = []
    held: list[tuple[int, int, bytes]] = []
    size = 0

    def close() -> None:
        nonlocal held, size
        if held:
            found.append(_runs_of_spans(held, window, gram))
        held, size = [], 0

    for i, text in enumerate(texts):
        if len(text) < window:
            continue
        for begin in range(0, len(text) - window + 1, SPAN_BYTES):
            span = text[begin : begin + SPAN_BYTES + window - 1]
            held.append((i, begin, span))
            size += len(span)
            if size >= SPAN_BYTES:
                close()
    close()
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, bool)
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _runs_of_spans(spans: list[tuple[int, int, bytes]], window: int, gram: int) -> tuple:
    keys, grams = window_keys(np.frombuffer(b"".join(s[2] for s in spans), np.uint8), window, gram)
    lengths = np.array([len(s[2]) for s in spans], np.int64)
    begins = np.cumsum(lengths) - lengths
    last = begins + lengths - window  # last window of each span
    opens = np.empty(len(keys), bool)
    opens[0] = True
    np.not_equal(keys[1:], keys[:-1], out=opens[1:])
    opens[begins[begins < len(keys)]] = True
    past = last + 1
    opens[past[past < len(keys)]] = True
    first = np.flatnonzero(opens)
    ends = np.append(first[1:], len(keys))
    # a window whose least gram has just been left behind, and whose key is the same still: there is another such gram
    again = np.zeros(len(first), bool)
    again[np.searchsorted(first, np.flatnonzero((grams[:-1] == keys[:-1]) & ~opens[1:]) + 1, side="right") - 1] = True
    span = np.searchsorted(begins, first, side="right") - 1
    real = first <= last[span]
    first, ends, span, again = first[real], ends[real], span[real], again[real]
    which = np.array([s[0] for s in spans], np.int64)[span]
    offset = np.array([s[1] for s in spans], np.int64)[span] + first - begins[span]
    return which, offset, np.minimum(ends, last[span] + 1) - first, keys[first], again


def _binary(column: pa.Array) -> list[bytes]:
    return column.cast(pa.binary()).to_pylist()


RUNS = "dealt long, doc_id long, place long"


def _emit_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs of every text; those of a key that the batch has already sent pass by. place: first window << 32 | tag << 2 | kind."""
    for batch in batches:
        collected = []
        for part in slices(batch):
            which, offset, _, key, inside = key_runs(_binary(part.column("text")))
            if len(which):
                ids = part.column("doc_id").to_numpy(zero_copy_only=False)[which]
                tags = part.column("tag").to_numpy(zero_copy_only=False)[which]
                collected.append((key, ids, offset << 32 | tags << 2, inside))
        if not collected:
            continue
        key, ids, place, inside = (np.concatenate(x) for x in zip(*collected, strict=True))
        order = np.argsort(key, kind="stable")
        ranked = key[order]
        again = np.concatenate([[False], ranked[1:] == ranked[:-1]])
        kind = np.zeros(len(key), np.int64)
        kind[order[np.flatnonzero(again)]] = PASSES
        leads = np.flatnonzero(again[1:] & ~again[:-1])
        kind[order[leads]] = LEADS
        kind[inside & (kind != PASSES)] = INSIDE
        dealt = np.where(kind == PASSES, _mixed(place.view(np.uint64) + ids.view(np.uint64)), key)
        columns = (dealt.view(np.int64), ids, place | kind)
        for at in range(0, len(key), 1 << 17):
            yield pa.RecordBatch.from_arrays([pa.array(c[at : at + (1 << 17)]) for c in columns], ["dealt", "doc_id", "place"])


def _repeated_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of all runs of a key, those with company. Rows come sorted by key; only the last one of a batch waits for the next batch."""
    kept: tuple[np.ndarray, ...] | None = None  # the last row, and whether it has had company so far
    for batch in batches:
        key, ids, place = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("dealt", "doc_id", "place"))
        passing = (place & 3) == PASSES
        if passing.any():
            yield _candidates(ids[passing], place[passing])
        key, ids, place = (x[~passing] for x in (key, ids, place))
        company = (place & 3) != 0
        if kept is not None:
            key, ids, place, company = (np.concatenate(x) for x in zip(kept, (key, ids, place, company), strict=True))
        if not len(key):
            continue
        same = key[1:] == key[:-1]
        company[1:] |= same
        company[:-1] |= same
        kept = (key[-1:], ids[-1:], place[-1:], company[-1:])
        chosen = company[:-1]
        if chosen.any():
            yield _candidates(ids[:-1][chosen], place[:-1][chosen])
    if kept is not None and kept[3][0]:
        yield _candidates(kept[1], kept[2])


def _candidates(ids: np.ndarray, place: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x) for x in (ids, (place & 0xFFFFFFFF) >> 2, place >> 32)], ["doc_id", "tag", "first"])


SNIPPETS = "dealt long, doc_id long, place long, n long, bytes binary"


def _emit_snippets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bytes of each candidate run. Within a batch only the earliest of equal runs is sent on; the others are repeats, and pass by without their bytes.

    A text's runs are found again here, as its candidates only say where they begin.
    """
    for batch in batches:
        for part in slices(batch, "text", 2 << 20):
            seen: dict[tuple[int, bytes], tuple] = {}
            passing: list[tuple] = []
            texts = _binary(part.column("text"))
            lists = part.column("candidates")
            counts = np.diff(lists.offsets.to_numpy())
            wanted = np.repeat(np.arange(len(texts)), counts) << 32 | lists.flatten().to_numpy(zero_copy_only=False)
            which, offset, n, key, _ = key_runs(texts)
            chosen = np.isin(which << 32 | offset, wanted)
            ids, tags = part.column("doc_id").to_pylist(), part.column("tag").to_pylist()
            for d, first, windows, k in zip(*(x[chosen].tolist() for x in (which, offset, n, key.view(np.int64))), strict=True):
                here, name = (ids[d], tags[d], first, windows), (k, texts[d][first : first + windows + WINDOW - 1])
                before = seen.get(name)
                if before is None or here < before:
                    seen[name] = here
                if before is not None and before != here:
                    passing.append((k, *max(here, before)))
            rows = [(k, *here, snippet) for (k, snippet), here in seen.items()] + [(*p, None) for p in passing]
            if not rows:
                continue
            dealt, doc_id, tag, first, windows, data = zip(*rows, strict=True)
            doc_id, tag, first, windows = (np.array(x, np.int64) for x in (doc_id, tag, first, windows))
            lost = np.arange(len(rows)) >= len(seen)
            spread = _mixed(doc_id.view(np.uint64) + first.view(np.uint64)).view(np.int64)
            columns = [np.where(lost, spread, np.array(dealt, np.int64)), doc_id, first << 32 | tag << 2, windows]
            yield pa.RecordBatch.from_arrays([*map(pa.array, columns), pa.array(data, pa.binary())], [c.split()[0] for c in SNIPPETS.split(", ")])


def _emit_repeats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by key; whole keys are gathered to blocks of bounded size, and sorted as suffixes."""
    held: list[tuple] = []
    size = 0

    def close(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        found = repeats_among(rows)
        if len(found[0]):
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["doc_id", "tag", "begin", "end"])

    for batch in batches:
        data = batch.column("bytes")
        lost = pc.is_null(data).to_numpy(zero_copy_only=False)
        key, doc_id, place, n = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("dealt", "doc_id", "place", "n"))
        tag, first = (place & 0xFFFFFFFF) >> 2, place >> 32
        if lost.any():
            yield pa.RecordBatch.from_arrays([pa.array(x[lost]) for x in (doc_id, tag, first, first + n - 1 + WINDOW)], ["doc_id", "tag", "begin", "end"])
        for row in zip(*(x[~lost].tolist() for x in (key, doc_id, tag, first)), data.filter(pa.array(~lost)).to_pylist(), strict=True):
            if size >= SORT_BYTES and held[-1][0] != row[0]:
                yield from close(held)
                held, size = [], 0
            held.append(row)
            size += len(row[4])
    if held:
        yield from close(held)


def repeats_among(rows: list[tuple], window: int = WINDOW, most: int = 4 * SORT_BYTES) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """rows: (key, doc_id, tag, first, bytes). The byte ranges (doc_id, tag, begin, end) of windows that are not the earliest of their kind."""
    rows = sorted({(r[1], r[2], r[3], len(r[4])): r for r in rows}.values(), key=lambda r: r[1:4])
    doc_id, tag, first = (np.array([r[i] for r in rows], np.int64) for i in (1, 2, 3))
    # A zero byte ends each run; it compares as less than any byte of a text.
    lengths = np.array([len(r[4]) for r in rows], np.int64)
    text = np.frombuffer(b"\0".join(r[4] for r in rows) + b"\0" * (window + 16), np.uint8)
    begins = np.cumsum(lengths + 1) - lengths - 1
    n = lengths - window + 1
    if len(text) <= most:
        words = big_endian_words(text)
        ranked = two_stage_order(text, words, begins, n, begins + lengths)
        lost = _later_of_class(ranked, words, window)
    else:  # one key with very many different runs
        lost = _later_by_class(text, begins, n, len(text) // most + 1, window)
    if not len(lost):
        return doc_id[:0], doc_id[:0], doc_id[:0], doc_id[:0]
    lost = np.sort(lost)  # positions are in the order of document and start
    row = np.searchsorted(begins, lost, side="right") - 1
    opens = np.concatenate([[True], (lost[1:] != lost[:-1] + 1) | (row[1:] != row[:-1])])
    a = np.flatnonzero(opens)
    b = np.append(a[1:], len(lost)) - 1
    row = row[a]
    return doc_id[row], tag[row], first[row] + lost[a] - begins[row], first[row] + lost[b] - begins[row] + window


def _later_by_class(text: np.ndarray, begins: np.ndarray, n: np.ndarray, classes: int, window: int, rows: int = 1 << 14) -> np.ndarray:
    """Windows that are not the earliest of their kind, class by class of a hash of the whole window; beside the bytes themselves only the windows of one class, and the
    hashes of some rows, are held at once."""
    factor = np.uint64(_BASE) ** np.arange(window - 1, -1, -1, dtype=np.uint64)

    def positions(c: int) -> Iterator[np.ndarray]:
        for at in range(0, len(begins), rows):
            some = n[at : at + rows]
            p = np.repeat(begins[at : at + rows] - (np.cumsum(some) - some), some) + np.arange(some.sum())
            h = np.zeros(len(p), np.uint64)
            for k in range(window):
                h += _BYTE_VALUES[text[p + k]] * factor[k]
            yield p[_mixed(h) % np.uint64(classes) == c]

    lost = []
    for c in range(classes):
        p = np.concatenate(list(positions(c)))
        held = np.lib.stride_tricks.sliding_window_view(text, window)[p]
        order = np.lexsort((p, held.view(f"V{window}").ravel())) if len(p) else p
        held, p = held[order], p[order]
        lost.append(p[1:][(held[1:] == held[:-1]).all(axis=1)])
    return np.concatenate(lost)


def big_endian_words(text: np.ndarray) -> np.ndarray:
    """At each place the next eight bytes as one number, so that numbers compare as the bytes do."""
    w = text.astype(np.uint64)
    for size in (1, 2, 4):
        following = np.concatenate([w[size:], np.zeros(size, np.uint64)])
        w = w << np.uint64(8 * size) | following
    return w


def direct_order(words: np.ndarray, positions: np.ndarray, depth: int = WINDOW) -> np.ndarray:
    """The positions by their first `depth` bytes: by the first eight, then by eight more within ties that differ there."""
    first = words[positions]
    order = np.argsort(first, kind="stable")
    p, first = positions[order], first[order]
    opens = np.concatenate([[True], first[1:] != first[:-1]])[: len(p)]
    limit = len(words) - 1
    for at in range(8, depth, 8):
        closes = np.append(opens[1:], True)
        tied = np.flatnonzero(~(opens & closes))
        if not len(tied):
            break
        group = np.cumsum(opens)[tied]
        w = words[np.minimum(p[tied] + at, limit)]
        if depth - at < 8:
            w >>= np.uint64(8 * (8 - depth + at))
        differs = (group[1:] == group[:-1]) & (w[1:] != w[:-1])
        if not differs.any():
            continue
        uneven = np.zeros(int(group[-1]) + 1, bool)
        uneven[group[1:][differs]] = True
        mixed = uneven[group]
        some, w, group = tied[mixed], w[mixed], group[mixed]
        again = np.lexsort((w, group))
        p[some] = p[some[again]]
        w, group = w[again], group[again]
        opens[some[1:]] |= w[1:] != w[:-1]
    return p


def two_stage_order(text: np.ndarray, words: np.ndarray, begins: np.ndarray, n: np.ndarray, ends: np.ndarray, depth: int = WINDOW) -> np.ndarray:
    """The windows of all runs in suffix order, to `depth` bytes. begins, n: first window and number of windows of each run; ends: its closing zero."""
    code = text.astype(np.int16) + 1
    code[ends] = 0
    code[ends[-1] :] = 0
    size = int(ends[-1]) + 1
    code = code[:size]
    step = np.zeros(size, np.int8)
    np.sign(code[1:] - code[:-1], out=step[:-1], casting="unsafe")
    # a run of equal bytes rises or falls as what follows it does
    at = np.where(step != 0, np.arange(size), size - 1)
    at = np.minimum.accumulate(at[::-1])[::-1]
    rises = step[at] > 0
    closing = code == 0
    stops = rises | closing
    # a run's last windows need the suffixes after them up to the first that is sorted directly
    used = np.zeros(size + 1, np.int32)
    next_stop = np.minimum.accumulate(np.where(stops, np.arange(size), size - 1)[::-1])[::-1]
    last = begins + n - 1
    np.add.at(used, begins, 1)
    np.add.at(used, np.where(rises[last], last, next_stop[last]) + 1, -1)
    used = np.cumsum(used[:size]) > 0
    induced = used & ~stops
    seeds = np.flatnonzero(used & rises & ~closing)
    seeds = direct_order(words, seeds, depth)
    seed_bounds = np.searchsorted(code[seeds], np.arange(258))
    waiting: list[list[np.ndarray]] = [[] for _ in range(258)]
    ranked: list[np.ndarray] = []

    def induce(suffixes: np.ndarray, own: int) -> np.ndarray:
        """Deals the predecessors out to their buckets, in order; those of this bucket are returned."""
        before = suffixes[suffixes > 0] - 1
        before = before[induced[before]]
        if not len(before):
            return before
        bucket = code[before]
        order = np.argsort(bucket, kind="stable")
        before, bucket = before[order], bucket[order]
        cuts = np.flatnonzero(np.diff(bucket)) + 1
        here = before[:0]
        for group in np.split(before, cuts):
            c = int(code[group[0]])
            if c == own:
                here = group
            else:
                waiting[c].append(group)
        return here

    induce(np.flatnonzero(used & closing), 0)
    for c in range(1, 257):
        front = np.concatenate(waiting[c]) if waiting[c] else seeds[:0]
        waiting[c] = []
        while len(front):
            ranked.append(front)
            front = induce(front, c)
        direct = seeds[seed_bounds[c] : seed_bounds[c + 1]]
        if len(direct):
            ranked.append(direct)
            induce(direct, c)
    everything = np.concatenate(ranked) if ranked else seeds[:0]
    window = np.zeros(size + 1, np.int32)
    np.add.at(window, begins, 1)
    np.add.at(window, begins + n, -1)
    return everything[(np.cumsum(window) > 0)[everything]]


def _later_of_class(ranked: np.ndarray, words: np.ndarray, depth: int) -> np.ndarray:
    """Adjacent suffixes with a common prefix of `depth` bytes are one class; all but the first place of each class."""
    if len(ranked) < 2:
        return ranked[:0]
    equal = np.flatnonzero(words[ranked[1:]] == words[ranked[:-1]])
    for at in range(8, depth, 8):
        a, b = words[ranked[equal] + at], words[ranked[equal + 1] + at]
        if depth - at < 8:
            shift = np.uint64(8 * (8 - depth + at))
            a, b = a >> shift, b >> shift
        equal = equal[a == b]
    opens = np.ones(len(ranked), bool)
    opens[equal + 1] = False
    first = np.flatnonzero(opens)
    least = np.minimum.reduceat(ranked, first)
    return ranked[ranked != np.repeat(least, np.diff(np.append(first, len(ranked))))]


def united(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for begin, end in sorted(spans):
        if out and begin <= out[-1][1]:
            out[-1][1] = max(out[-1][1], end)
        else:
            out.append([begin, end])
    return [(b, e) for b, e in out]


def kept_bytes(text: bytes, spans: list[tuple[int, int]]) -> bytes:
    at, parts = 0, []
    for begin, end in spans:
        parts.append(text[at:begin])
        at = end
    return b"".join([*parts, text[at:]])


def on_characters(text: bytes, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The spans without characters that they cut."""
    out = []
    for begin, end in spans:
        while begin < end and text[begin] & 0xC0 == 0x80:
            begin += 1
        while end > begin and end < len(text) and text[end] & 0xC0 == 0x80:
            end -= 1
        if begin < end:
            out.append((begin, end))
    return out


def text_tag() -> Column:
    """30 bits of the text's checksum: by them rows of one doc_id are ordered, and told apart where no other text of the doc_id has the same."""
    return F.shiftrightunsigned(F.crc32(whole_text().cast("binary")), 2)


def moved_tags(texts: DataFrame) -> DataFrame | None:
    """doc_id, digest, moved: new tags for texts that share doc_id and tag with another text, none where there are no such. texts: doc_id, tag, digest."""
    clash = staged(texts.groupBy("doc_id", "tag").agg(F.min("digest").alias("least"), F.max("digest").alias("most")).where("least <> most").select("doc_id").distinct())
    if clash.isEmpty():
        return None
    given = staged(texts.join(clash, "doc_id", "left_semi").distinct())
    now = given
    for salt in range(100):
        least = now.groupBy("doc_id", "tag").agg(F.min("digest").alias("least"))
        again = F.shiftrightunsigned(F.crc32(F.concat("digest", F.lit(f" {salt}")).cast("binary")), 2)
        ranked = now.join(least, ["doc_id", "tag"])
        if ranked.where("digest <> least").isEmpty():
            break
        now = staged(ranked.select("doc_id", F.when(F.col("digest") == F.col("least"), F.col("tag")).otherwise(again).alias("tag"), "digest"))
    else:
        raise RuntimeError("tags did not become different")
    return staged(now.withColumnRenamed("tag", "moved").join(given, ["doc_id", "digest"]).where("tag <> moved").select("doc_id", "digest", "moved"))


def with_tags(docs: DataFrame) -> DataFrame:
    """The rows with _order (doc_id, or NO_ID for null) and _tag; both are equal for rows of equal doc_id and text only (by SHA-256). No column may have these names."""
    order_id = F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID).cast("long"))
    digest = F.sha2(whole_text().cast("binary"), 256)
    moved = moved_tags(docs.select(order_id.alias("doc_id"), text_tag().alias("tag"), digest.alias("digest")))
    tagged = docs.withColumns({"_order": order_id, "_tag": text_tag()})
    if moved is None:
        return tagged
    moved = moved.withColumnsRenamed({"doc_id": "_o", "digest": "_d"})
    found = tagged.withColumn("_digest", digest).join(moved, (F.col("_order") == F.col("_o")) & (F.col("_digest") == F.col("_d")), "left")
    return found.withColumn("_tag", F.coalesce("moved", "_tag")).select(*docs.columns, "_order", "_tag")


def with_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, text and spans (array of begin, end; in bytes, not yet united), and further columns as they are."""
    return _repeats_of(with_tags(docs))


def _repeats_of(tagged: DataFrame) -> DataFrame:
    n = partitions(tagged.sparkSession)
    named = tagged.select(F.col("_order").alias("doc_id"), F.col("_tag").alias("tag"), whole_text().alias("text"))
    runs = named.mapInArrow(releasing(_emit_runs), RUNS).repartition(n, "dealt").sortWithinPartitions("dealt")
    candidates = runs.mapInArrow(releasing(_repeated_runs), "doc_id long, tag long, first long")
    by_doc = candidates.groupBy("doc_id", "tag").agg(F.collect_set("first").alias("candidates"))
    fetched = named.join(by_doc, ["doc_id", "tag"])
    snippets = fetched.mapInArrow(releasing(_emit_snippets), SNIPPETS).repartition(n, "dealt").sortWithinPartitions("dealt")
    repeats = snippets.mapInArrow(releasing(_emit_repeats), "doc_id long, tag long, begin long, end long")
    spans = repeats.groupBy("doc_id", "tag").agg(F.collect_set(F.struct("begin", "end")).alias("spans"))
    return named.join(spans, ["doc_id", "tag"], "left")


def digests(found: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                rows = [(None if d == NO_ID else d, *_digest(t, s)) for d, t, s in zip(part.column("doc_id").to_pylist(), _binary(part.column("text")), part.column("spans").to_pylist(), strict=True)]
                types = [pa.int64()] * 4 + [pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return found.select("doc_id", "text", "spans").mapInArrow(releasing(run), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def _digest(text: bytes, spans: list[dict] | None) -> tuple[int, int, int, str]:
    whole = united([(s["begin"], s["end"]) for s in spans or []])
    return len(text), sum(e - b for b, e in whole), len(whole), hashlib.sha256(kept_bytes(text, whole)).hexdigest()


def without_repeats(docs: DataFrame) -> DataFrame:
    """The documents with their repeats cut out, whole characters only; the columns are those of `docs`, and n_chars follows the text."""
    columns, types = docs.columns, dict(docs.dtypes)
    others = [c for c in columns if c not in ("text", "n_chars", "doc_id")]
    apart = {c: f"other{i}" for i, c in enumerate(others)}  # whatever their names, they are in nobody's way
    tagged = with_tags(docs.withColumnsRenamed(apart))
    found = _repeats_of(tagged)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                kept = []
                for t, s in zip(_binary(part.column("text")), part.column("spans").to_pylist(), strict=True):
                    spans = on_characters(t, united([(x["begin"], x["end"]) for x in s or []]))
                    kept.append(kept_bytes(t, spans).decode())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("tag"), pa.array(kept, pa.string())], ["doc_id", "tag", "text"])

    cut = found.select("doc_id", "tag", "text", "spans").mapInArrow(releasing(run), "doc_id long, tag long, text string").dropDuplicates(["doc_id", "tag"])
    rest = tagged.select("_order", "_tag", "doc_id", *apart.values())
    joined = rest.join(cut.withColumnsRenamed({"doc_id": "_o", "tag": "_t"}), (F.col("_order") == F.col("_o")) & (F.col("_tag") == F.col("_t")))
    return joined.select(*(F.char_length("text").cast(types[c]).alias(c) if c == "n_chars" else F.col(apart.get(c, c)).alias(c) for c in columns))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(with_repeats(table(spark, sf_dir, "documents")))
