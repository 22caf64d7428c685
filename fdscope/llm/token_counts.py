"""Exact token counts of texts of any length.

Short texts go to the library as they are. A huge one is encoded in overlapping chunks with offsets. Two neighbours are spliced at a place
in their overlap where both have a token boundary and no vocabulary piece holds the two characters around it side by side: every merge
yields a piece of the vocabulary, so no merge can cross that place, in the chunks or in the whole text. Where an overlap has no such place
it is doubled, at worst until the two chunks are one; then the stretch since the last sure place is encoded anew, twice as long each time, so that a
text without any such place costs a small multiple of encoding it once. Counts are therefore those of the library on the whole text.

Defined results: null text counts as empty (0 bytes, 0 tokens); any control or special string in a text is ordinary text, as is the
library's default; an empty table gives no rows; repeated rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

import bisect
import functools
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import slices, table, whole_text

MODEL = "piece_bpe_32k.model"
CHUNK_CHARS = 1 << 15
OVERLAP_CHARS = 256
TOKEN_LIMIT = 4096
SPACE = "▁"


@functools.lru_cache(maxsize=2)
def processor(path: str | None = None):
    import sentencepiece

    if path is None:
        from fdscope import _tokenizer_assets

        path = _tokenizer_assets.path(MODEL)
    return sentencepiece.SentencePieceProcessor(model_file=path)


@functools.lru_cache(maxsize=2)
def joined_pairs(path: str | None = None) -> frozenset[str]:
    """All pairs of characters that stand side by side in some piece."""
    model = processor(path)
    pieces = (model.id_to_piece(i) for i in range(model.get_piece_size()) if not model.is_byte(i) and not model.is_control(i))
    return frozenset(p[i : i + 2] for p in pieces for i in range(len(p) - 1))


def stable(before: str, after: str, pairs: frozenset[str]) -> bool:
    return (before + after).replace(" ", SPACE) not in pairs


def encode_with_offsets(text: str, model) -> tuple[list[int], list[int]]:
    """Token ids, and where each token's surface begins in the text (a byte of a character begins where the character does)."""
    found = model.encode(text, return_type="offset_mapping")
    return list(found["ids"]), [b for b, _ in found["offsets"]]


def encode_long(text: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS, path: str | None = None) -> list[int]:
    """The library's ids of the whole text, from chunks of it."""
    model, pairs = processor(path), joined_pairs(path)
    if len(text) <= chunk:
        return model.encode(text)
    done: list[int] = []
    begin, end = 0, chunk  # the chunk in hand; its tokens that end at or before `sure` are in `done`
    ids, begins = encode_with_offsets(text[:end], model)
    sure = 0
    while end < len(text):
        width, cut = overlap, None
        while True:
            start = max(sure, end - width)
            stop = min(len(text), max(end, start + chunk))
            next_ids, next_begins = encode_with_offsets(text[start:stop], model)
            cut = _common_cut(text, begin, begins, start, next_begins, max(sure, start), end, pairs)
            if cut is not None or start <= sure:
                break
            width *= 2
        if cut is None:  # not one safe place since `sure`: encode from there anew, with the next stretch
            stop = min(len(text), end + max(chunk, end - sure))
            ids, begins = encode_with_offsets(text[sure:stop], model) if sure == 0 else _encode_after(text, sure, stop, model)
            begin, end = sure, stop
            continue
        a, b = bisect.bisect_left(begins, cut - begin), bisect.bisect_left(next_begins, cut - start)
        done += ids[:a]
        ids, begins = next_ids[b:], next_begins[b:]
        begin, end, sure = start, stop, cut
    return done + ids


def _encode_after(text: str, sure: int, stop: int, model) -> tuple[list[int], list[int]]:
    """Tokens of text[sure:stop] without the space that the library puts before a text: a letter and a line break go before, and off again."""
    lead = "a\n"
    ids, begins = encode_with_offsets(lead + text[sure:stop], model)
    first = bisect.bisect_left(begins, len(lead))
    return ids[first:], [b - len(lead) for b in begins[first:]]


def _common_cut(text: str, begin: int, begins: list[int], start: int, next_begins: list[int], low: int, high: int, pairs: frozenset[str]) -> int | None:
    """The last place in (low, high) that is a token boundary on both sides and is proven stable."""
    right = {start + b for b in next_begins}
    for b in reversed(begins):
        at = begin + b
        if at <= low:
            return None
        if at < high and at in right and stable(text[at - 1], text[at], pairs):
            return at
    return None


def count_tokens(texts: list[str], chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS, path: str | None = None) -> list[int]:
    short = [i for i, t in enumerate(texts) if len(t) <= chunk]
    counts = [0] * len(texts)
    for i, ids in zip(short, processor(path).encode([texts[i] for i in short], num_threads=1), strict=True):
        counts[i] = len(ids)
    for i, t in enumerate(texts):
        if len(t) > chunk:
            counts[i] = len(encode_long(t, chunk, overlap, path))
    return counts


def with_token_counts(docs: DataFrame, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS, limit: int = TOKEN_LIMIT, path: str | None = None) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit. One pass without a shuffle; the hot key or source plays no part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = part.column("text")
                counts = pa.array(count_tokens(texts.to_pylist(), chunk, overlap, path), pa.int64())
                sizes = pc.binary_length(texts).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), sizes, counts, pc.greater(counts, limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_token_counts(table(spark, sf_dir, "documents"))
