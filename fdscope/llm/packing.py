"""Packing by powers of two.

A document's ids, with the end id, are cut into full rows and the binary digits of the rest: 1,300 tokens give 1024 + 256 + 16 + 4. Each piece
is a sequence of its own, pieces of equal length go to one bucket, and a bucket's sequences stack without any padding; no sequence
holds two documents.

Tokenizing: a single space between two non-space characters always begins a pre-token of this vocabulary's pattern, so texts are cut there and
each distinct cut is encoded once per Python worker by the library (a bounded cache); the ids of a text are those of its cuts, one after another.

Sequence ids are gapless over the whole result. They come from the counts per (bucket, salt), a bounded table, and a rank within each;
pieces are staged in the shared folder, so texts are tokenized once.

Defined results: null or empty text gives one piece, the end id; repeated rows and ties get sequences of their own; an empty table gives no
rows; null doc_id stays null; further columns are ignored.
"""

from __future__ import annotations

import functools
import itertools
import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fdscope.llm.common import partitions, releasing, slices, staged, table, whole_text

VOCABULARY = "byte_bpe_50k.json"
END_ID = 0
ROW_TOKENS = 1024
SALTS = 64
CACHE_ENTRIES = 1_000_000
_CUT = re.compile(r"(?<=\S)(?= \S)")
#: White space but the space and the line break; with any of it, or with two white characters side by side, cuts are found by pattern.
_RARE_SPACES = [chr(c) for c in (*range(9, 10), *range(11, 14), *range(28, 32), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)]
_RARE_ASCII = [c for c in _RARE_SPACES if c < "\x80"]


@functools.lru_cache(maxsize=1)
def _library(path: str | None):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from fdscope import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path or _tokenizer_assets.path(VOCABULARY))


class _Places(dict):
    """Cut -> its number; a new cut gets the next one and is noted."""

    def __init__(self):
        super().__init__()
        self.new: list[str | tuple[str]] = []

    def __missing__(self, cut: str | tuple[str]) -> int:
        self.new.append(cut)
        number = self[cut] = len(self)
        return number


class CachedTokenizer:
    """Ids of texts as one flat array. The first `most` different cuts are remembered, among them all frequent ones; later ones are encoded anew.

    Cuts are keyed without their leading space; the first cut of a text, which has none, is keyed as a tuple.
    """

    def __init__(self, path: str | None = None, most: int = CACHE_ENTRIES):
        self.library, self.most = _library(path), most
        self.place = _Places()
        self.begin = np.zeros(1, np.int64)
        self.flat = np.zeros(0, np.uint32)
        tokens = sorted(self.library.get_vocab(with_added_tokens=True).items(), key=lambda t: t[1])
        self.opens = np.array([t.startswith("\u0120") for t, _ in tokens])  # ids whose token begins with a space

    def _learn(self, keys: list[str | tuple[str]]) -> None:
        """Cuts that begin with a space and have no other stand in one text, where each begins at the one token that begins with a space."""
        plain = np.array([isinstance(k, str) and k != "" and " " not in k and not k[-1].isspace() and not k[0].isspace() for k in keys])
        lengths = np.zeros(len(keys), np.int64)
        parts, at = [], np.flatnonzero(plain)
        for some in (at[i : i + 4096] for i in range(0, len(at), 4096)):
            found = np.array(self.library.encode_batch_fast([" " + " ".join([keys[i] for i in some])], add_special_tokens=False)[0].ids, np.uint32)
            begins = np.flatnonzero(self.opens[found])
            lengths[some] = np.diff(np.append(begins, len(found)))
            parts.append(found)
        together = np.concatenate(parts) if parts else self.flat[:0]
        rest = np.flatnonzero(~plain)
        if len(rest):
            odd = self.library.encode_batch_fast([keys[i][0] if isinstance(keys[i], tuple) else " " + keys[i] for i in rest], add_special_tokens=False)
            own = lengths[at]
            lengths[rest] = [len(e.ids) for e in odd]
            begins = np.cumsum(lengths) - lengths
            mixed = np.empty(int(lengths.sum()), np.uint32)
            mixed[np.repeat(begins[at] - (np.cumsum(own) - own), own) + np.arange(len(together))] = together
            for i, e in zip(rest, odd, strict=True):
                mixed[begins[i] : begins[i] + lengths[i]] = e.ids
            together = mixed
        self.begin = np.concatenate([self.begin, self.begin[-1] + np.cumsum(lengths)])
        self.flat = np.concatenate([self.flat, together])

    def _forget(self) -> None:
        extra = len(self.place) - self.most
        for key in self.place.new[-extra:]:
            del self.place[key]
        self.begin = self.begin[: self.most + 1].copy()
        self.flat = self.flat[: self.begin[-1]].copy()

    @staticmethod
    def cuts(text: str) -> list[str | tuple[str]]:
        if not text:
            return []
        rare = _RARE_ASCII if text.isascii() else _RARE_SPACES
        if "  " in text or "\n " in text or " \n" in text or any(c in text for c in rare):
            first, *rest = _CUT.split(text)
            return [(first,), *(r[1:] for r in rest)]
        parts = text.split(" ")
        if parts[0]:
            parts[0] = (parts[0],)
        else:  # a space in front belongs to what follows
            del parts[0]
        return parts

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of all texts, and where each text's ids begin (one more entry than texts)."""
        by_text = [self.cuts(t) for t in texts]
        self.place.new = []
        n = sum(map(len, by_text))
        at = np.fromiter(map(self.place.__getitem__, itertools.chain.from_iterable(by_text)), np.int64, n)
        if self.place.new:
            self._learn(self.place.new)
        first = self.begin[at]
        lengths = self.begin[at + 1] - first
        ends = np.cumsum(lengths)
        total = int(ends[-1]) if n else 0
        source = np.repeat(first - (ends - lengths), lengths)
        source += np.arange(total)
        out = self.flat[source]
        if len(self.place) > self.most:
            self._forget()
        return out, np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum([len(c) for c in by_text], dtype=np.int64)])]


_tokenizers: dict[str | None, CachedTokenizer] = {}


def tokenizer(path: str | None = None) -> CachedTokenizer:
    if path not in _tokenizers:
        _tokenizers[path] = CachedTokenizer(path)
    return _tokenizers[path]


def binary_pieces(n: int, row: int = ROW_TOKENS) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: full rows, then the binary digits of the rest, largest first."""
    out = [(s, row) for s in range(0, n - n % row, row)]
    start, rest = n - n % row, n % row
    while rest:
        length = 1 << (rest.bit_length() - 1)
        out.append((start, length))
        start, rest = start + length, rest - length
    return out


def cut_documents(docs: DataFrame, row: int = ROW_TOKENS, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens of each piece, and on demand its ids (little-endian, four bytes each)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = tokenizer(path)
        for batch in batches:
            for part in slices(batch):
                doc_ids = part.column("doc_id").to_pylist()
                flat, bounds = encoder.encode(part.column("text").to_pylist())
                out: dict[str, list] = {k: [] for k in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", *(["ids"] if with_ids else []))}
                for d, doc_id in enumerate(doc_ids):
                    ids = np.append(flat[bounds[d] : bounds[d + 1]], np.uint32(END_ID)).astype("<u4")
                    raw, n = ids.tobytes(), len(ids)
                    for start, length in binary_pieces(n, row):
                        piece = raw[4 * start : 4 * (start + length)]
                        values = (doc_id, start, length, zlib.crc32(piece), n, *([piece] if with_ids else []))
                        for k, v in zip(out, values, strict=True):
                            out[k].append(v)
                types = [pa.int64()] * 5 + [pa.binary()] * with_ids
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), types, strict=True)], list(out))

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(releasing(run), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * with_ids)


def bucketed(pieces: DataFrame, salts: int = SALTS) -> DataFrame:
    """Adds the bucket (log2 of the length), the gapless sequence_id and the offset in it, always 0."""
    rows = staged(pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(max(salts, partitions(pieces.sparkSession)))).cast("int")))
    rows = rows.withColumn("bucket", F.round(F.log2("length")).cast("int"))
    # buckets x salts rows: a bound of the parameters, not of the data
    counts = rows.groupBy("bucket", "salt").agg(F.count(F.lit(1)).alias("n"))
    before = F.sum("n").over(Window.orderBy(F.desc("bucket"), "salt")) - F.col("n")
    first = counts.select("bucket", "salt", before.alias("before"))
    rank = F.row_number().over(Window.partitionBy("bucket", "salt").orderBy("doc_id", "start", "ids_crc32"))
    ranked = rows.withColumn("rank", rank)
    placed = ranked.join(F.broadcast(first), ["bucket", "salt"])
    return placed.withColumn("sequence_id", F.col("before") + F.col("rank") - 1).withColumn("offset", F.lit(0).cast("long")).drop("before", "rank", "salt")


def pack(docs: DataFrame, row: int = ROW_TOKENS, path: str | None = None, with_ids: bool = False) -> DataFrame:
    return bucketed(cut_documents(docs, row, path, with_ids))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = pack(table(spark, sf_dir, "documents"))
    return packed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket")
