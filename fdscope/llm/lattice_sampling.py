"""SentencePiece encoding and decoding, with sampled segmentations.

`library`: the model's own encoding. `sample`: a random path of the piece lattice, drawn by forward filtering and backward sampling: forward sums give the
weight of all segmentations of each beginning, and walking back from the end takes each last piece with its share of that weight. A
piece weighs (rank + 3) ** -alpha, so frequent pieces are preferred; characters outside the vocabulary are their bytes.

Where no piece of the vocabulary crosses a place, the lattice falls apart there, exactly: before the spaces that follow a word, around line breaks, and between letters
and other characters (each only if the vocabulary's pieces allow it). A run of spaces is one lattice with the word behind it, so pieces for runs of spaces are drawn
like any other; and words are never cut. The first CACHE_WORDS different words, all frequent ones among them, are filtered once per worker, and all
words of a batch are walked back together in numpy; those beyond LONG_WORD characters are filtered in logarithms by themselves, in memory of their own length. Randomness is a
hash of seed, row key, word and step: a row's sample depends on nothing but its key and text, whatever the partitioning, retries or order.

Decoding is lossless: the space sign as text is spelled in bytes, texts carry the usual space in front, and decoding takes it off.

Defined results: null text counts as empty (no pieces); null keys are a key of their own; repeated rows get equal samples; words of any length are
one lattice; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import collections
import functools
import hashlib
import itertools
import math
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import mixed, slices, table, whole_text
from fdscope.llm.token_counts import SPACE, processor

ALPHA = 1.0
SEED = 20
#: Characters from which on a word isn't kept, and its weights are held as logarithms.
LONG_WORD = 256
CACHE_WORDS = 300_000
#: Units whose lattices are independent, finest first; a vocabulary takes the first that no piece of it crosses. A raised two counts as no letter.
_UNITS = (
    re.compile(r" *[^\W\d_²]+| *(?:[^\w \n]|[\d_²])+|\n| +"),
    re.compile(r" *[^ \n]+|\n| +"),
    re.compile(r"(?s).+"),
)
_CROSSED = (
    re.compile(r"[^\W\d_²](?:\W|[\d_²])|(?:\W|[\d_²])[^\W\d_² ]|[^ ] |.\n|\n."),
    re.compile(r"[^ ] |.\n|\n."),
    re.compile(r"(?!)"),
)
_GOLDEN = np.uint64(0x9E3779B97F4A7C15)


class Vocabulary:
    def __init__(self, path: str | None = None, alpha: float = ALPHA):
        model = processor(path)
        size = model.get_piece_size()
        self.pieces = [model.id_to_piece(i) for i in range(size)]
        self.bytes = {int(p[3:5], 16): i for i, p in enumerate(self.pieces) if model.is_byte(i)}
        special = [model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i) for i in range(size)]
        self.weight = {p: ((i + 3.0) ** -alpha, i) for i, (p, s) in enumerate(zip(self.pieces, special, strict=True)) if not s}
        self.longest = max(map(len, self.weight))
        spelled = [p.replace(SPACE, " ") for p in self.weight]
        self.words = next(unit for unit, crossed in zip(_UNITS, _CROSSED, strict=True) if not any(crossed.search(p.lstrip(" ") or " ") for p in spelled))
        self.byte_of = {i: b for b, i in self.bytes.items()}
        self.raw: list[bytes] = [bytes([self.byte_of[i]]) if i in self.byte_of else b"" if special[i] else p.replace(SPACE, " ").encode() for i, p in enumerate(self.pieces)]


@functools.lru_cache(maxsize=2)
def vocabulary(path: str | None = None, alpha: float = ALPHA) -> Vocabulary:
    return Vocabulary(path, alpha)


class _Places(dict):
    """Word -> its number; a new word gets the next one and is noted."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        self.new.append(word)
        number = self[word] = len(self)
        return number


class Sampler:
    """Words' lattices as flat arrays. Node 0 of a word is its beginning; an edge of a node leads back by one piece."""

    def __init__(self, path: str | None = None, alpha: float = ALPHA, most: int = CACHE_WORDS):
        self.vocabulary, self.most = vocabulary(path, alpha), most
        self.place = _Places()
        self.end = np.zeros(0, np.int64)  # last node of each word
        self.first_edge = np.zeros(1, np.int64)  # of each node, and one past the last
        self.running = np.zeros(0)  # weight of the edge and those before it at its node
        self.back = np.zeros(0, np.int64)  # the node it leads to
        self.piece = np.zeros(0, np.int64)

    def _learn(self, words: list[str]) -> None:
        """Forward filtering of new words: into each node come its edges' running weights, the nodes before and the pieces."""
        known, longest, byte_ids = self.vocabulary.weight.get, self.vocabulary.longest, self.vocabulary.bytes
        end, counts, running, back, piece = [], [], [], [], []
        node = len(self.first_edge) - 1
        for word in words:
            # the space before a word is the first symbol; the sign itself inside a text (here a character no piece has) is spelled in bytes
            signs = word.replace(SPACE, "\n").replace(" ", SPACE)
            forward, at = [1.0], [node]
            counts.append(0)
            for stop in range(1, len(signs) + 1):
                total, before = 0.0, len(piece)
                for begin in range(stop - longest if stop > longest else 0, stop):
                    if found := known(signs[begin:stop]):
                        total += forward[begin] * found[0]
                        running.append(total)
                        back.append(at[begin])
                        piece.append(found[1])
                if not total:  # bytes, as a chain of nodes of one edge each
                    total = forward[-1]
                    raw = word[stop - 1].encode("utf-8", "surrogatepass")
                    last = at[-1]
                    for b in raw:
                        running.append(total)
                        back.append(last)
                        piece.append(byte_ids[b])
                        node += 1
                        last = node
                    counts += [1] * len(raw)
                else:
                    node += 1
                    counts.append(len(piece) - before)
                at.append(node)
                forward.append(total)
                if total < 1e-200:  # shares are all that matters
                    forward = [f / total for f in forward]
            end.append(node)
            node += 1
        self.end = np.concatenate([self.end, np.array(end, np.int64)])
        self.first_edge = np.concatenate([self.first_edge, self.first_edge[-1] + np.cumsum(counts, dtype=np.int64)])
        self.running = np.concatenate([self.running, running])
        self.back = np.concatenate([self.back, np.array(back, np.int64)])
        self.piece = np.concatenate([self.piece, np.array(piece, np.int64)])

    def _long(self, word: str, state: int) -> list[int]:
        """One sample of a long word, drawn as the others are."""
        known, longest, byte_ids = self.vocabulary.weight.get, self.vocabulary.longest, self.vocabulary.bytes
        signs = word.replace(SPACE, "\n").replace(" ", SPACE)
        log_of = np.zeros(len(signs) + 1)
        recent, base = collections.deque([1.0], longest), 0.0  # weights of the last places, times exp(base)
        for stop in range(1, len(signs) + 1):
            low = stop - len(recent)
            total = sum(recent[begin - low] * found[0] for begin in range(low, stop) if (found := known(signs[begin:stop]))) or recent[-1]
            log_of[stop] = math.log(total) + base
            recent.append(total)
            if total < 1e-100:
                base += math.log(total)
                recent = collections.deque((w / total for w in recent), longest)
        out: list[int] = []
        stop, key = len(signs), np.array([state], np.uint64)
        while stop:
            low = max(0, stop - longest)
            edges = [(begin, *found) for begin in range(low, stop) if (found := known(signs[begin:stop]))]
            if edges:
                key = mixed(key + _GOLDEN)
                running = list(itertools.accumulate(math.exp(log_of[begin] - log_of[stop]) * weight for begin, weight, _ in edges))
                aim = (int(key[0]) >> 11) * 2.0**-53 * running[-1]
                chosen = next((e for e, r in zip(edges, running, strict=True) if r > aim), edges[-1])
                out.append(chosen[2])
                stop = chosen[0]
            else:
                raw = word[stop - 1].encode("utf-8", "surrogatepass")
                for b in reversed(raw):
                    key = mixed(key + _GOLDEN)
                    out.append(byte_ids[b])
                stop -= 1
        return out[::-1]

    def _forget(self) -> None:
        """Back to the first `most` words."""
        for word in self.place.new[self.most - len(self.place) :]:
            del self.place[word]
        self.end = self.end[: self.most].copy()
        nodes = int(self.end[-1]) + 1
        self.first_edge = self.first_edge[: nodes + 1].copy()
        n = int(self.first_edge[-1])
        self.running, self.back, self.piece = self.running[:n].copy(), self.back[:n].copy(), self.piece[:n].copy()

    def sample(self, texts: list[str], keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All piece ids, and where each text's begin (one entry more). keys: 64 bits for each text."""
        by_text = [self.vocabulary.words.findall(" " + t) if t else [] for t in texts]
        counts = np.array([len(w) for w in by_text], np.int64)
        words = range(int(counts.sum()))
        self.place.new = []
        every = list(itertools.chain.from_iterable(by_text))
        long = [i for i, w in enumerate(every) if len(w) > LONG_WORD]
        beyond = {i: every[i] for i in long}
        for i in long:
            every[i] = " "  # holds the place
        place = np.fromiter(map(self.place.__getitem__, every), np.int64, len(words))
        if self.place.new:
            self._learn(self.place.new)
        node = self.end[place]
        owner = np.repeat(np.arange(len(texts)), counts)
        number = np.arange(len(words)) - np.repeat(np.cumsum(counts) - counts, counts)
        state = mixed(keys.astype(np.uint64)[owner] + number.astype(np.uint64) * _GOLDEN)
        drawn = {i: np.array(self._long(w, int(state[i])), np.int64) for i, w in beyond.items()}
        live = np.arange(len(words))
        if long:
            live = np.delete(live, long)
            node, state = node[live], state[live]
        taken: list[tuple[np.ndarray, np.ndarray]] = []
        while len(live):
            state = mixed(state + _GOLDEN)
            u = (state >> np.uint64(11)) * 2.0**-53
            a, b = self.first_edge[node], self.first_edge[node + 1]
            edge = self._choose(a, b, u)
            taken.append((live, self.piece[edge]))
            node = self.back[edge]
            more = self.first_edge[node + 1] > self.first_edge[node]
            live, node, state = live[more], node[more], state[more]
        lengths = np.zeros(len(words), np.int64)
        for at, _ in taken:
            lengths[at] += 1
        for i, ids in drawn.items():
            lengths[i] = len(ids)
        ends = np.cumsum(lengths)
        flat = np.empty(int(ends[-1]) if len(ends) else 0, np.int64)
        for step, (at, ids) in enumerate(taken):  # pieces come last first
            flat[ends[at] - 1 - step] = ids
        for i, ids in drawn.items():
            flat[ends[i] - len(ids) : ends[i]] = ids
        bounds = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(counts)])]
        if len(self.place) > self.most:
            self._forget()
        return flat, bounds

    def _choose(self, a: np.ndarray, b: np.ndarray, u: np.ndarray) -> np.ndarray:
        """In each node's edges [a, b) the first whose running weight is above its share u of the whole."""
        edge, aim = a.copy(), u * self.running[b - 1]
        many = np.flatnonzero(b - a > 1)
        while len(many):
            many = many[(self.running[edge[many]] <= aim[many]) & (edge[many] + 1 < b[many])]
            edge[many] += 1
        return edge


def decode(ids: np.ndarray, path: str | None = None) -> str:
    """The text of piece ids; the space in front is not part of it."""
    raw = vocabulary(path).raw
    data = b"".join([raw[i] for i in ids])
    return data[1:].decode("utf-8", "surrogatepass")


def row_key(value: int | None, seed: int = SEED) -> int:
    return int.from_bytes(hashlib.blake2b(f"{seed}:{value}".encode(), digest_size=8).digest(), "little")


_samplers: dict[tuple, Sampler] = {}


def sampler(path: str | None = None, alpha: float = ALPHA) -> Sampler:
    if (path, alpha) not in _samplers:
        _samplers[path, alpha] = Sampler(path, alpha)
    return _samplers[path, alpha]


def encoded(docs: DataFrame, how: str = "sample", seed: int = SEED, alpha: float = ALPHA, path: str | None = None) -> DataFrame:
    """doc_id, ids (array of int): the library's encoding or a sampled one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = part.column("text").to_pylist()
                if how == "library":
                    ids = pa.array(processor(path).encode(texts, num_threads=1), pa.list_(pa.int32()))
                else:
                    flat, bounds = sampler(path, alpha).sample(texts, np.array([row_key(k, seed) for k in part.column("doc_id").to_pylist()], np.uint64))
                    ids = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(flat, pa.int32()))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), ids], ["doc_id", "ids"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(run, "doc_id long, ids array<int>")


def decoded(rows: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of rows of (doc_id, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [decode(np.array(i, np.int64), path) for i in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return rows.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


DIGEST = "doc_id long, n_bytes long, n_pieces long, ids_crc32 long, decoded_sha256 string, lossless boolean"


def digests(docs: DataFrame, seed: int = SEED, alpha: float = ALPHA, path: str | None = None) -> DataFrame:
    """Samples every text, decodes the sample and compares; ids and texts stay in the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, most=2 << 20):
                texts, doc_ids = part.column("text").to_pylist(), part.column("doc_id").to_pylist()
                flat, bounds = sampler(path, alpha).sample(texts, np.array([row_key(k, seed) for k in doc_ids], np.uint64))
                raw = vocabulary(path, alpha).raw
                out: list[list] = [[] for _ in range(5)]
                for i, text in enumerate(texts):
                    ids = flat[bounds[i] : bounds[i + 1]]
                    back = b"".join([raw[p] for p in ids.tolist()])[1:]
                    given = text.encode()
                    for column, value in zip(out, (len(given), len(ids), zlib.crc32(ids.astype("<u4").tobytes()), hashlib.sha256(back).hexdigest(), back == given), strict=True):
                        column.append(value)
                types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(v, t) for v, t in zip(out, types, strict=True))], [c.split()[0] for c in DIGEST.split(", ")])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(run, DIGEST)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
