"""Telephony media columns: mu-law, A-law and IMA ADPCM in WAV containers, expanded to PCM and resampled.

Companded samples are expanded through 256-entry tables that are built from the coding rules. ADPCM is sequential inside a block and
independent between blocks, so numpy steps through the samples of all blocks of many rows at once. Resampling is a polyphase windowed sinc, cut at row
boundaries. Media travel as binary columns; nothing is shuffled.

Storing bytes (the query's use): a payload is written as 8-bit samples (mu-law, A-law) or as the data part of ADPCM blocks, wrapped as WAV;
reading parses the container again. The codec of a text is chosen by the checksum of its payload, so equal texts have equal media.

Defined results: null text counts as empty (one unit of 64 zero bytes); repeated rows give repeated results; very long texts are worked on in
slices; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import math
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import slices, table, whole_text

RATE = 8000
TARGET_RATE = 16000
UNIT = 64
HEADER = 4
TAPS = 8
CODECS = ("mulaw", "alaw", "ima_adpcm")
#: WAV format tags, and the step table and index changes of IMA ADPCM.
FORMAT_TAGS = {"mulaw": 7, "alaw": 6, "ima_adpcm": 17, "pcm": 1}
STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190,
    209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272,
    2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500,
    20350, 22385, 24623, 27086, 29794, 32767,
], np.int32)
INDEX_CHANGES = np.array([-1, -1, -1, -1, 2, 4, 6, 8] * 2, np.int32)


@functools.lru_cache(maxsize=1)
def mulaw_table() -> np.ndarray:
    code = ~np.arange(256) & 0xFF
    size = ((((code & 15) << 3) + 132) << ((code >> 4) & 7)) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


@functools.lru_cache(maxsize=1)
def alaw_table() -> np.ndarray:
    code = np.arange(256) ^ 0x55
    segment, low = (code >> 4) & 7, (code & 15) << 4
    size = np.where(segment == 0, low + 8, (low + 264) << np.maximum(segment - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


@functools.lru_cache(maxsize=1)
def _adpcm_change() -> tuple[np.ndarray, np.ndarray]:
    """By (step index, nibble): change of the predicted sample, and the next step index."""
    step, nibble = STEPS[:, None], np.arange(16)[None, :]
    size = (step >> 3) + np.where(nibble & 1, step >> 2, 0) + np.where(nibble & 2, step >> 1, 0) + np.where(nibble & 4, step, 0)
    following = np.clip(np.arange(len(STEPS))[:, None] + INDEX_CHANGES[None, :], 0, len(STEPS) - 1)
    return np.where(nibble & 8, -size, size).astype(np.int32).ravel(), following.astype(np.int32).ravel()


def expand(codes: np.ndarray, codec: str) -> np.ndarray:
    return (mulaw_table() if codec == "mulaw" else alaw_table())[codes]


def compress(pcm: np.ndarray, codec: str) -> np.ndarray:
    """The nearest code of each sample."""
    levels = (mulaw_table() if codec == "mulaw" else alaw_table()).astype(np.int32)
    order = np.argsort(levels, kind="stable")
    ranked = levels[order]
    at = np.clip(np.searchsorted(ranked, pcm.astype(np.int32)), 1, 255)
    nearer_left = pcm - ranked[at - 1] <= ranked[at] - pcm
    return order[np.where(nearer_left, at - 1, at)].astype(np.uint8)


def decode_adpcm_blocks(blocks: np.ndarray) -> np.ndarray:
    """blocks: one per row, each a 4-byte header (first sample, step index, 0) and nibbles, low one first. Returns int16 samples per block."""
    change, following = _adpcm_change()
    sample = np.ascontiguousarray(blocks[:, :2]).view("<i2")[:, 0].astype(np.int32)
    index = np.minimum(blocks[:, 2], len(STEPS) - 1).astype(np.int32)
    data = np.ascontiguousarray(blocks[:, HEADER:].T)
    out = np.empty((2 * len(data) + 1, len(blocks)), np.int16)
    out[0] = sample
    for i, pair in enumerate(data):
        for half, nibble in enumerate((pair & 15, pair >> 4)):
            at = (index << 4) | nibble
            sample += change[at]
            np.clip(sample, -32768, 32767, out=sample)
            index = following[at]
            out[2 * i + half + 1] = sample
    return np.ascontiguousarray(out.T)


@functools.lru_cache(maxsize=8)
def _filters(up: int, down: int, taps: int = TAPS) -> np.ndarray:
    """One row of integer coefficients (sum 2^14) per phase."""
    cutoff = min(1.0, up / down)
    rows = []
    for phase in range(up):
        t = np.arange(taps) - (taps // 2 - 1) - phase / up
        h = np.sinc(t * cutoff) * np.cos(np.pi * t / (taps + 1)) ** 2
        rows.append(np.round(h / h.sum() * (1 << 14)))
    return np.array(rows).astype(np.int32)


def resample(pcm: np.ndarray, source: int = RATE, target: int = TARGET_RATE, taps: int = TAPS) -> np.ndarray:
    """int16 at the target rate; the signal is zero outside its ends."""
    common = math.gcd(source, target)
    up, down = target // common, source // common
    if up == down or not len(pcm):
        return pcm.astype(np.int16)
    filters = _filters(up, down, taps)
    n = -(-len(pcm) * up // down)
    padded = np.concatenate([np.zeros(taps // 2 - 1, np.int32), pcm.astype(np.int32), np.zeros(taps, np.int32)])
    out = np.empty(n, np.int16)
    for first in range(min(up, n)):  # outputs first, first + up, ... share a phase
        at = np.arange(first, n, up, dtype=np.int64) * down
        phase, base = int(at[0] % up), at // up
        h = filters[phase]
        total = np.zeros(len(base), np.int32)
        if down == 1:
            begin, end = int(base[0]), int(base[-1]) + 1
            for k in range(taps):
                total += padded[begin + k : end + k] * h[k]
        else:
            for k in range(taps):
                total += padded[base + k] * h[k]
        out[first::up] = np.clip((total + (1 << 13)) >> 14, -32768, 32767)
    return out


def wav(data: bytes, codec: str, rate: int = RATE, n_samples: int | None = None) -> bytes:
    if codec == "pcm":
        fmt, samples = struct.pack("<HHIIHH", 1, 1, rate, 2 * rate, 2, 16), len(data) // 2
    elif codec == "ima_adpcm":
        align = HEADER + UNIT
        per_block = 2 * UNIT + 1
        fmt, samples = struct.pack("<HHIIHHHH", 17, 1, rate, rate * align // per_block, align, 4, 2, per_block), len(data) // align * per_block
    else:
        fmt, samples = struct.pack("<HHIIHHH", FORMAT_TAGS[codec], 1, rate, rate, 1, 8, 0), len(data)
    body = b"WAVEfmt " + struct.pack("<I", len(fmt)) + fmt + b"fact" + struct.pack("<II", 4, n_samples or samples) + b"data" + struct.pack("<I", len(data)) + data + b"\0" * (len(data) & 1)
    return b"RIFF" + struct.pack("<I", len(body)) + body


def parse_wav(media: bytes) -> tuple[str, int, memoryview]:
    """Codec, rate and data of a WAV container; chunks of other kinds are passed over."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAV container")
    tag, rate, at, view = 0, 0, 12, memoryview(media)
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"fmt ":
            tag, _, rate = struct.unpack_from("<HHI", media, at + 8)
        elif name == b"data":
            return next(k for k, v in FORMAT_TAGS.items() if v == tag), rate, view[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


def payload_of(text: bytes) -> bytes:
    short = -len(text) % UNIT if text else UNIT
    return text + b"\0" * short


def codec_of(payload: bytes) -> str:
    return CODECS[zlib.crc32(payload) % len(CODECS)]


def store_payload(payload: bytes, codec: str) -> bytes:
    if codec == "ima_adpcm":
        data = np.frombuffer(payload, np.uint8).reshape(-1, UNIT)
        blocks = np.zeros((len(data), HEADER + UNIT), np.uint8)
        blocks[:, HEADER:] = data
        return wav(blocks.tobytes(), codec)
    return wav(payload, codec)


def stored_payload(media: bytes) -> tuple[str, bytes]:
    codec, _, data = parse_wav(media)
    if codec == "ima_adpcm":
        return codec, np.frombuffer(data, np.uint8).reshape(-1, HEADER + UNIT)[:, HEADER:].tobytes()
    return codec, bytes(data)


def decode_all(media: list[bytes]) -> list[np.ndarray]:
    """PCM at the stored rate; the ADPCM blocks of all items are decoded together, by equal block size."""
    parsed = [parse_wav(m) for m in media]
    out: list[np.ndarray] = [np.zeros(0, np.int16)] * len(media)
    adpcm = [i for i, p in enumerate(parsed) if p[0] == "ima_adpcm"]
    if adpcm:
        blocks = [np.frombuffer(parsed[i][2], np.uint8).reshape(-1, HEADER + UNIT) for i in adpcm]
        pcm = decode_adpcm_blocks(np.concatenate(blocks))
        ends = np.cumsum([len(b) for b in blocks])
        for i, end, b in zip(adpcm, ends, blocks, strict=True):
            out[i] = pcm[end - len(b) : end].ravel()
    for i, (codec, _, data) in enumerate(parsed):
        if codec == "pcm":
            out[i] = np.frombuffer(data, "<i2")
        elif codec != "ima_adpcm":
            out[i] = expand(np.frombuffer(data, np.uint8), codec)
    return out


def features_of(pcm: np.ndarray) -> tuple[int, int, int]:
    """Peak, energy and sign changes, as exact integers."""
    peak = energy = changes = 0
    for at in range(0, len(pcm), 1 << 20):
        x = pcm[at : at + (1 << 20) + 1].astype(np.int64)
        own = x[: 1 << 20]
        peak = max(peak, int(np.abs(own).max()))
        energy += int((own * own).sum())
        changes += int(((x[1:] < 0) != (x[:-1] < 0)).sum())
    return peak, energy, changes


def as_media(docs: DataFrame, codec: str | None = None) -> DataFrame:
    """doc_id, n_bytes, media: texts as telephony media. codec None: by the payload's checksum."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                texts = [t.as_buffer().to_pybytes() if t.as_buffer() else b"" for t in part.column("text").cast(pa.binary())]
                payloads = [payload_of(t) for t in texts]
                media = [store_payload(p, codec or codec_of(p)) for p in payloads]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(map(len, texts), pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_bytes long, media binary")


def with_resampled(media: DataFrame, target: int = TARGET_RATE, key: str = "doc_id") -> DataFrame:
    """key, pcm: each media item as a PCM WAV at the target rate."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "media", 2 << 20):
                items = part.column("media").to_pylist()
                pcm = [wav(resample(x, parse_wav(m)[1], target).tobytes(), "pcm", target) for m, x in zip(items, decode_all(items), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(key), pa.array(pcm, pa.binary())], [key, "pcm"])

    return media.select(key, "media").mapInArrow(run, f"{key} {dict(media.dtypes)[key]}, pcm binary")


RESULT = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, pcm_bytes long, pcm_sha256 string"


def digests(media: DataFrame, target: int = TARGET_RATE) -> DataFrame:
    """What the stored media hold, from their bytes alone: the payload's digests, features of the expanded signal, and the digest of its resampled PCM."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split()[0] for c in RESULT.split(", ")]
        for batch in batches:
            for part in slices(batch, "media", 2 << 20):
                items = part.column("media").to_pylist()
                out: list[list] = [[] for _ in names[2:]]
                for item, pcm in zip(items, decode_all(items), strict=True):
                    codec, payload = stored_payload(item)
                    peak, energy, changes = features_of(pcm)
                    again = wav(resample(pcm, RATE, target).tobytes(), "pcm", target)
                    row = (
                        len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), len(item), hashlib.sha256(item).hexdigest(),
                        f"{codec};samples={len(pcm)};peak={peak};energy={energy};sign_changes={changes}", len(again), hashlib.sha256(again).hexdigest(),
                    )
                    for column, value in zip(out, row, strict=True):
                        column.append(value)
                types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
                arrays = [part.column("doc_id"), part.column("n_bytes"), *(pa.array(v, t) for v, t in zip(out, types, strict=True))]
                yield pa.RecordBatch.from_arrays(arrays, names)

    return media.mapInArrow(run, RESULT)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(as_media(table(spark, sf_dir, "documents")))
