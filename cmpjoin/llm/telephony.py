"""Telephony audio: 8-bit mu-law or A-law in WAV form, expanded by lookup tables; ADPCM blocks decoded across blocks; resampled PCM.

Stored form: a RIFF/WAVE file whose data chunk is the payload itself, one byte a sample, so storing loses nothing. Block
decoding runs the 4-bit predictor of the interactive-multimedia ADPCM form over all blocks at once: numpy steps through the
nibble positions of a block, and each step updates every block of the batch.

Defined cases: null counts as the empty text; the empty text is one unit of zero bytes; equal texts give equal values;
texts of any length are handled whole, in slices of bounded size; other columns are not read.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .shared import whole_text

UNIT = 64
RATE = 8000
FORMAT = {"alaw": 6, "mulaw": 7, "pcm": 1, "adpcm": 17}
#: Blocks decoded at once: what a step touches stays in the processor's cache.
BLOCKS = 8192
#: Fixed values of the ADPCM form: the change of the step index for each nibble. Step sizes follow the form's table.
INDEX_MOVE = np.array([-1, -1, -1, -1, 2, 4, 6, 8] * 2, np.int8)
STEPS = np.array(
    [7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767],
    np.int32,
)


@lru_cache(1)
def mulaw_table() -> np.ndarray:
    """PCM value of each mu-law byte."""
    u = ~np.arange(256) & 0xFF
    size = (((u & 0x0F) << 3) + 0x84 << ((u & 0x70) >> 4)) - 0x84
    return np.where(u & 0x80, -size, size).astype(np.int16)


@lru_cache(1)
def alaw_table() -> np.ndarray:
    """PCM value of each A-law byte."""
    a = np.arange(256) ^ 0x55
    segment, low = (a & 0x70) >> 4, (a & 0x0F) << 4
    size = np.where(segment == 0, low + 8, low + 0x108 << np.maximum(segment - 1, 0))
    return np.where(a & 0x80, size, -size).astype(np.int16)


@lru_cache(1)
def _adpcm_tables() -> tuple[np.ndarray, np.ndarray]:
    """Signed difference and next step index for each (step index, nibble)."""
    nibble, step = np.arange(16), STEPS[:, None]
    size = (step >> 3) + np.where(nibble & 4, step, 0) + np.where(nibble & 2, step >> 1, 0) + np.where(nibble & 1, step >> 2, 0)
    diff = np.where(nibble & 8, -size, size).astype(np.int32).ravel()
    move = np.clip(np.arange(89)[:, None] + INDEX_MOVE, 0, 88).astype(np.int32).ravel()
    return diff, move


def decode_adpcm(blocks: np.ndarray) -> np.ndarray:
    """blocks: uint8 of shape (blocks, bytes). Each starts with a 16-bit sample, a step index and a spare byte; returns int16 of shape (blocks, 1 + 2 * (bytes - 4))."""
    diff, move = _adpcm_tables()
    count, width = blocks.shape
    out = np.empty((1 + 2 * (width - 4), count), np.int16)
    value = np.ascontiguousarray(blocks[:, :2]).view("<i2").ravel().astype(np.int32)
    index = np.minimum(blocks[:, 2], 88).astype(np.int32)
    out[0] = value
    columns = np.ascontiguousarray(blocks[:, 4:].T)
    for k in range(width - 4):
        for half, nibble in enumerate((columns[k] & 15, columns[k] >> 4)):
            index *= 16
            index += nibble
            value += diff[index]
            np.clip(value, -32768, 32767, out=value)
            index = move[index]
            out[1 + 2 * k + half] = value
    return out.T


def resample_double(pcm: np.ndarray) -> np.ndarray:
    """Twice the rate: each sample, then the value half way to the next by a four-point filter (-1, 9, 9, -1) / 16; ends repeat."""
    x = pcm.astype(np.int32)
    if not len(x):
        return pcm
    wide = np.concatenate([x[:1], x, x[-1:], x[-1:]])
    half = (9 * (wide[1:-2] + wide[2:-1]) - wide[:-3] - wide[3:] + 8) >> 4
    out = np.empty(2 * len(x), np.int16)
    out[0::2] = x
    out[1::2] = np.clip(half, -32768, 32767)
    return out


def resample(pcm: np.ndarray, rate: int, to: int) -> np.ndarray:
    """Linear resampling between any two rates; doubling uses the four-point filter."""
    if to == rate or not len(pcm):
        return pcm
    if to == 2 * rate:
        return resample_double(pcm)
    n = max(1, len(pcm) * to // rate)
    return np.round(np.interp(np.arange(n) * (rate / to), np.arange(len(pcm)), pcm)).astype(np.int16)


def wav(data: bytes, kind: str = "mulaw", rate: int = RATE) -> bytes:
    if kind == "adpcm":
        # blocks of UNIT bytes, each a first sample and two more a byte
        each = 1 + 2 * (UNIT - 4)
        head, samples = struct.pack("<HHIIHHHH", FORMAT[kind], 1, rate, rate * UNIT // each, UNIT, 4, 2, each), len(data) // UNIT * each
    else:
        bits = 16 if kind == "pcm" else 8
        head, samples = struct.pack("<HHIIHHH", FORMAT[kind], 1, rate, rate * bits // 8, bits // 8, bits, 0), len(data) * 8 // bits
    body = b"fmt " + struct.pack("<I", len(head)) + head + b"fact" + struct.pack("<II", 4, samples) + b"data" + struct.pack("<I", len(data)) + data + b"\0" * (len(data) % 2)
    return b"RIFF" + struct.pack("<I", 4 + len(body)) + b"WAVE" + body


def unwav(stored: bytes) -> tuple[int, int, bytes]:
    """Format tag, rate and data of a WAVE file."""
    return unwav_blocks(stored)[:3]


def unwav_blocks(stored: bytes) -> tuple[int, int, bytes, int]:
    """The same and the bytes of a block."""
    if stored[:4] != b"RIFF" or stored[8:12] != b"WAVE":
        raise ValueError("not a WAVE file")
    at, tag, rate, align = 12, 0, 0, 1
    while at + 8 <= len(stored):
        name, size = stored[at : at + 4], struct.unpack_from("<I", stored, at + 4)[0]
        if name == b"fmt ":
            tag, _, rate, _, align = struct.unpack_from("<HHIIH", stored, at + 8)
        elif name == b"data":
            return tag, rate, stored[at + 8 : at + 8 + size], align
        at += 8 + size + size % 2
    raise ValueError("no data chunk")


def payload_of(text: str) -> tuple[int, bytes]:
    raw = text.encode()
    return len(raw), raw + b"\0" * (max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw))


def _measures(name: str, pcm: np.ndarray) -> str:
    x = pcm.astype(np.int64)
    energy, peak = int((x * x).sum()), int(np.abs(x).max(initial=0))
    turns = int(np.count_nonzero((pcm[1:] < 0) != (pcm[:-1] < 0)))
    return f"{name}={(energy / max(1, len(x))) ** 0.5:.3f},{peak},{turns}"


def _features(stored: list[bytes]) -> list[str]:
    """Features of many stored files: blocks of all of them are decoded together, then cut per file."""
    data = [unwav(s) for s in stored]
    raws = [np.frombuffer(d, np.uint8) for _, _, d in data]
    every = np.concatenate([r[: len(r) // UNIT * UNIT] for r in raws]).reshape(-1, UNIT)
    width = 1 + 2 * (UNIT - 4)
    out, at, ready = [], 0, {}

    def decoded(first: int, count: int) -> np.ndarray:
        got = []
        while count:
            k, inside = divmod(first, BLOCKS)
            if k not in ready:
                ready.clear()
                ready[k] = decode_adpcm(every[k * BLOCKS : (k + 1) * BLOCKS])
            take = min(count, BLOCKS - inside)
            got.append(ready[k][inside : inside + take])
            first, count = first + take, count - take
        return np.concatenate(got).reshape(-1) if got else np.empty(0, np.int16)

    for (_, rate, _), raw in zip(data, raws, strict=True):
        n = len(raw) // UNIT
        mu = mulaw_table()[raw]
        adpcm = decoded(at, n)
        at += n
        assert len(adpcm) == n * width
        parts = [_measures("mulaw", mu), _measures("alaw", alaw_table()[raw]), _measures("adpcm", adpcm)]
        pcm = unwav(wav(resample_double(mu).astype("<i2").tobytes(), "pcm", 2 * rate))  # stored and read back
        out.append(";".join([*parts, f"pcm{pcm[1]}={zlib.crc32(pcm[2]):08x}"]))
    return out


def _slices(texts: pa.Array, chars: int = 2_000_000):
    """Runs of rows whose texts together have about that many bytes, one row at least."""
    size, part = 0, []
    for t in texts:
        s = t.as_py()
        part.append(s)
        size += len(s)
        if size >= chars:
            yield part
            size, part = 0, []
    if part:
        yield part


def store_media(docs: DataFrame, kind: str = "mulaw", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, n_bytes and the stored form as a binary column."""
    ident = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            made = [payload_of(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([n for n, _ in made], pa.int64()), pa.array([wav(p, kind) for _, p in made], pa.binary())], names=["doc_id", "n_bytes", "media"])

    return docs.select(docs[id_col].alias("doc_id"), whole_text(text_col).alias("text")).mapInArrow(run, f"doc_id {ident}, n_bytes bigint, media binary")


def expand_media(media: DataFrame, to_rate: int = 16000, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Per row: id and resampled PCM as a stored WAVE file. Null media stays null."""
    ident = media.schema[id_col].dataType.simpleString()

    def one(stored: bytes | None) -> bytes | None:
        if stored is None:
            return None
        tag, rate, data, align = unwav_blocks(stored)
        raw = np.frombuffer(data, np.uint8)
        pcm = {7: lambda: mulaw_table()[raw], 6: lambda: alaw_table()[raw], 17: lambda: decode_adpcm(raw[: len(raw) // align * align].reshape(-1, align)).ravel(), 1: lambda: raw.view("<i2")}[tag]()
        return wav(resample(pcm, rate, to_rate).astype("<i2").tobytes(), "pcm", to_rate)

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([one(m.as_py()) for m in batch.column(1)], pa.binary())], names=["doc_id", "pcm"])

    return media.select(media[id_col].alias("doc_id"), media[media_col].alias("media")).mapInArrow(run, f"doc_id {ident}, pcm binary")


def media_digest(docs: DataFrame, kind: str = "mulaw", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: sizes and digests of the stored form, of the payload read back from it, and its features. One pass, no shuffle."""
    ident = docs.schema[id_col].dataType.simpleString()
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]

    def run(batches):
        for batch in batches:
            rows, sizes, features = [], [], []
            for texts in _slices(batch.column(1)):
                made = [payload_of(t) for t in texts]
                stored = [wav(p, kind) for _, p in made]
                features += _features(stored)
                sizes += [n for n, _ in made]
                for s in stored:
                    back = unwav(s)[2]
                    rows.append((len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-UNIT:]), len(s), hashlib.sha256(s).hexdigest()))
            cols = [list(c) for c in zip(*rows, strict=True)] or [[] for _ in range(5)]
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True)), pa.array(features, pa.string())], names=names)

    schema = f"doc_id {ident}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"
    return docs.select(docs[id_col].alias("doc_id"), whole_text(text_col).alias("text")).mapInArrow(run, schema)
