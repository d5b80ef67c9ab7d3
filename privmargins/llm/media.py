"""Telephony audio columns: companded and ADPCM samples in RIFF files, expansion by tables, resampled PCM.

A stored form is a RIFF/WAVE file whose data chunk holds the samples as they came (mu-law, A-law, 16-bit PCM
or IMA ADPCM blocks), so storing loses nothing. Reading expands 8-bit laws by 256-entry tables and ADPCM by
one pass over the positions of a block, all blocks of a file at once.
"""

from __future__ import annotations

import struct
import zlib
from hashlib import sha256

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_texts

#: RIFF format tags.
TAGS = {"pcm": 1, "alaw": 6, "mulaw": 7, "ima_adpcm": 17}
RATE = 8000
UNIT = 192

# Step sizes and index moves of IMA ADPCM.
STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173,
    190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066,
    2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818,
    18500, 20350, 22385, 24623, 27086, 29794, 32767,
])
MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8, -1, -1, -1, -1, 2, 4, 6, 8])


def mulaw_table() -> np.ndarray:
    """16-bit value of each mu-law byte: inverted bits, sign, three bits of exponent, four of mantissa, bias 132."""
    code = ~np.arange(256) & 255
    size = (((code & 15) << 3) + 132 << (code >> 4 & 7)) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    """16-bit value of each A-law byte: every other bit inverted, the lowest segment linear."""
    code = np.arange(256) ^ 0x55
    exponent, mantissa = code >> 4 & 7, (code & 15) << 4
    size = np.where(exponent == 0, mantissa + 8, mantissa + 0x108 << np.maximum(exponent - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


def compand(pcm: np.ndarray, table: np.ndarray) -> np.ndarray:
    """The byte whose expanded value is nearest to each sample (the lower byte in a tie)."""
    order = np.argsort(table, kind="stable")
    values = table[order].astype(np.int64)
    at = np.clip(np.searchsorted(values, pcm), 1, len(values) - 1)
    below = np.abs(pcm.astype(np.int64) - values[at - 1]) <= np.abs(values[at] - pcm.astype(np.int64))
    return order[np.where(below, at - 1, at)].astype(np.uint8)


def decode_adpcm(data: bytes, block: int) -> np.ndarray:
    """Samples of mono IMA ADPCM; all blocks advance together, one nibble at a time.

    A block begins with its first sample (16 bits), its step index and a spare byte; then low nibble before
    high. An incomplete block at the end is decoded as far as it goes.
    """
    if not data:
        return np.zeros(0, np.int16)
    n = -(-len(data) // block)
    missing = n * block - len(data)
    raw = np.frombuffer(data + bytes(missing), np.uint8).reshape(n, block)
    value = np.ascontiguousarray(raw[:, :2]).view("<i2")[:, 0].astype(np.int64)
    index = np.minimum(raw[:, 2].astype(np.int64), 88)
    nibbles = np.stack([raw[:, 4:] & 15, raw[:, 4:] >> 4], axis=2).reshape(n, -1)
    out = np.empty((n, 1 + nibbles.shape[1]), np.int16)
    out[:, 0] = value
    for k in range(nibbles.shape[1]):
        code, step = nibbles[:, k].astype(np.int64), STEPS[index]
        change = (step >> 3) + (step >> 2) * (code & 1) + (step >> 1) * (code >> 1 & 1) + step * (code >> 2 & 1)
        value = np.clip(value + np.where(code & 8, -change, change), -32768, 32767)
        index = np.clip(index + MOVES[code], 0, 88)
        out[:, k + 1] = value
    flat = out.reshape(-1)
    return flat[: len(flat) - 2 * missing] if missing <= block - 4 else flat[: len(flat) - out.shape[1]]


def encode_adpcm(pcm: np.ndarray, block: int) -> bytes:
    """IMA ADPCM blocks of `block` bytes; the last is filled up with its last sample."""
    per = 1 + 2 * (block - 4)
    n = max(1, -(-len(pcm) // per))
    grid = np.resize(np.concatenate([pcm, np.full(n * per - len(pcm), pcm[-1] if len(pcm) else 0)]), (n, per)).astype(np.int64)
    value, index = grid[:, 0].copy(), np.zeros(n, np.int64)
    codes = np.zeros((n, per - 1), np.int64)
    for k in range(per - 1):
        step = STEPS[index]
        gap = grid[:, k + 1] - value
        code = np.where(gap < 0, 8, 0) | np.minimum(np.abs(gap) * 4 // step, 7)
        change = (step >> 3) + (step >> 2) * (code & 1) + (step >> 1) * (code >> 1 & 1) + step * (code >> 2 & 1)
        value = np.clip(value + np.where(code & 8, -change, change), -32768, 32767)
        index = np.clip(index + MOVES[code], 0, 88)
        codes[:, k] = code
    raw = np.zeros((n, block), np.uint8)
    raw[:, :2] = grid[:, :1].astype("<i2").view(np.uint8).reshape(n, 2)
    raw[:, 4:] = codes[:, ::2] | codes[:, 1::2] << 4
    return raw.tobytes()


def wrap(payload: bytes, codec: str, rate: int = RATE, block: int = 256) -> bytes:
    """A RIFF/WAVE file around `payload`, whose samples are of `codec`."""
    bits = {"pcm": 16, "ima_adpcm": 4}.get(codec, 8)
    align = block if codec == "ima_adpcm" else bits // 8
    extra = struct.pack("<HH", 2, 1 + 2 * (block - 4)) if codec == "ima_adpcm" else b"" if codec == "pcm" else struct.pack("<H", 0)
    per_second = rate * align if codec != "ima_adpcm" else rate * block // (1 + 2 * (block - 4))
    fmt = struct.pack("<HHIIHH", TAGS[codec], 1, rate, per_second, align, bits) + extra
    body = b"WAVEfmt " + struct.pack("<I", len(fmt)) + fmt + b"data" + struct.pack("<I", len(payload)) + payload + b"\0" * (len(payload) % 2)
    return b"RIFF" + struct.pack("<I", len(body)) + body


def unwrap(media: bytes) -> tuple[str, int, int, bytes]:
    """(codec, rate, block, payload) of a stored file; ValueError if it is none."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a RIFF/WAVE file")
    at, codec, rate, block = 12, None, 0, 0
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"fmt ":
            tag, _, rate, _, block, _ = struct.unpack_from("<HHIIHH", media, at + 8)
            codec = {v: k for k, v in TAGS.items()}.get(tag)
        elif name == b"data":
            if codec is None:
                raise ValueError("no known format before the samples")
            return codec, rate, block, media[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    raise ValueError("no samples")


class Expander:
    """Turns payloads into 16-bit samples."""

    def __init__(self):
        self.tables = {"mulaw": mulaw_table(), "alaw": alaw_table()}

    def pcm(self, codec: str, block: int, payload: bytes) -> np.ndarray:
        if codec in self.tables:
            return self.tables[codec][np.frombuffer(payload, np.uint8)]
        if codec == "ima_adpcm":
            return decode_adpcm(payload, block)
        return np.frombuffer(payload[: len(payload) // 2 * 2], "<i2")

    def all(self, files: list[tuple[str, int, int, bytes]]):
        """(rate, samples) of each of the files (codec, rate, block, payload); blocks of ADPCM are decoded across all files at once."""
        whole = [k for k, (codec, _, block, payload) in enumerate(files) if codec == "ima_adpcm" and payload and len(payload) % block == 0]
        blocks = {files[k][2] for k in whole}
        ready: dict[int, np.ndarray] = {}
        for block in blocks:
            own = [k for k in whole if files[k][2] == block]
            pcm = decode_adpcm(b"".join(files[k][3] for k in own), block)
            each = 1 + 2 * (block - 4)
            ends = np.cumsum([len(files[k][3]) // block * each for k in own])
            ready |= dict(zip(own, np.split(pcm, ends[:-1]), strict=True))
        for k, (codec, rate, block, payload) in enumerate(files):
            yield rate, ready[k] if k in ready else self.pcm(codec, block, payload)


def half_band(taps: int = 8) -> np.ndarray:
    """Weights of the samples around a midpoint: a sinc under a raised cosine, summing to 1."""
    x = np.arange(-taps // 2, taps // 2) + 0.5
    w = np.sinc(x) * (0.5 + 0.5 * np.cos(2 * np.pi * x / (taps + 1)))
    return (w / w.sum()).astype(np.float32)


def double_rate(pcm: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Twice the sampling rate: each sample, then the filtered midpoint after it."""
    if not len(pcm):
        return pcm.astype(np.int16)
    half = len(weights) // 2
    padded = np.pad(pcm.astype(np.float32), (half - 1, half), mode="edge")
    out = np.empty(2 * len(pcm), np.int16)
    out[::2] = pcm
    out[1::2] = np.clip(np.rint(np.convolve(padded, weights[::-1], mode="valid")), -32768, 32767)
    return out


def feature_text(pcm: np.ndarray, wide: np.ndarray, rate: int) -> str:
    """Length, loudness and shape of the samples as fixed text; integers only, so equal samples give equal text."""
    x = pcm.astype(np.int64)
    energy = int(x @ x) // max(1, len(x))
    crossings = int(np.count_nonzero((pcm[1:] < 0) != (pcm[:-1] < 0)))
    return f"ms={1000 * len(x) // rate};peak={int(np.abs(x).max(initial=0))};power={energy};dc={int(x.sum()) // max(1, len(x))};crossings={crossings};wide_crc32={zlib.crc32(wide.tobytes())}"


def store_bytes(docs: DataFrame, codec: str = "mulaw", block: int = UNIT) -> DataFrame:
    """doc_id, n_bytes and `media`: each whole text's UTF-8 bytes, filled up with blanks to a positive multiple of 192,
    as the samples of a file. Null texts count as empty (192 blanks); other columns are not read."""

    def make():
        def handle(part):
            raw = [(t or "").encode("utf-8") for t in part["text"]]
            return {
                "doc_id": part["doc_id"],
                "n_bytes": [len(r) for r in raw],
                "media": [wrap(r.ljust(max(1, -(-len(r) // UNIT)) * UNIT, b" "), codec, block=block) for r in raw],
            }

        return handle

    return map_texts(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text")), make, "doc_id bigint, n_bytes bigint, media binary")


def read_features(stored: DataFrame, others: tuple[str, ...] = ()) -> DataFrame:
    """Reads stored files back: digests of what they hold, features of the samples at twice the rate, and the file of these samples
    as 16-bit PCM (pcm_bytes, pcm_sha256).

    For each codec of `others`, the same payload is stored as a file of that codec, read back and expanded, and described in the column
    <codec>_feature. An empty table gives an empty one; repeated rows give equal rows; a null file
    gives nulls; a damaged one is an error.
    """
    names = ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "pcm_bytes", "pcm_sha256", *[f"{c}_feature" for c in others])

    def make():
        expander, weights = Expander(), half_band()

        def handle(part):
            out = {n: [None] * len(part["media"]) for n in names}
            payloads = {}
            for i, media in enumerate(part["media"]):
                if media is None:
                    continue
                codec, rate, block, payload = unwrap(media)
                pcm = expander.pcm(codec, block, payload)
                wide = double_rate(pcm, weights)
                file = wrap(wide.astype("<i2").tobytes(), "pcm", 2 * rate)
                payloads[i] = payload
                values = (len(payload), sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(media), sha256(media).hexdigest(), feature_text(pcm, wide, rate), len(file), sha256(file).hexdigest())
                for n, v in zip(names, values, strict=False):
                    out[n][i] = v
            for codec in others:
                files = [unwrap(wrap(p, codec, block=UNIT)) for p in payloads.values()]
                for i, (rate, pcm) in zip(payloads, expander.all(files), strict=True):
                    out[f"{codec}_feature"][i] = feature_text(pcm, pcm, rate)
            return {"doc_id": part["doc_id"], "n_bytes": part["n_bytes"]} | out

        return handle

    schema = "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, pcm_bytes bigint, pcm_sha256 string"
    return map_texts(stored.select("doc_id", "n_bytes", "media"), make, schema + "".join(f", {c}_feature string" for c in others), text="media")


def resample(stored: DataFrame) -> DataFrame:
    """doc_id and `media`: the same files as 16-bit PCM at twice their rate."""

    def make():
        expander, weights = Expander(), half_band()

        def handle(part):
            files = []
            for media in part["media"]:
                if media is None:
                    files.append(None)
                    continue
                codec, rate, block, payload = unwrap(media)
                files.append(wrap(double_rate(expander.pcm(codec, block, payload), weights).astype("<i2").tobytes(), "pcm", 2 * rate))
            return {"doc_id": part["doc_id"], "media": files}

        return handle

    return map_texts(stored.select("doc_id", "media"), make, "doc_id bigint, media binary", text="media")
