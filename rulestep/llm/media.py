"""Telephony audio columns: companded samples, ADPCM blocks, resampled PCM.

* mu-law and A-law codes are expanded by 256-entry tables, which are computed
  from the two companding rules.
* ADPCM blocks (4-byte header, then 4-bit codes) are decoded with numpy across
  blocks: one step handles the same sample of all blocks of a batch.
* PCM is resampled by an integer ratio with linear interpolation.

A payload is stored in a WAVE container (8000 Hz, one channel, 8-bit codes)
without loss, and read back from it by walking the chunks.

Defined results: null is the empty payload; payloads are padded with zero bytes to a
positive multiple of 64 bytes; repeated rows give equal values; columns of the
input stay, except those named like a result column.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, blocks, column_bytes, pass_through, table, with_schema

RATE, BLOCK, HEADER = 8000, 64, 4
#: Format numbers of the container.
PCM, ALAW, MULAW = 1, 6, 7
#: Step change of an ADPCM code by its three low bits.
STEP_CHANGE = np.array([-1, -1, -1, -1, 2, 4, 6, 8], np.int32)
#: The 89 quantiser steps of ADPCM.
STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118,
    130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060,
    1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132,
    7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767,
], np.int32)


def mulaw_table() -> np.ndarray:
    """PCM value of each mu-law code."""
    u = ~np.arange(256) & 255
    size = (((u & 15) << 3) + 132 << (u >> 4 & 7)) - 132
    return np.where(u & 128, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    """PCM value of each A-law code."""
    a = np.arange(256) ^ 0x55
    part, mantissa = a >> 4 & 7, (a & 15) << 4
    size = np.where(part == 0, mantissa + 8, mantissa + 264 << np.maximum(part - 1, 0))
    return np.where(a & 128, size, -size).astype(np.int16)


def decode_adpcm(data: np.ndarray, block: int = BLOCK) -> np.ndarray:
    """blocks x samples (int16) of ADPCM blocks of ``block`` bytes each."""
    rows = data.reshape(-1, block)
    head = rows[:, :HEADER].astype(np.int32)
    value = ((head[:, 0] | head[:, 1] << 8) ^ 0x8000) - 0x8000
    index = np.minimum(head[:, 2], len(STEPS) - 1)
    codes = np.ascontiguousarray(rows[:, HEADER:].T)
    out = np.empty((1 + 2 * codes.shape[0], len(rows)), np.int16)
    out[0] = value
    for k in range(2 * codes.shape[0]):
        code = (codes[k // 2] >> 4 if k & 1 else codes[k // 2] & 15).astype(np.int32)
        step = STEPS[index]
        diff = step >> 3
        diff += (step >> 2) * (code & 1)
        diff += (step >> 1) * (code >> 1 & 1)
        diff += step * (code >> 2 & 1)
        value = np.clip(np.where(code & 8, value - diff, value + diff), -32768, 32767)
        index = np.clip(index + STEP_CHANGE[code & 7], 0, len(STEPS) - 1)
        out[k + 1] = value
    return out.T


def resample(pcm: np.ndarray, ratio: int = 2) -> np.ndarray:
    """``pcm`` at ``ratio`` times its rate, by linear interpolation; the last sample is held."""
    if not len(pcm):
        return pcm.astype(np.int16)
    x = pcm.astype(np.int32)
    step = np.diff(x, append=x[-1:])
    return ((x[:, None] * ratio + step[:, None] * np.arange(ratio)) // ratio).astype(np.int16).reshape(-1)


def to_wave(samples: bytes, fmt: int = MULAW, rate: int = RATE) -> bytes:
    width = 2 if fmt == PCM else 1
    form = struct.pack("<HHIIHHH", fmt, 1, rate, rate * width, width, 8 * width, 0)
    fact = struct.pack("<I", len(samples) // width)
    body = b"WAVE" + b"fmt " + struct.pack("<I", len(form)) + form + b"fact" + struct.pack("<I", 4) + fact + b"data" + struct.pack("<I", len(samples) & 0xFFFFFFFF) + samples + b"\0" * (len(samples) & 1)
    return b"RIFF" + struct.pack("<I", len(body) & 0xFFFFFFFF) + body


def from_wave(media: bytes) -> tuple[int, bytes]:
    """Format number and sample bytes, found by walking the chunks."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAVE container")
    at, fmt = 12, 0
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack("<I", media[at + 4 : at + 8])[0]
        if name == b"fmt ":
            fmt = struct.unpack("<H", media[at + 8 : at + 10])[0]
        if name == b"data":
            return fmt, media[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


def padded(payload: bytes, unit: int = BLOCK) -> bytes:
    return payload + bytes(unit * max(1, -(-len(payload) // unit)) - len(payload))


_COLUMNS = [
    T.StructField("media", T.BinaryType()), T.StructField("payload", T.BinaryType()), T.StructField("pcm", T.BinaryType()),
    T.StructField("n_bytes", T.LongType()), T.StructField("payload_bytes", T.LongType()), T.StructField("payload_sha256", T.StringType()), T.StructField("tail_crc32", T.LongType()),
    T.StructField("media_bytes", T.LongType()), T.StructField("media_sha256", T.StringType()), T.StructField("pcm_sha256", T.StringType()), T.StructField("feature", T.StringType()),
]
DIGESTS = ("n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "pcm_sha256", "feature")


def audio_features(stored: np.ndarray, offsets: np.ndarray, mu: np.ndarray, law: np.ndarray) -> list[str]:
    """Whole-number features of stored codes, taken as mu-law, as A-law and as ADPCM blocks."""
    m, a = mu[stored].astype(np.int64), law[stored].astype(np.int64)
    coded = decode_adpcm(stored).astype(np.int64)
    at = offsets[:-1]
    count = np.diff(offsets)
    block = at // BLOCK
    cross = np.concatenate(([0], (m[1:] < 0) != (m[:-1] < 0))).astype(np.int64)
    cross[at] = 0
    total = lambda x, i=at: np.add.reduceat(x, i)
    energy, peak, crossings = total(m * m) // count, np.maximum.reduceat(np.abs(m), at), total(cross)
    a_energy = total(a * a) // count
    n_coded = np.diff(np.append(block, len(coded))) * coded.shape[1]
    c_energy, c_peak = total((coded * coded).sum(axis=1), block) // n_coded, np.maximum.reduceat(np.abs(coded).max(axis=1), block)
    return [f"mulaw:{e}:{p}:{z};alaw:{ae};adpcm:{ce}:{cp}" for e, p, z, ae, ce, cp in zip(*(x.tolist() for x in (energy, peak, crossings, a_energy, c_energy, c_peak)))]


def store_audio(docs: DataFrame, *, text_col: str = "text", ratio: int = 2, emit: tuple[str, ...] = ("media", "payload", "pcm", *DIGESTS)) -> DataFrame:
    """``docs`` with the stored media, the payload read back, resampled PCM and their digests, as ``emit`` asks.

    ``pcm`` is the mu-law expansion at ``ratio`` times 8000 Hz, 16-bit little-endian.
    """
    schema = with_schema(docs, [f for f in _COLUMNS if f.name in emit])
    target = arrow_schema(schema)

    def run(batches):
        mu, law = mulaw_table(), alaw_table()
        for batch in batches:
            data, offs = column_bytes(batch, text_col)
            out: dict[str, list] = {n: [] for n in emit}
            for i, j in blocks(offs):
                payloads = []
                for k in range(i, j):
                    raw = data[offs[k] : offs[k + 1]].tobytes()
                    media = to_wave(padded(raw), MULAW)
                    payload = from_wave(media)[1]
                    payloads.append(payload)
                    pcm = resample(mu[np.frombuffer(payload, np.uint8)], ratio).astype("<i2").tobytes() if {"pcm", "pcm_sha256"} & set(emit) else b""
                    row = {"media": media, "payload": payload, "pcm": pcm, "n_bytes": len(raw), "payload_bytes": len(payload), "tail_crc32": zlib.crc32(payload[-64:]), "media_bytes": len(media)}
                    row |= {f"{n}_sha256": hashlib.sha256(row[n]).hexdigest() for n in ("payload", "media", "pcm") if f"{n}_sha256" in emit}
                    for n in emit:
                        if n != "feature":
                            out[n].append(row[n])
                if "feature" in emit:
                    starts = np.concatenate(([0], np.cumsum([len(p) for p in payloads])))
                    out["feature"] += audio_features(np.frombuffer(b"".join(payloads), np.uint8), starts, mu, law)
            yield pass_through(batch, target, {n: pa.array(v, target.field(n).type) for n, v in out.items()})

    return docs.mapInArrow(run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    return store_audio(table(spark, sf_dir, "documents").select("doc_id", "text"), emit=DIGESTS).drop("text")
