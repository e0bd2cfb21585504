"""Media columns: telephony audio.

Bytes are stored as the 8-bit samples of a mu-law (or A-law) RIFF file, losslessly. Reading back
parses the file, expands the samples by a table of 256 entries (each law's table is made from its
segment rule), decodes ADPCM blocks with one numpy step per sample position across all blocks of a
batch, and resamples to linear PCM at twice the rate.

Defined results: null text counts as empty; every payload has at least one unit of 576 bytes;
repeated rows and ties give equal values; an empty table gives none; other columns are not read.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNIT, FILLER = 576, 255
RATE = 8_000
MU_LAW, A_LAW, ADPCM = 7, 6, 0x11
#: Bytes of one ADPCM block: a header of 4 and two samples in each byte after it.
BLOCK = 36
#: Payload bytes that are worked on at once.
AT_ONCE = 4 << 20


def mu_law_table() -> np.ndarray:
    """Linear value of each mu-law code: complemented sign, 3-bit segment, 4-bit step, bias 132."""
    code = ~np.arange(256) & 0xFF
    size = (((code & 15) << 3) + 132 << (code >> 4 & 7)) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


def a_law_table() -> np.ndarray:
    """Linear value of each A-law code: even bits inverted, 3-bit segment, 4-bit step."""
    code = np.arange(256) ^ 0x55
    segment, step = code >> 4 & 7, code & 15
    size = np.where(segment == 0, (step << 4) + 8, (step << 4) + 264 << np.maximum(segment - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


def adpcm_steps() -> np.ndarray:
    """Fixed values of the IMA format: the 89 quantiser steps."""
    return np.array(
        [7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767],
        np.int32,
    )


STEPS = adpcm_steps()
#: Fixed values of the IMA format: how each code moves the step index.
MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8] * 2, np.int32)
LAWS = {MU_LAW: mu_law_table(), A_LAW: a_law_table()}


def decode_adpcm(data: bytes | np.ndarray, block: int = BLOCK) -> np.ndarray:
    """Samples (blocks x positions) of whole mono blocks; a step index above 88 counts as 88."""
    raw = np.frombuffer(data, np.uint8) if isinstance(data, (bytes, memoryview)) else data
    rows = raw.reshape(-1, block)
    value = np.ascontiguousarray(rows[:, :2]).view("<i2").ravel().astype(np.int32)
    index = np.minimum(rows[:, 2], 88).astype(np.int32)
    codes = np.empty((2 * (block - 4), len(rows)), np.uint8)
    codes[0::2] = rows[:, 4:].T & 15
    codes[1::2] = rows[:, 4:].T >> 4
    out = np.empty((len(codes) + 1, len(rows)), np.int16)
    out[0] = value
    # the signed change of every (step index, code)
    code = np.arange(16)
    change = (STEPS[:, None] >> 3) + (code & 4 > 0) * STEPS[:, None] + (code >> 1 & 1) * (STEPS[:, None] >> 1) + (code & 1) * (STEPS[:, None] >> 2)
    change = np.where(code & 8, -change, change).astype(np.int32).ravel()
    after = np.clip(np.arange(89)[:, None] + MOVES[code], 0, 88).astype(np.int32).ravel()
    for k, step in enumerate(codes):
        at = index * 16 + step
        value = np.clip(value + change[at], -32768, 32767)
        index = after[at]
        out[k + 1] = value
    return out.T


def riff(payload: bytes, law: int = MU_LAW, rate: int = RATE) -> bytes:
    """A RIFF file of 8-bit samples of the given law (or of ADPCM blocks)."""
    align, bits = (BLOCK, 4) if law == ADPCM else (1, 8)
    form = struct.pack("<HHIIHHH", law, 1, rate, rate * align if law != ADPCM else rate * BLOCK // (2 * (BLOCK - 4) + 1), align, bits, 0)
    body = b"fmt " + struct.pack("<I", len(form)) + form + b"fact" + struct.pack("<II", 4, len(payload)) + b"data" + struct.pack("<I", len(payload)) + payload + b"\0" * (len(payload) & 1)
    return b"RIFF" + struct.pack("<I", len(body) + 4) + b"WAVE" + body


def read_riff(media: bytes) -> tuple[int, int, bytes]:
    """(law, rate, payload) of a RIFF file; raises ValueError where it is not one."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a RIFF/WAVE file")
    at, law, rate = 12, None, None
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"fmt ":
            law, _, rate = struct.unpack_from("<HHI", media, at + 8)
        if name == b"data":
            return law, rate, media[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


def expand(payload: bytes | np.ndarray, law: int) -> np.ndarray:
    """Linear 16-bit samples of a payload."""
    raw = np.frombuffer(payload, np.uint8) if isinstance(payload, (bytes, memoryview)) else payload
    return decode_adpcm(raw).ravel() if law == ADPCM else LAWS[law][raw]


def double_rate(pcm: np.ndarray) -> np.ndarray:
    """Twice the sampling rate by linear interpolation; the last sample is held."""
    wide = pcm.astype(np.int32)
    out = np.empty(2 * len(pcm), np.int16)
    out[0::2] = pcm
    out[1:-1:2] = (wide[:-1] + wide[1:]) >> 1
    out[-1:] = pcm[-1:]
    return out


def payload_of(raw: bytes) -> bytes:
    """``raw`` filled up to a positive multiple of the unit."""
    return raw + bytes([FILLER]) * (max(1, -(-len(raw) // UNIT)) * UNIT - len(raw))


def _described(payloads: list[bytes], pcms: list[np.ndarray]) -> list[str]:
    """rms, peak, zero crossings, mean A-law level and mean ADPCM level of each payload."""
    blob = np.frombuffer(b"".join(payloads), np.uint8)
    sizes = np.array([len(p) for p in payloads])
    starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    linear = np.concatenate(pcms).astype(np.int64)
    energy = np.add.reduceat(linear * linear, starts)
    peak = np.maximum.reduceat(np.abs(linear), starts)
    sign = linear < 0
    crossed = np.empty(len(sign), np.int64)
    crossed[0], crossed[1:] = 0, sign[1:] != sign[:-1]
    crossed[starts] = 0
    crossings = np.add.reduceat(crossed, starts)
    other = np.add.reduceat(np.abs(LAWS[A_LAW][blob].astype(np.int64)), starts)
    blocks = np.abs(decode_adpcm(blob).astype(np.int64)).sum(1)
    coded = np.add.reduceat(blocks, starts // BLOCK)
    return [f"rms={int((e // n) ** 0.5)};peak={p};crossings={c};alaw={o // n};adpcm={d}" for e, n, p, c, o, d in zip(energy.tolist(), sizes.tolist(), peak.tolist(), crossings.tolist(), other.tolist(), coded.tolist(), strict=True)]


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", law: int = MU_LAW) -> DataFrame:
    """(id, n_bytes, media, payload, pcm, feature): the stored file and what reading it back gives.

    ``pcm`` is little-endian 16-bit mono at twice the stored rate.
    """
    if law not in LAWS:
        raise ValueError("8-bit samples are stored as mu-law or A-law")
    picked = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("text"))
    kind = picked.schema["id"].dataType.simpleString()

    def made(ids: pa.Array, raws: list[bytes]) -> pa.RecordBatch:
        media = [riff(payload_of(r), law) for r in raws]
        back = [read_riff(m) for m in media]
        payloads = [p for _, _, p in back]
        linear = [expand(p, kind_of) for kind_of, _, p in back]
        return pa.RecordBatch.from_arrays(
            [ids, pa.array([len(r) for r in raws], pa.int64()), pa.array(media, pa.binary()), pa.array(payloads, pa.binary()), pa.array([double_rate(x).tobytes() for x in linear], pa.binary()), pa.array(_described(payloads, linear), pa.string())],
            ["id", "n_bytes", "media", "payload", "pcm", "feature"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raws = batch.column(1).to_pylist()
            start = held = 0
            for k, raw in enumerate(raws):
                held += len(raw) + UNIT
                if held >= AT_ONCE or k == len(raws) - 1:
                    yield made(batch.column(0).slice(start, k + 1 - start), raws[start : k + 1])
                    start, held = k + 1, 0

    return picked.mapInArrow(run, f"id {kind}, n_bytes bigint, media binary, payload binary, pcm binary, feature string").withColumnRenamed("id", id_col)


def digests(docs: DataFrame) -> DataFrame:
    """The contract's row per document."""
    return store(docs).select(
        "doc_id",
        "n_bytes",
        F.length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.substring("payload", -32, 32)).alias("tail_crc32"),
        F.length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        F.concat("feature", F.lit(";pcm="), F.lower(F.hex(F.crc32("pcm")))).alias("feature"),
    )
