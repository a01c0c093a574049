"""Telephony audio columns: G.711 mu-law and A-law by lookup tables, IMA ADPCM by block-parallel numpy, resampled PCM.

Stored form: a RIFF/WAVE file whose data chunk holds 8-bit mu-law or A-law codes (format
tags 7 and 6) or 4-bit IMA ADPCM blocks (tag 17); any bytes are valid codes, so a payload is
stored without loss. Decoding gives 16-bit PCM, resampling goes from 8 to 16 kHz. Files are rows of a Parquet table in
the shared folder, which any executor can read again.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import scratch, tidied

BATCH_BYTES = 4_000_000
UNIT = 192
RATE = 8000
TAGS = {"mulaw": 7, "alaw": 6, "ima_adpcm": 17}

# IMA ADPCM step sizes and index changes.
STEPS = np.array(
    [7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767],
    np.int32,
)
INDEX_CHANGE = np.array([-1, -1, -1, -1, 2, 4, 6, 8], np.int32)


def mulaw_table() -> np.ndarray:
    """16-bit value of each mu-law code."""
    code = ~np.arange(256) & 0xFF
    size = ((((code & 0x0F) << 3) + 0x84) << ((code & 0x70) >> 4)) - 0x84
    return np.where(code & 0x80, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    """16-bit value of each A-law code."""
    code = np.arange(256) ^ 0x55
    part, size = (code & 0x70) >> 4, (code & 0x0F) << 4
    size = np.where(part == 0, size + 8, (size + 0x108) << np.maximum(part - 1, 0))
    return np.where(code & 0x80, size, -size).astype(np.int16)


TABLES = {"mulaw": mulaw_table(), "alaw": alaw_table()}


def adpcm_blocks(blocks: np.ndarray) -> np.ndarray:
    """PCM of IMA ADPCM mono blocks (rows of bytes: 16-bit predictor, index, 0, nibbles), all blocks a step at a time."""
    value = blocks[:, :2].copy().view("<i2").astype(np.int32)[:, 0]
    index = np.minimum(blocks[:, 2].astype(np.int32), 88)
    nibbles = np.empty((blocks.shape[0], 2 * (blocks.shape[1] - 4)), np.uint8)
    nibbles[:, 0::2], nibbles[:, 1::2] = blocks[:, 4:] & 15, blocks[:, 4:] >> 4
    steps = np.ascontiguousarray(nibbles.T)
    out = np.empty((steps.shape[0] + 1, blocks.shape[0]), np.int16)
    out[0] = value
    for k, code in enumerate(steps):
        step, size = STEPS[index], code & 7
        change = (step >> 3) + np.where(size & 4, step, 0) + np.where(size & 2, step >> 1, 0) + np.where(size & 1, step >> 2, 0)
        value = np.clip(np.where(code & 8, value - change, value + change), -32768, 32767)
        index = np.clip(index + INDEX_CHANGE[size], 0, 88)
        out[k + 1] = value
    return out.T


def double_rate(pcm: np.ndarray) -> np.ndarray:
    """PCM at twice the rate by linear interpolation; the last sample is held."""
    wide = pcm.astype(np.int32)
    out = np.empty(2 * len(pcm), np.int16)
    out[0::2] = pcm
    out[1::2] = (wide + np.r_[wide[1:], wide[-1:]]) >> 1
    return out


def to_wav(payload: bytes, codec: str = "mulaw", rate: int = RATE, block: int = UNIT) -> bytes:
    """WAVE file holding the payload as codes of this codec."""
    if codec == "ima_adpcm":
        samples = (block - 4) * 2 + 1
        form = struct.pack("<HHIIHHHH", TAGS[codec], 1, rate, rate * block // samples, block, 4, 2, samples)
    else:
        form = struct.pack("<HHIIHHH", TAGS[codec], 1, rate, rate, 1, 8, 0)
    odd = b"\0" if len(payload) % 2 else b""
    body = b"WAVEfmt " + struct.pack("<I", len(form)) + form + b"data" + struct.pack("<I", len(payload)) + payload + odd
    return b"RIFF" + struct.pack("<I", len(body)) + body


def from_wav(raw: bytes) -> tuple[str, int, int, bytes]:
    """(codec, rate, block size, codes) of a WAVE file, by its chunks; raises ValueError for another file."""
    if raw[:4] != b"RIFF" or raw[8:12] != b"WAVE":
        raise ValueError("not a WAVE file")
    at, found, data = 12, None, None
    while at + 8 <= len(raw):
        name, size = raw[at : at + 4], struct.unpack_from("<I", raw, at + 4)[0]
        if name == b"fmt ":
            found = struct.unpack_from("<HHIIHH", raw, at + 8)
        elif name == b"data":
            data = raw[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    if found is None or data is None or found[0] not in TAGS.values():
        raise ValueError("no telephony audio in this file")
    return {v: k for k, v in TAGS.items()}[found[0]], found[2], found[4], data


def decode_all(files: list[bytes]) -> list[np.ndarray]:
    """16-bit PCM of each stored file; ADPCM blocks of equal size are decoded together, whatever file they are from."""
    parsed = [from_wav(raw) for raw in files]
    out: list[np.ndarray | None] = [None] * len(files)
    for codec, block in dict.fromkeys((c, b if c == "ima_adpcm" else 0) for c, _, b, _ in parsed):
        mine = [k for k, (c, _, b, _) in enumerate(parsed) if c == codec and (not block or b == block)]
        codes = [parsed[k][3][: len(parsed[k][3]) // block * block] if block else parsed[k][3] for k in mine]
        flat = np.frombuffer(b"".join(codes), np.uint8)
        pcm = adpcm_blocks(flat.reshape(-1, block)).ravel() if block else TABLES[codec][flat]
        each = [len(c) // block * (2 * (block - 4) + 1) if block else len(c) for c in codes]
        for k, part in zip(mine, np.split(pcm, np.cumsum(each)[:-1])):
            out[k] = part
    return out


def decode(raw: bytes) -> np.ndarray:
    """16-bit PCM of a stored file."""
    return decode_all([raw])[0]


def features(pcm: np.ndarray, resampled: np.ndarray) -> str:
    wide = pcm.astype(np.int64)
    crossings = int(np.count_nonzero((pcm[1:] < 0) != (pcm[:-1] < 0)))
    return f"{len(pcm)}:{int((wide * wide).sum())}:{int(np.abs(wide).max(initial=0))}:{crossings}:{zlib.crc32(resampled.astype('<i2').tobytes())}"


def codec_of(payload: bytes) -> str:
    """One of the three codecs, by a checksum of the payload, so that equal texts are stored alike."""
    return list(TAGS)[zlib.crc32(payload) % len(TAGS)]


def store(docs: DataFrame, out: str, id_col: str = "doc_id", text_col: str = "text", codec: str | None = None) -> None:
    """Writes doc_id, n_bytes, media (WAVE file) of each text to the table at out; codec: for all, or by each payload.

    The payload is the text's UTF-8 bytes with spaces up to a positive multiple of UNIT; a null text counts as
    empty. Null and repeated ids are kept, other columns ignored, an empty table gives no rows. Each row is handled
    alone and batches are cut by bytes, so memory is bounded by the longest text.
    """

    def run(batches):
        import pyarrow as pa

        kinds = [pa.int64(), pa.int64(), pa.binary()]
        for batch in batches:
            keep, size = [], 0
            for name, raw in zip(batch.column(0), batch.column(1)):
                raw = raw.as_py() or b""
                payload = raw + b" " * (-len(raw) % UNIT if raw else UNIT)
                keep.append((name.as_py(), len(raw), to_wav(payload, codec or codec_of(payload))))
                size += len(payload)
                if size > BATCH_BYTES:
                    yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*keep), kinds)], names=["doc_id", "n_bytes", "media"])
                    keep, size = [], 0
            if keep:
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*keep), kinds)], names=["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("raw"))
    rows.mapInArrow(tidied(run), "doc_id long, n_bytes long, media binary").write.mode("overwrite").option("compression", "zstd").parquet(out)


def read(spark, out: str, keep_pcm: bool = True) -> DataFrame:
    """doc_id, n_bytes, media, payload, codec, feature, pcm_bytes, pcm_sha256 (and pcm, resampled, if kept) of each file in the table at out.

    Files are decoded in batches of BATCH_BYTES, ADPCM blocks of a batch together. feature counts samples, energy, peak,
    sign changes and the checksum of the resampled PCM.
    """
    names = ["doc_id", "n_bytes", "media", "payload", "codec", "feature", "pcm_bytes", "pcm_sha256", *(["pcm"] if keep_pcm else [])]

    def run(batches):
        import pyarrow as pa

        kinds = [pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()]

        def rows(keep):
            files = [raw for *_, raw in keep]
            out = []
            for (name, n, raw), pcm in zip(keep, decode_all(files)):
                codec, _, _, payload = from_wav(raw)
                again = double_rate(pcm).astype("<i2")
                held = again.tobytes()
                out.append((name, n, raw, payload, codec, features(pcm, again), len(held), hashlib.sha256(held).hexdigest(), *([held] if keep_pcm else [])))
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=names)

        for batch in batches:
            keep, size = [], 0
            for name, n, raw in zip(*[batch.column(k) for k in range(3)]):
                keep.append((name.as_py(), n.as_py(), raw.as_py()))
                size += len(keep[-1][2])
                if size > BATCH_BYTES:
                    yield rows(keep)
                    keep, size = [], 0
            if keep:
                yield rows(keep)

    schema = "doc_id long, n_bytes long, media binary, payload binary, codec string, feature string, pcm_bytes long, pcm_sha256 string" + ", pcm binary" * keep_pcm
    return spark.read.parquet(out).select("doc_id", "n_bytes", "media").mapInArrow(tidied(run), schema)


def through_files(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", codec: str | None = None, keep_pcm: bool = True) -> DataFrame:
    """Store all texts in a fresh table in the shared folder and read them back."""
    out = scratch(docs.sparkSession, "telephony")
    store(docs, out, id_col, text_col, codec)
    return read(docs.sparkSession, out, keep_pcm)


def stored_pcm(docs: DataFrame, out: str, id_col: str = "doc_id", text_col: str = "text", codec: str | None = None) -> DataFrame:
    """doc_id, codec, rate and pcm (16-bit, resampled) of all texts, written to the table at out and read back."""
    found = through_files(docs, id_col, text_col, codec)
    found.select("doc_id", "codec", F.lit(2 * RATE).alias("rate"), "pcm").write.mode("overwrite").option("compression", "zstd").parquet(out)
    return docs.sparkSession.read.parquet(out)


def digest(media: DataFrame) -> DataFrame:
    """Digest columns of stored media."""
    return media.select(
        "doc_id",
        "n_bytes",
        F.length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.expr("substring(payload, -16, 16)")).alias("tail_crc32"),
        F.length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        "feature",
        "codec",
        "pcm_bytes",
        "pcm_sha256",
    )


