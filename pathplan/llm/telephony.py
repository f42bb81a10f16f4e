"""Telephony audio in columns: mu-law, A-law and IMA ADPCM in WAV containers, expanded and resampled with numpy.

Companded samples are expanded by lookup in tables of 256 values made from the companding rule.  ADPCM is sequential
within a block but blocks are independent, so one step decodes the next sample of every block of a batch.  The 8 kHz
signal is brought to 16 kHz linear PCM by a four-tap half-band interpolator in integers.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, texts

RATE = 8000
#: Payloads are padded to a multiple of this; it is also the ADPCM block (a header of 4 bytes and 376 nibbles).
UNIT = 192
BLOCK_SAMPLES = (UNIT - 4) * 2 + 1
FORMATS = {"alaw": 6, "mulaw": 7, "ima_adpcm": 17}

# The step sizes and index moves of IMA ADPCM.
STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118,
    130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060,
    1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484,
    7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767,
])
MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8])


def mulaw_table() -> np.ndarray:
    code = ~np.arange(256) & 255
    size = (((code & 15) << 3) + 132 << (code >> 4 & 7)) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    code = np.arange(256) ^ 85
    part, low = code >> 4 & 7, (code & 15) << 4
    size = np.where(part == 0, low + 8, low + 264 << np.maximum(part - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


def _adpcm_tables() -> tuple[np.ndarray, np.ndarray]:
    nibble, index = np.arange(16), np.arange(89)[:, None]
    step = STEPS[:, None]
    move = (step >> 3) + np.where(nibble & 1, step >> 2, 0) + np.where(nibble & 2, step >> 1, 0) + np.where(nibble & 4, step, 0)
    return np.where(nibble & 8, -move, move).ravel().astype(np.int32), np.clip(index + MOVES[nibble & 7], 0, 88).ravel().astype(np.int32)


MULAW, ALAW = mulaw_table(), alaw_table()
ADPCM_MOVE, ADPCM_NEXT = _adpcm_tables()


def decode_adpcm(blocks: np.ndarray) -> np.ndarray:
    """(blocks, UNIT) bytes to (blocks, BLOCK_SAMPLES) samples; a start index over 88 counts as 88."""
    head = np.ascontiguousarray(blocks[:, :4])
    value = head[:, :2].copy().view("<i2")[:, 0].astype(np.int32)
    index = np.minimum(head[:, 2], 88).astype(np.int32)
    data = np.ascontiguousarray(blocks[:, 4:].T)
    out = np.empty((BLOCK_SAMPLES, len(blocks)), np.int16)
    out[0] = value
    for j, column in enumerate(data):
        for k, nibble in enumerate((column & 15, column >> 4)):
            at = (index << 4) + nibble
            value = np.clip(value + ADPCM_MOVE[at], -32768, 32767)
            index = ADPCM_NEXT[at]
            out[1 + 2 * j + k] = value
    return out.T


def encode_adpcm(samples: np.ndarray) -> np.ndarray:
    """(blocks, BLOCK_SAMPLES) samples to (blocks, UNIT) bytes, each block from index 0."""
    x = samples.astype(np.int32)
    value, index = x[:, 0].copy(), np.zeros(len(x), np.int32)
    nibbles = np.zeros((len(x), BLOCK_SAMPLES - 1), np.uint8)
    for j in range(1, BLOCK_SAMPLES):
        diff, step = x[:, j] - value, STEPS[index]
        size = np.minimum(np.abs(diff) * 4 // step, 7)
        nibbles[:, j - 1] = size | np.where(diff < 0, 8, 0)
        at = (index << 4) + nibbles[:, j - 1]
        value, index = np.clip(value + ADPCM_MOVE[at], -32768, 32767), ADPCM_NEXT[at]
    head = np.zeros((len(x), 4), np.uint8)
    head[:, :2] = np.ascontiguousarray(x[:, :1].astype("<i2")).view(np.uint8)
    return np.hstack([head, nibbles[:, ::2] | nibbles[:, 1::2] << 4])


def resample_double(x: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Twice the rate, each signal of a concatenation by itself: samples stay, between them (-1, 9, 9, -1) / 16."""
    wide = x.astype(np.int32)
    before = np.r_[wide[:1], wide[:-1]]
    after, after2 = np.r_[wide[1:], wide[-1:]], np.r_[wide[2:], wide[-1:], wide[-1:]]
    full = size > 0
    first, last = start[full], start[full] + size[full] - 1
    before[first], after[last] = wide[first], wide[last]
    after2[last] = wide[last]
    after2[np.maximum(last - 1, first)] = wide[last]
    out = np.empty(2 * len(x), np.int16)
    out[::2] = x
    out[1::2] = np.clip((9 * (wide + after) - before - after2 + 8) >> 4, -32768, 32767)
    return out


def wav_bytes(payload: bytes, codec: str = "mulaw") -> bytes:
    """A WAV container around coded samples."""
    adpcm = codec == "ima_adpcm"
    align, bits, more = (UNIT, 4, struct.pack("<HH", 2, BLOCK_SAMPLES)) if adpcm else (1, 8, struct.pack("<H", 0))
    samples = len(payload) // UNIT * BLOCK_SAMPLES if adpcm else len(payload)
    speed = RATE * UNIT // BLOCK_SAMPLES if adpcm else RATE
    fmt = struct.pack("<HHIIHH", FORMATS[codec], 1, RATE, speed, align, bits) + more
    body = b"WAVEfmt " + struct.pack("<I", len(fmt)) + fmt + b"fact" + struct.pack("<II", 4, samples) + b"data" + struct.pack("<I", len(payload)) + payload
    return b"RIFF" + struct.pack("<I", len(body)) + body


def read_wav(media: bytes) -> tuple[str, bytes]:
    """Codec and coded samples of a container made here or elsewhere (chunks in any order)."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAV container")
    at, codec, payload = 12, "", b""
    while at + 8 <= len(media):
        kind, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if kind == b"fmt ":
            code = struct.unpack_from("<H", media, at + 8)[0]
            codec = next((k for k, v in FORMATS.items() if v == code), "")
        elif kind == b"data":
            payload = media[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    if not codec:
        raise ValueError("not a telephony codec")
    return codec, payload


def expand(codec: str, payload: bytes) -> np.ndarray:
    """Linear 16-bit samples of coded ones."""
    raw = np.frombuffer(payload, np.uint8)
    if codec == "ima_adpcm":
        return decode_adpcm(raw[: len(raw) // UNIT * UNIT].reshape(-1, UNIT)).reshape(-1)
    return (MULAW if codec == "mulaw" else ALAW)[raw]


def store_media(docs: DataFrame, codec: str = "mulaw", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): each whole text's bytes, padded with spaces to whole units, in a container.

    A null or empty text becomes one unit of spaces.  Rows with equal or null ids stay apart, equal texts give equal
    media, other columns are ignored, an empty table gives an empty result."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            n, media = [], []
            for text in part.column("text").cast(pa.binary()).to_pylist():
                n.append(len(text))
                media.append(wav_bytes(text.ljust(max(1, -(-len(text) // UNIT)) * UNIT, b" "), codec))
            return pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

        return each

    return arrow_map(texts(docs, id_col, text_col), "text", kernel, "doc_id long, n_bytes long, media binary")


def write_media(stored: DataFrame, path: str) -> DataFrame:
    """Writes rows of store_media to a folder and gives back the rows as they are read from there.

    Row groups are small, so that a task holds few texts of any length at a time.  Null ids, repeated rows and empty
    tables come back as they were."""
    stored.write.option("compression", "zstd").option("parquet.block.size", 32 << 20).parquet(path)
    return stored.sparkSession.read.schema(stored.schema).parquet(path)


def read_media(stored: DataFrame, keep_pcm: bool = True) -> DataFrame:
    """(doc_id, n_bytes, media, payload, feature[, pcm]) of rows of store_media.

    pcm is the 16 kHz linear signal (little endian).  feature tells, of the samples read as mu-law, the root mean square
    and sign changes, of the A-law reading the peak, of the ADPCM reading the mean size, and the CRC of the resampled PCM."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            read = [read_wav(m) for m in part.column("media").to_pylist()]
            payloads = [p for _, p in read]
            size = np.fromiter(map(len, payloads), np.int64, len(payloads))
            start = np.r_[0, np.cumsum(size)[:-1]]
            flat = np.frombuffer(b"".join(payloads), np.uint8)
            linear = MULAW[flat]
            power = np.add.reduceat(linear.astype(np.int64) ** 2, start)
            negative = linear < 0
            flips = np.r_[False, negative[1:] != negative[:-1]]
            flips[start] = False
            changes = np.add.reduceat(flips.astype(np.int64), start)
            peak = np.maximum.reduceat(np.abs(ALAW[flat].astype(np.int32)), start)
            # Sizes are whole units, so the blocks of all payloads lie behind one another.
            loud = np.abs(decode_adpcm(flat.reshape(-1, UNIT)).astype(np.int32)).sum(axis=1)
            mean = np.add.reduceat(loud, start // UNIT) // (size // UNIT * BLOCK_SAMPLES)
            pcm = memoryview(resample_double(linear, start, size).astype("<i2")).cast("B")
            cut = [pcm[4 * a : 4 * (a + n)] for a, n in zip(start.tolist(), size.tolist(), strict=True)]
            rms = np.floor(np.sqrt(power / size)).astype(np.int64)
            feature = [f"rms={a};changes={b};alaw_peak={c};adpcm_mean={d};pcm16k={zlib.crc32(x):08x}" for a, b, c, d, x in zip(rms.tolist(), changes.tolist(), peak.tolist(), mean.tolist(), cut, strict=True)]
            columns = [part.column("doc_id"), part.column("n_bytes"), part.column("media"), pa.array(payloads, pa.binary()), pa.array(feature)]
            names = ["doc_id", "n_bytes", "media", "payload", "feature"]
            if keep_pcm:
                columns.append(pa.array([bytes(x) for x in cut], pa.binary()))
                names.append("pcm")
            return pa.RecordBatch.from_arrays(columns, names)

        return each

    return arrow_map(stored, "media", kernel, "doc_id long, n_bytes long, media binary, payload binary, feature string" + ", pcm binary" * keep_pcm)


def digest(read: DataFrame) -> DataFrame:
    """Digest columns of read_media's rows, and the PCM where they have it.  Every row gives one, in any order."""
    size = F.length("payload")
    return read.select(
        "doc_id",
        "n_bytes",
        size.cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.expr("substring(payload, -16, 16)")).alias("tail_crc32"),
        F.length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        "feature",
        *(c for c in ("pcm",) if c in read.columns),
    )
