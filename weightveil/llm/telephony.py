"""Telephony audio columns: companded bytes and ADPCM blocks in RIFF containers, and their PCM.

mu-law and A-law codes expand through tables of 256 samples. ADPCM blocks hold a start value, a step
index and 4-bit codes; a numpy step decodes the k-th code of all blocks at once. PCM is resampled by linear
interpolation and stored as 16-bit RIFF. The query stores both, the container and its PCM, and takes its figures from the bytes read back.

A container keeps its payload byte for byte, so a payload stored as mu-law codes comes back as it was.

Defined cases: null texts are empty payloads of one block of padding; null media give null results; bytes that
are no such container give null results; ADPCM bytes beyond whole blocks are ignored; a step index above 88 counts as 88."""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import common

BLOCK = 576
RATE, PCM_RATE = 8000, 16000
TAGS = {"pcm": 1, "alaw": 6, "mulaw": 7, "adpcm": 17}

# Fixed values of the IMA ADPCM format.
STEP_SIZES = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118,
    130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060,
    1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484,
    7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767,
], np.int32)
INDEX_MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8], np.int32)


def mulaw_table() -> np.ndarray:
    code = ~np.arange(256) & 0xFF
    size = (((code & 15) << 3) + 132 << (code >> 4 & 7)) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    code = np.arange(256) ^ 0x55
    chord, low = code >> 4 & 7, (code & 15) << 4
    size = np.where(chord == 0, low + 8, low + 264 << np.maximum(chord - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


MULAW, ALAW = mulaw_table(), alaw_table()
# What one code adds for each step index, and where it moves the index.
_CODE = np.arange(16)
_DELTA = (STEP_SIZES[:, None] >> 3) + np.where(_CODE & 4, STEP_SIZES[:, None], 0) + np.where(_CODE & 2, STEP_SIZES[:, None] >> 1, 0) + np.where(_CODE & 1, STEP_SIZES[:, None] >> 2, 0)
_DELTA = np.where(_CODE & 8, -_DELTA, _DELTA).astype(np.int32).ravel()
_NEXT = np.clip(np.arange(89)[:, None] + INDEX_MOVES[_CODE & 7], 0, 88).astype(np.int32).ravel() * 16


def decode_adpcm(blocks: np.ndarray) -> np.ndarray:
    """Samples (blocks, 1 + codes) of blocks of bytes (blocks, size): value, step index, unused, then codes,
    the low half of a byte first."""
    value = blocks[:, :2].copy().view("<i2")[:, 0].astype(np.int32)
    at = np.minimum(blocks[:, 2], 88).astype(np.int32) * 16
    codes = np.ascontiguousarray(blocks[:, 4:].T).astype(np.int32)
    out = np.empty((1 + 2 * len(codes), len(blocks)), np.int16)
    out[0] = value
    for k, pair in enumerate(codes):
        for half, code in ((1, pair & 15), (2, pair >> 4)):
            at += code
            value += _DELTA.take(at)
            np.clip(value, -32768, 32767, out=value)
            at = _NEXT.take(at)
            out[2 * k + half] = value
    return out.T


def container(payload: bytes, codec: str, rate: int = RATE) -> bytes:
    align = {"pcm": 2, "adpcm": BLOCK}.get(codec, 1)
    bits = {"pcm": 16, "adpcm": 4}.get(codec, 8)
    extra = struct.pack("<HH", 2, 2 * (BLOCK - 4) + 1) if codec == "adpcm" else struct.pack("<H", 0)
    per_s = rate * 2 if codec == "pcm" else rate * BLOCK // (2 * (BLOCK - 4) + 1) if codec == "adpcm" else rate
    fmt = struct.pack("<HHIIHH", TAGS[codec], 1, rate, per_s, align, bits) + extra
    body = b"WAVEfmt " + struct.pack("<I", len(fmt)) + fmt + b"data" + struct.pack("<I", len(payload)) + payload + b"\0" * (len(payload) % 2)
    return b"RIFF" + struct.pack("<I", len(body)) + body


def opened(media: bytes | None) -> tuple[str, int, bytes] | None:
    """Codec, rate and payload; None if these bytes are no container that container() could have made."""
    if not media or len(media) < 12 or media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        return None
    at, codec, rate = 12, None, 0
    while at + 8 <= len(media):
        kind, n = media[at : at + 4], struct.unpack("<I", media[at + 4 : at + 8])[0]
        if kind == b"fmt " and n >= 16:
            tag, _, rate = struct.unpack("<HHI", media[at + 8 : at + 16])
            codec = next((c for c, t in TAGS.items() if t == tag), None)
        elif kind == b"data":
            return (codec, rate, media[at + 8 : at + 8 + n]) if codec and at + 8 + n <= len(media) else None
        at += 8 + n + n % 2
    return None


def samples(codec: str, payload: bytes) -> np.ndarray:
    data = np.frombuffer(payload, np.uint8)
    if codec == "pcm":
        return data[: len(data) // 2 * 2].view("<i2")
    if codec == "adpcm":
        return decode_adpcm(data[: len(data) // BLOCK * BLOCK].reshape(-1, BLOCK)).ravel()
    return (MULAW if codec == "mulaw" else ALAW).take(data)


def resampled(x: np.ndarray, rate: int, to: int) -> np.ndarray:
    """Linear interpolation in whole numbers, rounding down; the last sample is held."""
    n = len(x) * to // rate
    if not n:
        return np.zeros(0, "<i2")
    if to == 2 * rate:
        wide = x.astype(np.int32)
        out = np.empty(2 * len(x), "<i2")
        out[::2] = x
        out[1::2] = (wide + np.append(wide[1:], wide[-1])) >> 1
        return out
    place = np.arange(n, dtype=np.int64) * rate
    i, part = place // to, place % to
    a = x[i].astype(np.int64)
    return (a + ((x[np.minimum(i + 1, len(x) - 1)] - a) * part) // to).astype("<i2")


def padded(text: bytes) -> bytes:
    return text + b"\xff" * (-len(text) % BLOCK or (0 if text else BLOCK))


def stored_media(docs: DataFrame, codec: str = "mulaw") -> DataFrame:
    """doc_id, n_bytes, media: each whole text as the payload of a container."""

    def run(it):
        for rows, buf, offs in common.batches(it):
            n = np.diff(offs)
            media = [container(padded(buf[a : a + k].tobytes()), codec) for a, k in zip(offs[:-1], n, strict=True)]
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(n), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])

    common.ship(docs.sparkSession)
    return common.keyed(docs).select("doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, media binary")


def to_pcm(media: DataFrame, rate: int = PCM_RATE) -> DataFrame:
    """media with a column pcm: 16-bit containers at the given rate."""

    def run(it):
        for rows, _, _ in common.batches(it, "media"):
            got = [opened(m) for m in rows.column("media").to_pylist()]
            pcm = [container(resampled(samples(g[0], g[2]), g[1], rate).tobytes(), "pcm", rate) if g else None for g in got]
            yield rows.append_column("pcm", pa.array(pcm, pa.binary()))

    common.ship(media.sparkSession)
    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, "doc_id long, n_bytes long, media binary, pcm binary")


FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def heard(media: DataFrame, rate: int = PCM_RATE) -> DataFrame:
    """Digests and features of stored media, from the bytes as they are read back, and the column pcm that to_pcm makes.
    The payload is heard three ways: by its own codec, by the other law and as ADPCM blocks."""

    def run(it):
        names = [c.split(" ")[0] for c in FEATURES.split(", ")] + ["pcm"]
        for rows, _, _ in common.batches(it, "media"):
            stored = rows.column("media").to_pylist()
            got = [opened(m) for m in stored]
            whole = [np.frombuffer(g[2], np.uint8)[: len(g[2]) // BLOCK * BLOCK].reshape(-1, BLOCK) if g else np.zeros((0, BLOCK), np.uint8) for g in got]
            spoken = decode_adpcm(np.concatenate(whole)) if whole else np.zeros((0, 1), np.int16)
            power = np.einsum("ij,ij->i", spoken, spoken, dtype=np.int64)
            ends = np.cumsum([len(x) for x in whole])
            out = []
            for m, g, blocks, end in zip(stored, got, whole, ends, strict=True):
                if g is None:
                    out.append((None,) * 7)
                    continue
                codec, own_rate, payload = g
                x = samples(codec, payload)
                codes = np.bincount(np.frombuffer(payload, np.uint8), minlength=256)
                loud = lambda t: (float((codes * t.astype(np.int64) ** 2).sum()) / max(len(payload), 1)) ** 0.5  # noqa: B023, E731
                adpcm = (float(power[end - len(blocks) : end].sum()) / max(len(blocks) * spoken.shape[1], 1)) ** 0.5
                feature = f"mulaw_rms={loud(MULAW):.2f} alaw_rms={loud(ALAW):.2f} adpcm_rms={adpcm:.2f} peak={int(np.abs(x.astype(np.int32)).max(initial=0))} crossings={int(((x[1:] < 0) != (x[:-1] < 0)).sum())}"
                pcm = container(resampled(x, own_rate, rate).tobytes(), "pcm", rate)
                out.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(m), hashlib.sha256(m).hexdigest(), feature, pcm))
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary())
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("n_bytes"), *(pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True))], names=names)

    common.ship(media.sparkSession)
    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, f"{FEATURES}, pcm binary")


def finished(found: DataFrame) -> DataFrame:
    """What heard() gives, with the figures of its PCM, from the bytes as they are read back, in place of the PCM."""

    def run(it):
        names = [c.split(" ")[0] for c in FEATURES.split(", ")]
        for rows, _, _ in common.batches(it, "pcm"):
            out = []
            for feature, m in zip(rows.column("feature").to_pylist(), rows.column("pcm").to_pylist(), strict=True):
                g = opened(m)
                out.append(g and f"{feature} pcm_rate={g[1]} pcm_samples={len(g[2]) // 2} pcm_crc32={zlib.crc32(g[2]):08x}")
            yield pa.RecordBatch.from_arrays([*(rows.column(c) for c in names[:-1]), pa.array(out, pa.string())], names=names)

    common.ship(found.sparkSession)
    return found.mapInArrow(run, FEATURES)


#: Media are heard in so many pieces at most: a piece's files go once its PCM is written, so the two are never both there whole.
PIECES = 8
#: zstd level of stored PCM: at sf0.1 it takes 1.19 times the table of documents (at level 3, written by pyarrow, 1.32).
PCM_LEVEL = 6


def stored_pcm(spark: SparkSession, media: DataFrame, rate: int = PCM_RATE) -> DataFrame:
    """What heard() gives of a written table of media, written as Parquet in the shared folder and read again. The files
    of media are deleted."""
    path = f"{common.work_dir(spark)}/pcm-{uuid.uuid4().hex}"
    files = sorted(media.inputFiles())
    for k in range(min(PIECES, len(files))):
        piece = files[k::PIECES]
        found = heard(spark.read.schema(media.schema).parquet(*piece), rate)
        found.write.mode("append").option("compression", "zstd").option("parquet.compression.codec.zstd.level", PCM_LEVEL).parquet(path)
        common.drop(spark, *piece)
    return spark.read.schema(f"{FEATURES}, pcm binary").parquet(path)


def measured(media: DataFrame, rate: int = PCM_RATE) -> DataFrame:
    """Digests and features of media. Both are stored and read back: media as they are given, then their PCM, which stays."""
    spark = media.sparkSession
    written, path = common.stored(media, "media")
    pcm = stored_pcm(spark, written, rate)
    common.drop(spark, path)
    return finished(pcm)


def op2(spark, sf_dir: str) -> DataFrame:
    return measured(stored_media(common.table(spark, sf_dir, "documents")))
