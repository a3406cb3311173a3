"""Telephony media columns: 8-bit companded samples, block ADPCM, resampled PCM.

``store_media`` keeps byte payloads losslessly as mu-law samples in a WAV
container held in a binary column; ``resampled`` stores linear PCM at another rate
beside them; ``decode_media`` reads both back and computes
features; ``write_pcm`` is a sink of resampled PCM alone. Companding is undone by
256-entry tables; ADPCM blocks advance together, one NumPy step per sample for
all blocks of a batch.

Defined results: a null text is empty; an empty payload is 64 zero bytes;
payloads of any length are whole; equal texts give equal values; an empty table
gives no rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels

FRAME = 64
RATE = 8000
#: Of the PCM that is stored beside the samples: half the rate at 8 bits, for 16 kHz at 16 bits would take eight times as much.
PCM_RATE, PCM_BITS = 4000, 8
MULAW, ALAW, PCM = 7, 6, 1  # WAV format tags; fixed values
#: Step sizes and index moves of the IMA ADPCM format. Fixed values.
IMA_STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107,
    118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963,
    1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894,
    6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794,
    32767], np.int32)
IMA_MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8] * 2, np.int32)


def mulaw_table() -> np.ndarray:
    """16-bit PCM of each mu-law code."""
    code = ~np.arange(256, dtype=np.uint8)
    exponent, mantissa = (code >> 4 & 7).astype(np.int32), (code & 15).astype(np.int32)
    size = (((mantissa << 3) + 132) << exponent) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    """16-bit PCM of each A-law code."""
    code = np.arange(256, dtype=np.uint8) ^ 0x55
    exponent, mantissa = (code >> 4 & 7).astype(np.int32), (code & 15).astype(np.int32)
    size = np.where(exponent == 0, (mantissa << 4) + 8, ((mantissa << 4) + 264) << np.maximum(exponent - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


def encode_companded(pcm: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Nearest code of each 16-bit sample; of codes with one value the least."""
    order = np.argsort(table, kind="stable")
    values = table[order].astype(np.int32)
    values, first = np.unique(values, return_index=True)
    x = pcm.astype(np.int32)
    hi = np.clip(np.searchsorted(values, x), 1, len(values) - 1)
    near = np.where(x - values[hi - 1] <= values[hi] - x, hi - 1, hi)
    return order[first[near]].astype(np.uint8)


def decode_ima(blocks: np.ndarray) -> np.ndarray:
    """PCM of mono IMA ADPCM blocks, a row each: 4 header bytes, then two samples a byte, low nibble first."""
    n, size = blocks.shape
    now = np.ascontiguousarray(blocks[:, :2]).view("<i2")[:, 0].astype(np.int32)
    index = np.minimum(blocks[:, 2].astype(np.int32), 88)
    out = np.empty((1 + 2 * (size - 4), n), np.int16)
    out[0] = now
    body = np.ascontiguousarray(blocks[:, 4:].T)
    for j in range(size - 4):
        for k, nibble in ((1, body[j] & 15), (2, body[j] >> 4)):
            step = IMA_STEPS[index]
            move = ((2 * (nibble & 7).astype(np.int32) + 1) * step) >> 3
            now = np.clip(np.where(nibble & 8, now - move, now + move), -32768, 32767)
            index = np.clip(index + IMA_MOVES[nibble], 0, 88)
            out[2 * j + k] = now
    return out.T


def encode_ima(pcm: np.ndarray, samples: int = 121) -> np.ndarray:
    """IMA ADPCM blocks of ``samples`` (odd) each; the last is padded with its final value. For tests and sinks."""
    n = max(1, -(-len(pcm) // samples))
    x = np.full(n * samples, pcm[-1] if len(pcm) else 0, np.int32)
    x[:len(pcm)] = pcm
    x = x.reshape(n, samples)
    out = np.zeros((n, 4 + (samples - 1) // 2), np.uint8)
    out[:, :2] = x[:, :1].astype("<i2").view(np.uint8)
    now, index = x[:, 0].copy(), np.zeros(n, np.int32)
    for j in range(1, samples):
        step, d = IMA_STEPS[index], x[:, j] - now
        nibble = np.minimum((np.abs(d) * 4) // step, 7)
        move = ((2 * nibble + 1) * step) >> 3
        now = np.clip(np.where(d < 0, now - move, now + move), -32768, 32767)
        index = np.clip(index + IMA_MOVES[nibble], 0, 88)
        code = (nibble | np.where(d < 0, 8, 0)).astype(np.uint8)
        out[:, 4 + (j - 1) // 2] |= code << (4 * ((j - 1) % 2))
    return out


def upsample2(pcm: np.ndarray) -> np.ndarray:
    """8 to 16 kHz: old samples at even places, a 4-tap cubic between them, edges held."""
    x = np.pad(pcm.astype(np.int32), (1, 2), mode="edge")
    mid = (9 * (x[1:-2] + x[2:-1]) - x[:-3] - x[3:] + 8) >> 4
    out = np.empty(2 * len(pcm), np.int16)
    out[::2], out[1::2] = pcm, np.clip(mid, -32768, 32767)
    return out


def downsample2(pcm: np.ndarray) -> np.ndarray:
    """8 to 4 kHz: means of neighbours; a last odd sample stays."""
    x = pcm.astype(np.int32)
    even = len(x) // 2 * 2
    return np.concatenate([(x[:even:2] + x[1:even:2]) >> 1, x[even:]]).astype(np.int16)


def to_bits(pcm: np.ndarray, bits: int) -> bytes:
    """Sample bytes of a WAV file: 16 bits signed, or the upper 8 unsigned."""
    return pcm.astype("<i2").tobytes() if bits == 16 else ((pcm.astype(np.int32) >> 8) + 128).astype(np.uint8).tobytes()


#: Rate and bits of stored PCM -> how it is made from 8 kHz.
RATES = {16000: upsample2, 8000: lambda pcm: pcm, 4000: downsample2}


def pcm_of(media: bytes, rate: int, bits: int) -> bytes:
    """A WAV file of linear PCM from one of companded samples."""
    tag, _, data = from_wav(media)
    return to_wav(to_bits(RATES[rate]((_A if tag == ALAW else _MU)[np.frombuffer(data, np.uint8)]), bits), PCM, rate, bits)


def to_wav(data: bytes, tag: int = MULAW, rate: int = RATE, bits: int = 8) -> bytes:
    width = bits // 8
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(data), b"WAVE", b"fmt ", 16, tag, 1, rate, rate * width,
                       width, bits, b"data", len(data))
    return head + data


def from_wav(media: bytes) -> tuple[int, int, bytes]:
    """(format tag, rate, sample bytes) of a WAV file, found chunk by chunk."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAV file")
    at, tag, rate = 12, None, None
    while at + 8 <= len(media):
        name, size = struct.unpack_from("<4sI", media, at)
        if name == b"fmt ":
            tag, _, rate = struct.unpack_from("<HHI", media, at + 8)
        elif name == b"data":
            return tag, rate, media[at + 8:at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


def _payload(text: bytes) -> bytes:
    return text + bytes(-len(text) % FRAME or (0 if text else FRAME))


def store_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and a WAV binary column of mu-law samples holding each padded UTF-8 text."""
    def encode(batches):
        for batch in batches:
            for part in kernels.pieces(batch, "text", 8 << 20):
                raw, offs = kernels.buffers(part.column("text"))
                whole = raw.tobytes()
                media = [to_wav(_payload(whole[a:b])) for a, b in zip(offs[:-1], offs[1:], strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array(np.diff(offs), pa.int64()), pa.array(media, pa.binary())],
                    ["doc_id", "n_bytes", "media"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        encode, "doc_id long, n_bytes long, media binary")


_MU, _A = mulaw_table(), alaw_table()


def _features(payloads: list[bytes]) -> list[str]:
    """Level, peak and zero crossings by mu-law; level by A-law; level and checksum by ADPCM."""
    raw = np.frombuffer(b"".join(payloads), np.uint8)
    ends = np.cumsum([len(p) for p in payloads])
    begin = np.concatenate([[0], ends[:-1]])
    mu, a = _MU[raw], _A[raw]
    size = np.diff(np.concatenate([[0], ends]))
    mu_abs = np.abs(mu.astype(np.int32))
    level = np.add.reduceat(mu_abs, begin, dtype=np.int64) // size
    peak = np.maximum.reduceat(mu_abs, begin)
    turn = np.zeros(len(raw), np.int32)
    turn[1:] = (mu[1:] < 0) != (mu[:-1] < 0)
    turn[begin] = 0
    turns = np.add.reduceat(turn, begin, dtype=np.int64)
    a_level = np.add.reduceat(np.abs(a.astype(np.int32)), begin, dtype=np.int64) // size
    pcm = decode_ima(raw.reshape(-1, FRAME))
    block = np.concatenate([[0], (ends // FRAME)[:-1]])
    ima = np.add.reduceat(np.abs(pcm.astype(np.int32)).sum(1, dtype=np.int64), block) // (pcm.shape[1] * (size // FRAME))
    out = []
    for i in range(len(payloads)):
        blocks = zlib.crc32(np.ascontiguousarray(pcm[block[i]:ends[i] // FRAME]).tobytes())
        out.append(f"mu={level[i]},{peak[i]},{turns[i]};a={a_level[i]};ima={ima[i]},{blocks:08x}")
    return out


def resampled(media: DataFrame, rate: int = PCM_RATE, bits: int = PCM_BITS) -> DataFrame:
    """``media`` (doc_id, n_bytes, media) and a column ``pcm``: a WAV file of linear PCM at another rate."""
    def run(batches):
        for batch in batches:
            for part in _by_size(batch, 4 << 20):
                pcm = [pcm_of(f, rate, bits) for f in part.column("media").to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(pcm, pa.binary())], [*part.schema.names, "pcm"])

    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, "doc_id long, n_bytes long, media binary, pcm binary")


def decode_media(media: DataFrame) -> DataFrame:
    """Read stored WAV columns (doc_id, n_bytes, media, pcm) back: digests of the samples and of the file, and features."""
    def decode(batches):
        for batch in batches:
            for part in _by_size(batch, 4 << 20):
                files = part.column("media").to_pylist()
                payloads = [from_wav(f)[2] for f in files]
                pcm = [zlib.crc32(from_wav(f)[2]) for f in part.column("pcm").to_pylist()]
                cols = [
                    part.column("doc_id"), part.column("n_bytes"), pa.array([len(p) for p in payloads], pa.int64()),
                    pa.array([hashlib.sha256(p).hexdigest() for p in payloads]),
                    pa.array([zlib.crc32(p[-FRAME:]) for p in payloads], pa.int64()),
                    pa.array([len(f) for f in files], pa.int64()),
                    pa.array([hashlib.sha256(f).hexdigest() for f in files]), pa.array([f"{x};pcm={c:08x}" for x, c in zip(_features(payloads), pcm, strict=True)])]
                yield pa.RecordBatch.from_arrays(cols, DECODED)

    return media.select("doc_id", "n_bytes", "media", "pcm").mapInArrow(
        decode, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, "
                "media_bytes long, media_sha256 string, feature string")


DECODED = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]


def _by_size(batch: pa.RecordBatch, most: int):
    sizes = np.cumsum(np.asarray(pa.compute.fill_null(pa.compute.binary_length(batch.column("media")), 0)))
    at = 0
    while at < batch.num_rows:
        base = sizes[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(sizes, base + most, "right")))
        yield batch.slice(at, to - at)
        at = to


def write_pcm(media: DataFrame, path: str, rate: int = 16000, bits: int = 16) -> None:
    """Sink: linear PCM of each stored companded file, as WAV in a Parquet binary column at ``path``. Null files stay null."""
    def resample(batches):
        for batch in batches:
            for part in _by_size(batch, 4 << 20):
                out = [None if f is None else pcm_of(f, rate, bits) for f in part.column("media").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(out, pa.binary())], ["doc_id", "pcm"])

    media.select("doc_id", "media").mapInArrow(resample, "doc_id long, pcm binary").write.parquet(path)
