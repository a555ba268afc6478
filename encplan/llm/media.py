"""Telephony audio columns (operator 3): mu-law and A-law by lookup table, IMA ADPCM across blocks, resampling, PCM storage.

Bytes are carried losslessly as 8-bit mu-law samples of a WAVE file (format tag 7, one channel, 8 kHz).  The decoders work on
whole arrays: a 256-entry table for the two laws; for ADPCM all blocks of a file advance together, one nibble a step, so the
loop runs over samples of a block and never over blocks.

Definitions: null text is empty; the payload is padded with zero bytes up to a positive multiple of 64; equal texts give
equal values; repeated rows give repeated rows, null ids stay null; other columns are ignored, whatever their names; empty input gives an
empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import arrow_rows, pick, slices, stage, text_bytes

MULAW, ALAW, PCM = 7, 6, 1  # fixed values: WAVE format tags
RATE = 8000


def mulaw_table() -> np.ndarray:
    """16-bit value of each mu-law byte (G.711): inverted bits, sign, 3-bit exponent, 4-bit mantissa, bias 132."""
    code = ~np.arange(256, dtype=np.int32) & 0xFF
    size = (((code & 0x0F) << 3) + 132 << ((code >> 4) & 7)) - 132
    return np.where(code & 0x80, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    """16-bit value of each A-law byte (G.711): even bits inverted, sign, 3-bit exponent, 4-bit mantissa."""
    code = np.arange(256, dtype=np.int32) ^ 0x55
    exponent, mantissa = (code >> 4) & 7, code & 0x0F
    size = np.where(exponent == 0, (mantissa << 4) + 8, ((mantissa << 4) + 264) << np.maximum(exponent - 1, 0))
    return np.where(code & 0x80, size, -size).astype(np.int16)


MULAW_PCM, ALAW_PCM = mulaw_table(), alaw_table()


def ima_steps() -> np.ndarray:
    """The 89 step sizes of IMA ADPCM."""
    return np.array(
        [7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767],
        dtype=np.int32,
    )


_STEPS = ima_steps()
_MOVE = np.array([-1, -1, -1, -1, 2, 4, 6, 8] * 2, dtype=np.int32)  # fixed values: index change of each nibble


def adpcm_tables() -> tuple[np.ndarray, np.ndarray]:
    """(difference, next step index) for each of 89 step indices and 16 nibbles, flattened as index * 16 + nibble."""
    nibble = np.arange(16, dtype=np.int32)
    step = _STEPS[:, None]
    size = (step >> 3) + np.where(nibble & 4, step, 0) + np.where(nibble & 2, step >> 1, 0) + np.where(nibble & 1, step >> 2, 0)
    move = np.clip(np.arange(89, dtype=np.int32)[:, None] + _MOVE, 0, 88)
    return np.where(nibble & 8, -size, size).astype(np.int32).ravel(), (move * 16).astype(np.int32).ravel()


_DELTA, _NEXT = adpcm_tables()


def adpcm_decode(data: bytes, block: int = 64) -> np.ndarray:
    """PCM of mono IMA ADPCM: (blocks, 1 + 2*(block-4)) int16. All blocks advance together."""
    raw = np.frombuffer(data, dtype=np.uint8).reshape(-1, block)
    value = raw[:, :2].copy().view("<i2").astype(np.int32).ravel()
    state = np.minimum(raw[:, 2], 88).astype(np.int32) * 16
    body = np.ascontiguousarray(raw[:, 4:].T)
    out = np.empty((1 + 2 * (block - 4), len(raw)), dtype=np.int16)
    out[0] = value
    at = 1
    for column in body:
        for nibble in (column & 15, column >> 4):
            key = state + nibble
            value += _DELTA[key]
            np.clip(value, -32768, 32767, out=value)
            out[at] = value
            state = _NEXT[key]
            at += 1
    return out.T


def adpcm_encode(pcm: np.ndarray, block: int = 64) -> bytes:
    """IMA ADPCM blocks of int16 samples (padded with the last sample), all blocks together; used to make test data."""
    per = 1 + 2 * (block - 4)
    n = -(-max(len(pcm), 1) // per)
    padded = np.concatenate([pcm, np.full(n * per - len(pcm), pcm[-1] if len(pcm) else 0, dtype=np.int16)]).reshape(n, per).astype(np.int32)
    out = np.zeros((n, block), dtype=np.uint8)
    out[:, :2] = padded[:, :1].astype("<i2").view(np.uint8)
    value, index = padded[:, 0].copy(), np.zeros(n, dtype=np.int32)
    for t in range(1, per):
        gap, step = padded[:, t] - value, _STEPS[index]
        nibble, left = np.where(gap < 0, 8, 0), np.abs(gap)
        for bit, part in ((4, step), (2, step >> 1), (1, step >> 2)):
            take = left >= part
            nibble = nibble | np.where(take, bit, 0)
            left = np.where(take, left - part, left)
        key = index * 16 + nibble
        value = np.clip(value + _DELTA[key], -32768, 32767)
        index = _NEXT[key] // 16
        out[:, 4 + (t - 1) // 2] |= (nibble << (4 * ((t - 1) & 1))).astype(np.uint8)
    return out.tobytes()


def resample(pcm: np.ndarray, up: int = 2, down: int = 1) -> np.ndarray:
    """up/down times the rate, in integers (floor), so that every machine agrees: the mean of ``down`` samples where ``up`` is 1 (the last
    sample fills the last group), linear interpolation otherwise."""
    if up == 1:
        padded = np.concatenate([pcm, np.repeat(pcm[-1:], -len(pcm) % down)]).astype(np.int32)
        return (padded.reshape(-1, down).sum(axis=1) // down).astype(np.int16)
    n = len(pcm) * up // down
    at = np.arange(n, dtype=np.int64) * down
    left, part = at // up, at % up
    a = pcm[left].astype(np.int64)
    b = pcm[np.minimum(left + 1, len(pcm) - 1)].astype(np.int64)
    return ((a * (up - part) + b * part) // up).astype(np.int16)


def resampled_bytes(samples: bytes, tag: int, up: int, down: int, piece: int = 1 << 20) -> bytes:
    """16-bit PCM of a file's samples at up/down times the rate; long files in pieces, with the next sample to interpolate to."""
    width = 2 if tag == PCM else 1
    step = max(piece // (up * down), 1) * up * down
    out = []
    for at in range(0, len(samples) // width, step):
        extra = 0 if up == 1 else 1
        part = expand(samples[at * width : (at + step + extra) * width], tag)
        out.append(resample(part, up, down)[: -(-min(step, len(part)) * up // down) if up == 1 else min(step, len(part)) * up // down].astype("<i2").tobytes())
    return b"".join(out)


def wave_file(samples: bytes, tag: int, rate: int = RATE, bits: int = 8) -> bytes:
    """A RIFF/WAVE file of one channel; 'fact' is written for compressed tags, odd data gets its pad byte."""
    width = bits // 8
    fmt = struct.pack("<HHIIHH", tag, 1, rate, rate * width, width, bits) + (b"" if tag == PCM else b"\0\0")
    chunks = b"fmt " + struct.pack("<I", len(fmt)) + fmt
    if tag != PCM:
        chunks += b"fact" + struct.pack("<II", 4, len(samples) // width)
    chunks += b"data" + struct.pack("<I", len(samples)) + samples + b"\0" * (len(samples) & 1)
    return b"RIFF" + struct.pack("<I", 4 + len(chunks)) + b"WAVE" + chunks


def read_wave(data: bytes) -> tuple[int, int, bytes]:
    """(format tag, rate, sample bytes)."""
    if data[:4] != b"RIFF" or data[8:12] != b"WAVE":
        raise ValueError("not a WAVE file")
    at, tag, rate = 12, None, 0
    while at + 8 <= len(data):
        name, size = data[at : at + 4], struct.unpack_from("<I", data, at + 4)[0]
        if name == b"fmt ":
            tag, _, rate = struct.unpack_from("<HHI", data, at + 8)
        if name == b"data":
            return tag, rate, data[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


def expand(samples: bytes, tag: int) -> np.ndarray:
    """16-bit PCM of mu-law, A-law or PCM sample bytes."""
    if tag == PCM:
        return np.frombuffer(samples, dtype="<i2")
    return (MULAW_PCM if tag == MULAW else ALAW_PCM)[np.frombuffer(samples, dtype=np.uint8)]


def measure(files: list[bytes], piece: int = 1 << 20) -> list[str]:
    """Integer features of each file's samples (a positive multiple of 64 bytes): level under both laws and of the ADPCM reading, peak, zero crossings.

    Many files, or pieces of a long one, are worked on as one array; sums of pieces are added up, and a crossing between two pieces counts.
    """
    mu, a_law, adpcm, peak, crossings = ([0] * len(files) for _ in range(5))
    last: dict[int, bool] = {}

    def work(some):
        joined = b"".join([s for _, s in some])
        raw = np.frombuffer(joined, dtype=np.uint8)
        size = np.array([len(s) for _, s in some])
        at = np.cumsum(size) - size
        x = MULAW_PCM[raw]
        loud = np.abs(x.astype(np.int32))
        turns = np.zeros(len(x), dtype=np.int64)
        turns[1:] = (x[1:] < 0) != (x[:-1] < 0)
        turns[at] = 0
        ad = np.abs(adpcm_decode(joined).astype(np.int32)).sum(axis=1, dtype=np.int64)
        columns = (np.add.reduceat(loud, at, dtype=np.int64), np.add.reduceat(np.abs(ALAW_PCM[raw].astype(np.int32)), at, dtype=np.int64), np.add.reduceat(ad, at // 64), np.maximum.reduceat(loud, at), np.add.reduceat(turns, at), x[at] < 0, x[at + size - 1] < 0)
        for (i, _), m, a, d, p, c, begins, ends in zip(some, *(v.tolist() for v in columns), strict=True):
            mu[i], a_law[i], adpcm[i], peak[i] = mu[i] + m, a_law[i] + a, adpcm[i] + d, max(peak[i], p)
            crossings[i] += c + (i in last and last[i] != begins)
            last[i] = ends

    some, held = [], 0
    for i, samples in enumerate(files):
        for at in range(0, len(samples), piece):
            some.append((i, samples[at : at + piece]))
            held += len(some[-1][1])
            if held >= piece:
                work(some)
                some, held = [], 0
    if some:
        work(some)
    return [f"mulaw_level={m // n};alaw_level={a // n};adpcm_level={d // (n // 64 * 121)};peak={p};crossings={c};seconds={n // RATE}" for n, m, a, d, p, c in zip(map(len, files), mu, a_law, adpcm, peak, crossings, strict=True)]


_STORED = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])
_COLUMNS = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]
_SEEN = pa.schema([*_COLUMNS, ("wave", pa.binary())])
_DONE = pa.schema([*_COLUMNS, ("wave_bytes", pa.int64()), ("wave_sha256", pa.string())])
_PCM = pa.schema([("doc_id", pa.int64()), ("rate", pa.int64()), ("wave", pa.binary())])


def _pack(it):
    put = arrow_rows(_STORED)
    for batch in slices(it):
        for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
            raw = text_bytes(text)
            media = wave_file(raw + bytes(-len(raw) % 64 if raw else 64), MULAW)
            yield from put((doc_id, len(raw), media), len(media))
    yield from put(None)


def _wave(stored: bytes, up: int, down: int) -> tuple[int, bytes]:
    tag, rate, samples = read_wave(stored)
    return rate * up // down, wave_file(resampled_bytes(samples, tag, up, down), PCM, rate * up // down, 16)


def _look(up: int, down: int):
    def run(it):
        put = arrow_rows(_SEEN)
        for batch in slices(it):
            stored = [m.as_py() for m in batch.column("media")]
            payloads = [read_wave(m)[2] for m in stored]
            for doc_id, n, media, payload, feature in zip(batch.column("doc_id").to_pylist(), batch.column("n_bytes").to_pylist(), stored, payloads, measure(payloads), strict=True):
                _, wave = _wave(media, up, down)
                yield from put((doc_id, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), feature, wave), len(wave) + 400)
        yield from put(None)

    return run


def _listen(it, piece: int = 1 << 20):
    """Adds the level of the stored PCM to the features."""
    put = arrow_rows(_DONE)
    for batch in slices(it):
        columns = [batch.column(n).to_pylist() for n, _ in _COLUMNS]
        for *row, wave in zip(*columns, batch.column("wave"), strict=True):
            stored = wave.as_py()
            tag, rate, samples = read_wave(stored)
            total = sum(int(np.abs(expand(samples[at : at + piece], tag).astype(np.int32)).sum(dtype=np.int64)) for at in range(0, len(samples), piece))
            row[-1] += f";pcm_rate={rate};pcm_level={total // (len(samples) // 2)}"
            yield from put((*row, len(stored), hashlib.sha256(stored).hexdigest()), 500)
    yield from put(None)


def _to_pcm(up: int, down: int):
    def run(it):
        put = arrow_rows(_PCM)
        for batch in slices(it, 256):
            for doc_id, media in zip(batch.column("doc_id").to_pylist(), batch.column("media"), strict=True):
                rate, wave = _wave(media.as_py(), up, down)
                yield from put((doc_id, rate, wave), len(wave))
        yield from put(None)

    return run


def _ddl(schema: pa.Schema):
    from pyspark.sql.pandas.types import from_arrow_schema

    return from_arrow_schema(schema)


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): a mu-law WAVE file for each text."""
    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(_pack, _ddl(_STORED))


def resampled_pcm(media: DataFrame, up: int = 2, down: int = 1) -> DataFrame:
    """(doc_id, rate, wave): each stored file as 16-bit PCM at up/down times its rate."""
    return media.select("doc_id", "media").mapInArrow(_to_pcm(up, down), _ddl(_PCM))


def digest(docs: DataFrame, up: int = 1, down: int = 2, **columns: str) -> DataFrame:
    """Store every text, read the stored files back, describe them, store them again as resampled PCM, and read that back too."""
    seen = stage(store(docs, **columns), "media", level=9).select("doc_id", "n_bytes", "media").mapInArrow(_look(up, down), _ddl(_SEEN))
    return stage(seen, "pcm", level=9).mapInArrow(_listen, _ddl(_DONE))
