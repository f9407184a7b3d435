"""Media columns: 8-bit WAV storage, short-time Fourier transforms, spectral-peak pair fingerprints."""

from __future__ import annotations

import hashlib
import io
import wave
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FRAME = 256  # samples of a transform
HOP = 192  # samples between transforms, also the unit payloads are padded to
RATE = 8000
FAN = 3  # later peaks a peak is paired with
REACH = 15  # frames between the peaks of a pair at most
STRIPE = 4096  # frames transformed at once: bounds memory for very long payloads

SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_frames long, hashes array<long>"


def pad_payload(data: bytes, unit: int = HOP) -> bytes:
    """Append spaces up to a positive multiple of ``unit``."""
    return data + b" " * (max(unit, -(-len(data) // unit) * unit) - len(data))


def write_wav(payload: bytes, rate: int = RATE) -> bytes:
    """One channel of unsigned 8-bit samples: each byte of the payload is one sample."""
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(rate)
        w.writeframes(payload)
    return out.getvalue()


def read_wav(media: bytes) -> bytes:
    with wave.open(io.BytesIO(media), "rb") as w:
        if (w.getnchannels(), w.getsampwidth()) != (1, 1):
            raise ValueError("one channel of 8-bit samples is needed")
        return w.readframes(w.getnframes())


_WINDOW = np.hanning(FRAME).astype(np.float32)


def spectral_peaks(payload: bytes) -> np.ndarray:
    """The strongest frequency bin (from 1 on) of every frame, low half and high half apart: (frames, 2)."""
    x = np.frombuffer(payload, dtype=np.uint8)
    frames = max(1, len(x) // HOP)
    need = (frames - 1) * HOP + FRAME
    x = np.concatenate([x, np.full(max(0, need - len(x)), 32, np.uint8)]) if need > len(x) else x
    out = np.empty((frames, 2), np.int64)
    half = FRAME // 4
    for at in range(0, frames, STRIPE):
        n = min(STRIPE, frames - at)
        view = np.lib.stride_tricks.sliding_window_view(x[at * HOP : (at + n - 1) * HOP + FRAME], FRAME)[::HOP]
        y = view.astype(np.float32)
        y = (y - y.mean(axis=1, keepdims=True)) * _WINDOW
        power = np.abs(np.fft.rfft(y, axis=1))
        out[at : at + n, 0] = power[:, 1:half].argmax(axis=1) + 1
        out[at : at + n, 1] = power[:, half : FRAME // 2].argmax(axis=1) + half
    return out


def peak_pairs(peaks: np.ndarray, fan: int = FAN, reach: int = REACH) -> np.ndarray:
    """Time-coded hashes: frame << 32 | first bin << 20 | second bin << 8 | frames between.

    Peaks run in order of (frame, band); each is paired with the next ``fan``
    peaks that start at most ``reach`` frames later.
    """
    t = np.repeat(np.arange(len(peaks), dtype=np.int64), 2)
    f = peaks.reshape(-1)
    found = []
    for k in range(1, fan + 1):
        gap = t[k:] - t[:-k]
        near = gap <= reach
        found.append(((t[:-k] << 32) | (f[:-k] << 20) | (f[k:] << 8) | gap)[near])
    return np.sort(np.concatenate(found)) if found else np.empty(0, np.int64)


def describe(text: str) -> tuple:
    """Store, read back and fingerprint one text; all values follow from the text alone."""
    data = text.encode("utf-8")
    media = write_wav(pad_payload(data))
    payload = read_wav(media)
    hashes = peak_pairs(spectral_peaks(payload))
    return (
        len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]),
        len(media), hashlib.sha256(media).hexdigest(),
        f"stft{FRAME}/{HOP}:{len(hashes)}:{hashlib.sha256(hashes.astype('<i8').tobytes()).hexdigest()}",
        len(payload) // HOP, hashes,
    )


def media_features(docs: DataFrame) -> DataFrame:
    """Media form and fingerprint of every row's whole text.

    Null text counts as empty and is stored as one unit of spaces. Equal texts
    get equal values; repeated rows give repeated results; a null id stays
    null; an empty table gives an empty result. Other columns are ignored.
    ``hashes`` holds the fingerprint, ``feature`` its parameters, length and digest.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.list_(pa.int64())]
        names = [c.split(" ")[0] for c in SCHEMA.split(", ")]
        for b in batches:
            columns = zip(*[describe(t) for t in b.column("text").to_pylist()]) if b.num_rows else [[]] * len(kinds)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), *[pa.array(list(c), k) for c, k in zip(columns, kinds)]], names=names)

    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, SCHEMA)
