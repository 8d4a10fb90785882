"""Media columns: payloads stored as WAV, short-time Fourier transforms, spectral-peak pair fingerprints.

A payload is the text's UTF-8 bytes, filled up with zero bytes to a positive multiple of 64, and stored as 8-bit mono samples
by the wave module. Fingerprints come from the samples that are read back: each frame's strongest bin that exceeds its
neighbours in frequency and time is a peak, and each peak is paired with the next peaks within reach. A pair is coded as
first bin, second bin and distance in frames, beside the frame in which it begins.

Defined results: null and empty texts are 64 zero bytes, which have no peak and so no pairs; payloads of any length are
transformed in blocks of frames; equal texts give equal values; an empty table gives an empty result. Only the id and the
text are read.
"""

from __future__ import annotations

import io
import wave

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, stored

UNIT, RATE = 64, 8000
FRAME, HOP, BLOCK = 256, 128, 4096
FAN, REACH = 3, 63
WINDOW = np.hanning(FRAME).astype(np.float32)


def padded(text: bytes | None) -> bytes:
    raw = text or b""
    return raw + b"\0" * (-len(raw) % UNIT if raw else UNIT)


def to_wav(payload: bytes, rate: int = RATE) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(rate)
        w.writeframes(payload)
    return out.getvalue()


def from_wav(media: bytes) -> bytes:
    with wave.open(io.BytesIO(media), "rb") as w:
        return w.readframes(w.getnframes())


def spectrogram(samples: np.ndarray, first: int, last: int) -> np.ndarray:
    """Power of the frames first to last, one row a frame; the end of the samples is filled with silence."""
    piece = samples[first * HOP : (last - 1) * HOP + FRAME]
    piece = np.pad(piece, (0, (last - first - 1) * HOP + FRAME - len(piece)))
    frames = np.lib.stride_tricks.sliding_window_view(piece, FRAME)[::HOP]
    spectrum = np.fft.rfft(frames * WINDOW)
    return spectrum.real**2 + spectrum.imag**2


def peaks(samples: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(frame, bin) of at most one peak a frame."""
    count = max(1, -(-(len(samples) - FRAME) // HOP) + 1)
    times, bins = [], []
    for first in range(0, count, BLOCK):
        low, high = max(0, first - 1), min(count, first + BLOCK + 1)
        power = spectrogram(samples, low, high)
        inner = power[:, 1:-1]
        top = (inner > power[:, :-2]) & (inner > power[:, 2:])
        top[1:] &= inner[1:] >= inner[:-1]
        top[:-1] &= inner[:-1] >= inner[1:]
        own = slice(first - low, min(count, first + BLOCK) - low)
        strength = np.where(top, inner, 0.0)[own]
        best = strength.argmax(axis=1)
        found = np.flatnonzero(strength[np.arange(len(best)), best] > 1e-3)
        times.append(found + first)
        bins.append(best[found] + 1)
    return np.concatenate(times), np.concatenate(bins)


def fingerprints(payload: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(frame, pair code) arrays, by frame and then by distance."""
    samples = np.frombuffer(payload, dtype=np.uint8).astype(np.float32) - 128.0
    times, bins = peaks(samples)
    at, codes = [], []
    for k in range(1, FAN + 1):
        gap = times[k:] - times[:-k]
        near = gap <= REACH
        at.append(times[:-k][near])
        codes.append((bins[:-k][near] << 14 | bins[k:][near] << 6 | gap[near]))
    at, codes = np.concatenate(at), np.concatenate(codes)
    order = np.lexsort((codes, at))
    return at[order].astype(np.int32), codes[order].astype(np.int32)


def _bytes_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("raw"))


def store_media(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, media): each text as a WAV file in a binary column."""

    def batch(texts):
        return [[len(t or b"") for t in texts], [to_wav(padded(t)) for t in texts]]

    return arrow_map(_bytes_of(docs, id_col, text_col), batch, ["raw"], "n_bytes long, media binary", keep=["id"]).withColumnRenamed("id", id_col)


def read_media(stored_media: DataFrame, *, id_col: str = "doc_id", media_col: str = "media", keep: list[str] = ()) -> DataFrame:
    """(id, payload, frames, codes) and the ``keep`` columns: the bytes of WAV files and their time-coded fingerprints; null media give nulls."""

    def batch(files):
        payloads = [None if m is None else from_wav(m) for m in files]
        marks = [(None, None) if p is None else fingerprints(p) for p in payloads]
        return [payloads, [t for t, _ in marks], [c for _, c in marks]]

    source = stored_media.select(F.col(id_col).alias("id"), F.col(media_col).alias("media"), *[F.col(c) for c in keep if c != "media"])
    made = arrow_map(source, batch, ["media"], "payload binary, frames array<int>, codes array<int>", keep=["id", *keep])
    return made.withColumnRenamed("id", id_col)


def media_digests(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Stores every text as a WAV file in a table of the shared folder, reads it back, and gives lengths and digests of what is stored and
    read, beside the time-coded fingerprints (frames, codes)."""
    kept = stored(store_media(docs, id_col=id_col, text_col=text_col), name="media", compression="zstd")
    read = read_media(kept, id_col=id_col, keep=["n_bytes", "media"])
    payload, media = F.col("payload"), F.col("media")
    marks = F.sha1(F.concat_ws(",", F.col("frames").cast("array<string>"), F.col("codes").cast("array<string>")))
    return read.select(
        id_col,
        "n_bytes",
        F.octet_length(payload).cast("long").alias("payload_bytes"),
        F.sha2(payload, 256).alias("payload_sha256"),
        F.crc32(F.substring(payload, -UNIT, UNIT)).alias("tail_crc32"),
        F.octet_length(media).cast("long").alias("media_bytes"),
        F.sha2(media, 256).alias("media_sha256"),
        F.concat_ws(":", F.size("codes").cast("string"), marks).alias("feature"),
        "frames",
        "codes",
    )
