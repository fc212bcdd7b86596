"""Media columns: WAV bytes, short-time Fourier transforms, spectral-peak pairs.

A binary column of WAV files is read with the wave module; the spectrogram's
local maxima are the peaks; every peak is paired with the ``FAN_OUT`` next ones
within ``REACH`` frames, and a pair's (frequency, frequency, time gap) is one
32-bit landmark.  Landmarks are stored as two arrays of equal length, the
frame of the first peak and the code, in time order.

Defined cases.  Null bytes give status 'null', bytes that are no PCM WAV file
'unreadable', a file without samples 'empty', all with empty arrays; silence
and clips shorter than one frame are padded and give 'ok' with what peaks they
have.  Channels are averaged.  Equal peaks in a neighbourhood all count.  Any
further columns are ignored, whatever their names.  Repeated rows are fingerprinted each;
an empty table gives an empty result.
"""

from __future__ import annotations

import io
import wave
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FRAME, HOP = 256, 64
NEAR_FRAMES, NEAR_BINS = 3, 4
FAN_OUT, REACH = 5, 32
FLOOR = 0.02
RATE = 8000
SEGMENT = 64


def read_wav(data: bytes) -> tuple[int, np.ndarray]:
    """(rate, samples in [-1, 1], channels averaged); raises on what is not PCM WAV."""
    with wave.open(io.BytesIO(data)) as w:
        width, channels, rate = w.getsampwidth(), w.getnchannels(), w.getframerate()
        raw = w.readframes(w.getnframes())
    raw = raw[: len(raw) // (width * channels) * width * channels]
    if width == 1:
        x = (np.frombuffer(raw, dtype=np.uint8).astype(np.float32) - 128) / 128
    elif width == 2:
        x = np.frombuffer(raw, dtype="<i2").astype(np.float32) / 2**15
    elif width == 3:
        b = np.frombuffer(raw, dtype=np.uint8).reshape(-1, 3).astype(np.int32)
        x = ((b[:, 0] << 8 | b[:, 1] << 16 | b[:, 2] << 24) >> 8).astype(np.float32) / 2**23
    else:
        x = np.frombuffer(raw, dtype="<i4").astype(np.float32) / 2**31
    return rate, x.reshape(-1, channels).mean(axis=1)


def write_wav(x: np.ndarray, rate: int = RATE) -> bytes:
    """16-bit mono WAV file of samples in [-1, 1]."""
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1), w.setsampwidth(2), w.setframerate(rate)
        w.writeframes((np.clip(x, -1, 1) * 32767).astype("<i2").tobytes())
    return out.getvalue()


def spectrogram(x: np.ndarray, frame: int = FRAME, hop: int = HOP) -> np.ndarray:
    """(frames, bins) magnitudes under a Hann window; a short clip is padded to one frame."""
    if len(x) < frame:
        x = np.pad(x, (0, frame - len(x)))
    w = np.lib.stride_tricks.sliding_window_view(x, frame)[::hop]
    return np.abs(np.fft.rfft(w * _hann(frame), axis=1)).astype(np.float32)


@cache
def _hann(frame: int) -> np.ndarray:
    return np.hanning(frame).astype(np.float32)


def peaks(s: np.ndarray, floor: float = FLOOR) -> tuple[np.ndarray, np.ndarray]:
    """(frame, bin) of the local maxima above ``floor`` of the clip's greatest magnitude, in time order."""
    top = float(s.max(initial=0))
    if top <= 1e-6:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    m = _window_max(_window_max(s, NEAR_FRAMES).T, NEAR_BINS).T
    return np.nonzero((s >= m) & (s > floor * top))


def _window_max(s: np.ndarray, r: int) -> np.ndarray:
    """Greatest value within ``r`` rows; spans double until they cover the window."""
    n, width, have = len(s), 2 * r + 1, 1
    m = np.zeros((n + 2 * r, s.shape[1]), dtype=s.dtype)
    m[r : r + n] = s
    while 2 * have <= width:
        m = np.maximum(m[:-have], m[have:])
        have *= 2
    return np.maximum(m[:n], m[width - have : width - have + n])


def landmarks(t: np.ndarray, f: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(frame of the first peak, code) of the pairs, in time order."""
    times, codes = [], []
    for k in range(1, FAN_OUT + 1):
        if len(t) > k:
            gap = t[k:] - t[:-k]
            ok = gap <= REACH
            times.append(t[:-k][ok])
            codes.append((f[:-k][ok] << 18) | (f[k:][ok] << 6) | gap[ok])
    if not times:
        return np.zeros(0, dtype=np.int32), np.zeros(0, dtype=np.int64)
    times, codes = np.concatenate(times), np.concatenate(codes)
    order = np.lexsort((codes, times))
    return times[order].astype(np.int32), codes[order].astype(np.int64)


def _one(data: bytes | None) -> tuple[str, int | None, int | None, np.ndarray, np.ndarray]:
    none = np.zeros(0, dtype=np.int32), np.zeros(0, dtype=np.int64)
    if data is None:
        return "null", None, None, *none
    try:
        rate, x = read_wav(data)
    except (wave.Error, EOFError, ValueError, RuntimeError, ZeroDivisionError):
        return "unreadable", None, None, *none
    if not len(x):
        return "empty", rate, 0, *none
    return "ok", rate, len(x), *landmarks(*peaks(spectrogram(x)))


def fingerprint(media: DataFrame, key: str = "vec_id", column: str = "wav") -> DataFrame:
    """``key``, status, sample_rate, n_samples, landmark_time, landmark_code; a map over whole files."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [_one(v.as_py()) for v in batch.column(1)]
            ends = np.concatenate(([0], np.cumsum([len(g[3]) for g in got]))).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([g[0] for g in got], pa.string()),
                    pa.array([g[1] for g in got], pa.int32()),
                    pa.array([g[2] for g in got], pa.int64()),
                    pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, dtype=np.int32), *(g[3] for g in got)]))),
                    pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, dtype=np.int64), *(g[4] for g in got)]))),
                ],
                names=[key, "status", "sample_rate", "n_samples", "landmark_time", "landmark_code"],
            )

    return media.select(F.col(key), F.col(column)).mapInArrow(work, f"`{key}` {media.schema[key].dataType.simpleString()}, status string, sample_rate int, n_samples long, landmark_time array<int>, landmark_code array<long>")


def render(vector: np.ndarray) -> np.ndarray:
    """Samples of a vector heard as one gliding tone: each coefficient sets the pitch of one segment."""
    freq = np.clip(1500 + 4000 * vector, 200, 3800)
    return (0.8 * np.sin(2 * np.pi * np.cumsum(np.repeat(freq, SEGMENT)) / RATE)).astype(np.float32)


def media_from_vectors(embeddings: DataFrame) -> DataFrame:
    """vec_id, wav: every embedding as a WAV file, the media column of the given tables.  A null vector has null media, an empty one a file without samples."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [write_wav(render(np.nan_to_num(np.array(v.as_py(), dtype=np.float64)))) if v.is_valid else None for v in batch.column("embedding")]
            yield pa.RecordBatch.from_arrays([batch.column("vec_id"), pa.array(out, pa.binary())], names=["vec_id", "wav"])

    return embeddings.select("vec_id", "embedding").mapInArrow(work, f"vec_id {embeddings.schema['vec_id'].dataType.simpleString()}, wav binary")
