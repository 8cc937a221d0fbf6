"""Texts as 8-bit WAV audio: stored, read back, and fingerprinted by pairs of spectral peaks.

Each payload becomes a mono 8-bit WAV file (one byte, one sample), is read
back by the wave module, and goes through a short-time Fourier transform.
In every frame the strongest bin of each band is a peak if it stands out of
its frame and over its neighbours in time; each peak is paired with the next
few. A pair's hash holds both bins and their distance in time, and is stored
beside the time of its first peak.
"""

from __future__ import annotations

import hashlib
import io
import wave
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

RATE, FRAME, HOP = 8000, 256, 128
#: The edges, in bins, of the bands searched for peaks.
BANDS = (1, 11, 31, 61, 129)
STRENGTH, NEAR, FAN, REACH = 4.0, 3, 3, 63
BLOCK = 2048

_WINDOW = np.hanning(FRAME).astype(np.float32)


def pad(raw: bytes) -> bytes:
    """Zero bytes up to a positive multiple of 64."""
    return raw.ljust(max(64, -(-len(raw) // 64) * 64), b"\0")


def store(payload: bytes) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(RATE)
        w.writeframes(payload)
    return out.getvalue()


def read_back(media: bytes) -> bytes:
    with wave.open(io.BytesIO(media), "rb") as w:
        return w.readframes(w.getnframes())


def peaks(samples: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(frame, bin) of all spectral peaks, by frame and bin. Blocks of frames bound the memory of long signals."""
    signal = np.zeros(max(FRAME, -(-max(0, len(samples) - FRAME) // HOP) * HOP + FRAME), np.float32)
    signal[: len(samples)] = samples
    signal[: len(samples)] -= 128
    frames = np.lib.stride_tricks.sliding_window_view(signal, FRAME)[::HOP]
    top, at, level = [], [], []
    for i in range(0, len(frames), BLOCK):
        spectrum = np.fft.rfft(frames[i : i + BLOCK] * _WINDOW, axis=1)
        power = (spectrum.real**2 + spectrum.imag**2).astype(np.float32)
        at.append(np.stack([power[:, a:b].argmax(1) + a for a, b in zip(BANDS, BANDS[1:])], 1))
        top.append(np.take_along_axis(power, at[-1], 1))
        level.append(power[:, 1:].mean(1))
    top, at, level = np.concatenate(top), np.concatenate(at), np.concatenate(level)
    around = top.copy()
    for d in range(1, NEAR + 1):
        around[d:] = np.maximum(around[d:], top[:-d])
        around[:-d] = np.maximum(around[:-d], top[d:])
    frame, band = np.nonzero((top >= around) & (top > STRENGTH * level[:, None]))
    return frame, at[frame, band]


def pairs(frame: np.ndarray, bin_: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Time-coded pair hashes: bins in 8 bits each and the distance in 6, by time."""
    times, codes = [], []
    for d in range(1, FAN + 1):
        gap = frame[d:] - frame[:-d]
        ok = gap <= REACH
        times.append(frame[:-d][ok])
        codes.append((bin_[:-d][ok] << 14 | bin_[d:][ok] << 6 | gap[ok]))
    time, code = np.concatenate(times), np.concatenate(codes)
    order = np.lexsort((code, time))
    return time[order].astype(np.int32), code[order].astype(np.int32)


def fingerprint(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_media: bool = False) -> DataFrame:
    """Per row: sizes and digests of payload and WAV file, number of peaks, fp_time and fp_code arrays.

    Null texts count as empty, an empty text is 64 zero samples without any
    peak; equal texts give equal rows; a null id stays null; other columns
    are not read. Memory follows the longest single text.
    """
    id_type = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {id_type}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, n_peaks long, fp_time array<int>, fp_code array<int>" + (", media binary" if keep_media else "")
    names = [id_col, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "n_peaks", "fp_time", "fp_code", "media"]

    def describe(raw: bytes) -> tuple:
        media = store(pad(raw))
        payload = read_back(media)
        frame, bin_ = peaks(np.frombuffer(payload, np.uint8))
        time, code = pairs(frame, bin_)
        row = (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), len(frame), time, code)
        return (*row, media) if keep_media else row

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.binary()]
        for batch in batches:
            for i in range(0, batch.num_rows, 500):
                part = batch.slice(i, 500)
                rows = [describe((v.as_py() or "").encode()) for v in part.column(1)]
                cols = [pa.array(c, k) for c, k in zip(zip(*rows), kinds)]
                yield pa.RecordBatch.from_arrays([part.column(0), *cols], names[: len(cols) + 1])

    return docs.select(id_col, text_col).mapInArrow(run, schema)
