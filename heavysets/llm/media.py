"""Media columns: WAV files as binary columns, short-time Fourier transforms and spectral-peak fingerprints.

Samples are stored as 8-bit mono WAV in a binary column of a written table and read back by the wave module. A
fingerprint pairs spectral peaks: the strongest bin of each stretch of frames is a peak, each peak is paired with
the few that follow it, and a pair is one 64-bit integer that holds the time of its first peak, both bins and
the time between them. The array of a file is ordered by time.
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
from pyspark.sql import functions as F

from .common import bounded_batches, slices, written

UNIT = 192
RATE = 8000
FRAME = 256
HOP = 96
STRETCH = 2  # frames that share a peak
FAN = 2  # peaks that each peak is paired with
_WINDOW = np.hanning(FRAME + 1)[:-1]
BLOCK = 1 << 12  # frames transformed at once


def to_wav(samples: bytes, rate: int = RATE) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(rate)
        w.writeframes(samples)
    return out.getvalue()


def from_wav(stored: bytes) -> bytes:
    with wave.open(io.BytesIO(stored), "rb") as r:
        if (r.getnchannels(), r.getsampwidth()) != (1, 1):
            raise ValueError("8-bit mono samples are asked for")
        return r.readframes(r.getnframes())


def spectra(samples: np.ndarray) -> Iterator[np.ndarray]:
    """Magnitudes of windowed frames less their mean, in blocks of frames; the last frame is padded with the mid value, so every sample is in one."""
    short = FRAME - len(samples) if len(samples) < FRAME else -(len(samples) - FRAME) % HOP
    if short:
        samples = np.concatenate((samples, np.full(short, 128, dtype=np.uint8)))
    frames = np.lib.stride_tricks.sliding_window_view(samples, FRAME)[::HOP]
    for at in range(0, len(frames), BLOCK):
        part = frames[at : at + BLOCK].astype(np.float64)
        yield np.abs(np.fft.rfft((part - part.mean(axis=1, keepdims=True)) * _WINDOW, axis=1))


def peaks(samples: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Frame and bin of each stretch's strongest bin; the constant part is left out, ties go to the earliest and lowest."""
    frame, bin_ = [], []
    for b, block in enumerate(spectra(samples)):
        size = np.round(block[:, 1:], 3)
        short = -len(size) % STRETCH
        whole = np.concatenate((size, np.full((short, size.shape[1]), -1.0))) if short else size
        flat = whole.reshape(-1, STRETCH * size.shape[1]).argmax(axis=1)
        frame.append(b * BLOCK + np.arange(len(flat)) * STRETCH + flat // size.shape[1])
        bin_.append(flat % size.shape[1] + 1)
    return np.concatenate(frame), np.concatenate(bin_)


def fingerprint(samples: np.ndarray) -> np.ndarray:
    """Time-coded pairs: frame << 32 | first bin << 20 | second bin << 8 | frames between; a lone peak stands for itself."""
    frame, bin_ = peaks(samples)
    n = len(frame)
    if n == 1:
        return frame << 32 | bin_ << 20
    first = np.repeat(np.arange(n), FAN)
    second = first + np.tile(np.arange(1, FAN + 1), n)
    ok = second < n
    first, second = first[ok], second[ok]
    return frame[first] << 32 | bin_[first] << 20 | bin_[second] << 8 | (frame[second] - frame[first])


def store(docs: DataFrame) -> DataFrame:
    """A written table of doc_id, n_bytes and media: the text's UTF-8 bytes, padded with blanks to a positive multiple of 192."""
    bounded_batches(docs.sparkSession)
    rows = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("payload"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch["payload"]
            for start, n in slices(column):
                sizes, media = [], []
                for payload in column.slice(start, n).to_pylist():
                    sizes.append(len(payload))
                    media.append(to_wav(payload.ljust(max(1, -(-len(payload) // UNIT)) * UNIT)))
                yield pa.RecordBatch.from_arrays([batch["doc_id"].slice(start, n), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return written(rows.mapInArrow(run, f"doc_id {kind}, n_bytes long, media binary"))


FIELDS = pa.schema([("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("fingerprint", pa.list_(pa.int64()))])


def features(media: DataFrame) -> DataFrame:
    """Reads the stored files back and describes each: digests, sizes and its fingerprint array."""
    bounded_batches(media.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in FIELDS]
            for stored in batch["media"].to_pylist():
                payload = from_wav(stored)
                row = (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), fingerprint(np.frombuffer(payload, dtype=np.uint8)))
                for to, x in zip(out, row, strict=True):
                    to.append(x)
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["n_bytes"], *(pa.array(x, f.type) for x, f in zip(out, FIELDS, strict=True))], names=["doc_id", "n_bytes", *FIELDS.names])

    kind = media.schema["doc_id"].dataType.simpleString()
    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, fingerprint array<long>")


def text_media(docs: DataFrame) -> DataFrame:
    """Stores every text as WAV, reads it back and returns its digests and fingerprint.

    A null or empty text is 192 blanks with n_bytes 0. Equal texts get equal values; repeated rows stay. An empty
    table gives an empty result.
    """
    return features(store(docs))
