"""Media columns: texts as 8-bit WAV, short-time Fourier transforms, and spectral-peak pair fingerprints.

A payload is the text's UTF-8 bytes, zeros appended up to a positive multiple of 64, one byte a sample. The WAV
column is written to the shared folder and read back with the wave module before anything is computed from it.
A fingerprint is a sorted array of 64-bit entries: frame number above, (frame distance, second bin, first bin) below.
It is stored as the steps from entry to entry, which repeat from frame to frame and so take little room.
Frames overlap, so that a passage keeps most of the lower parts wherever it starts; a text of one payload block has
several frames. Only the places of peaks count: texts of a few bytes whose spectra peak alike can still agree.
"""

from __future__ import annotations

import hashlib
import io
import wave
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, ship_package

RATE = 8000
FRAME, HOP = 256, 32
BANDS = ((2, 24), (24, 56), (56, 92), (92, 128))
REACH = 3
FRAMES_AT_ONCE = 8192


def payload(text: str | None) -> bytes:
    raw = (text or "").encode("utf-8")
    return raw + b"\0" * (-len(raw) % 64 if raw else 64)


def to_wav(samples: bytes) -> bytes:
    """Mono unsigned 8-bit WAV of the samples."""
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(RATE)
        w.writeframes(samples)
    return out.getvalue()


def from_wav(data: bytes) -> bytes:
    with wave.open(io.BytesIO(data), "rb") as w:
        if (w.getnchannels(), w.getsampwidth()) != (1, 1):
            raise ValueError("only mono 8-bit samples are kept here")
        return w.readframes(w.getnframes())


def peaks(samples: bytes) -> np.ndarray:
    """Every frame's band peaks, strongest first, shape (frames, bands), as frequency bins; 0 marks a silent band.

    Silence before and after the samples lets every sample lie in FRAME // HOP frames, the first and the last too."""
    rest = FRAME - HOP
    x = np.frombuffer(bytes(rest) + samples + bytes(rest + -len(samples) % HOP), np.uint8)
    frames = (len(x) - rest) // HOP
    out, window = [], np.hanning(FRAME)
    for lo in range(0, frames, FRAMES_AT_ONCE):
        n = min(FRAMES_AT_ONCE, frames - lo)
        part = x[lo * HOP : (lo + n - 1) * HOP + FRAME].astype(np.float64)
        power = np.abs(np.fft.rfft(np.lib.stride_tricks.sliding_window_view(part, FRAME)[::HOP] * window, axis=1)) ** 2
        best = np.stack([a + power[:, a:b].argmax(axis=1) for a, b in BANDS], axis=1)
        height = np.take_along_axis(power, best, axis=1)
        order = np.argsort(-height, axis=1, kind="stable")
        out.append(np.where(np.take_along_axis(height, order, axis=1) > 1e-9, np.take_along_axis(best, order, axis=1), 0))
    return np.concatenate(out)


def fingerprint(samples: bytes) -> np.ndarray:
    """Pairs of a frame's peaks with the strongest peak of the next REACH frames, time-coded and sorted."""
    found = peaks(samples).astype(np.int64)
    frames = np.arange(len(found), dtype=np.int64)
    entries = []
    for gap in range(1, min(REACH, len(found) - 1) + 1):
        for rank in range(len(BANDS)):
            a, b = found[:-gap, rank], found[gap:, 0]
            ok = (a > 0) & (b > 0)
            entries.append(((frames[:-gap] << 24) | (gap << 16) | (b << 8) | a)[ok])
    return np.sort(np.concatenate(entries)) if entries else np.zeros(0, np.int64)


def steps(entries: np.ndarray) -> np.ndarray:
    return np.diff(entries, prepend=0)


def entries(stored: np.ndarray) -> np.ndarray:
    """The fingerprint that was stored as steps."""
    return np.cumsum(stored, dtype=np.int64)


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media binary) in a written table: the WAV form of every text. Null text: empty, 64 zero bytes."""
    ship_package(docs.sparkSession)

    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                texts = batch.column(1)[lo : lo + 256].to_pylist()
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0)[lo : lo + 256], pa.array([len((t or "").encode("utf-8")) for t in texts], pa.int64()), pa.array([to_wav(payload(t)) for t in texts], pa.binary())],
                    names=["doc_id", "n_bytes", "media"],
                )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return materialize(rows.mapInArrow(run, "doc_id long, n_bytes long, media binary"), "media")


def features(media: DataFrame) -> DataFrame:
    """(doc_id, fingerprint array<long>) of a media column."""
    ship_package(media.sparkSession)

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                yield pa.RecordBatch.from_arrays([batch.column(0)[i : i + 1], pa.array([fingerprint(from_wav(batch.column(1)[i].as_py())).tolist()], pa.list_(pa.int64()))], names=["doc_id", "fingerprint"])

    return media.select("doc_id", "media").mapInArrow(run, "doc_id long, fingerprint array<long>")


STORED = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, steps array<long>"


def fingerprints(media: DataFrame) -> DataFrame:
    """STORED rows of stored media in a written table: the payload as read back, and its time-coded landmarks."""
    ship_package(media.sparkSession)
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.int64())]

    def one(doc, n, data):
        body = from_wav(data)
        return doc, n, len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-64:]), len(data), hashlib.sha256(data).hexdigest(), steps(fingerprint(body))

    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                rows = [one(*(c[i].as_py() for c in batch.columns)) for i in range(lo, min(lo + 64, batch.num_rows))]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=[x.split()[0] for x in STORED.split(", ")])

    return materialize(media.select("doc_id", "n_bytes", "media").mapInArrow(run, STORED), "fingerprints")


def digests(media: DataFrame) -> DataFrame:
    """STORED rows read back, with the landmark steps' hash as ``feature`` and their number in place of the array."""
    stored = fingerprints(media)
    feature = F.substring(F.sha2(F.array_join("steps", " "), 256), 1, 32)
    return stored.select(*[c for c in stored.columns if c != "steps"], feature.alias("feature"), F.size("steps").cast("long").alias("n_landmarks"))
