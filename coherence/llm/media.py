"""Media columns: WAV bytes to spectral-peak pair fingerprints.

A media column holds whole files as binary, or nulls.  The standard ``wave``
module reads a file; channels are averaged, samples scaled to -1..1.  A
Hann-windowed short-time Fourier transform of FRAME samples every HOP gives
log magnitudes; a peak is a cell that is the highest of its neighbourhood of
TIME_REACH frames and FREQ_REACH bins, and above FLOOR times the mean magnitude.
Each peak is paired with the FAN next peaks 1..REACH frames later; a pair is
coded (f1, f2, dt), and stored as ``code << 32 | frame`` in an ascending array.
Codes do not depend on where in the recording a pair lies, so two recordings
match at an offset when many equal codes differ by the same number of frames.

Edge cases: null, unreadable, compressed or empty files give null fingerprints
and an ``error`` text; the last frame of a recording is filled up with silence;
silence has an empty array.  8-, 16-, 24- and 32-bit PCM of any channel count
is read, of any length.  An empty table gives an empty result.  Files are independent: repeats and other columns change nothing.
Memory for a file grows by BLOCK frames at a time, not with its spectrogram.
"""

from __future__ import annotations

import io
import wave

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

FRAME, HOP, FLOOR = 512, 256, 4.0
TIME_REACH, FREQ_REACH = 3, 5
FAN, REACH = 5, 63
BLOCK = 4096


def read_wav(data: bytes) -> tuple[np.ndarray, int]:
    """Mono samples in -1..1 and the sample rate."""
    with wave.open(io.BytesIO(data)) as w:
        width, channels, rate = w.getsampwidth(), w.getnchannels(), w.getframerate()
        raw = w.readframes(w.getnframes())
    raw = raw[: len(raw) // (width * channels) * width * channels]
    if width == 1:
        x = np.frombuffer(raw, np.uint8).astype(np.float32) / 128 - 1
    elif width == 3:
        b = np.frombuffer(raw, np.uint8).reshape(-1, 3).astype(np.int32)
        x = ((b[:, 0] << 8 | b[:, 1] << 16 | b[:, 2] << 24) >> 8).astype(np.float32) / (1 << 23)
    else:
        x = np.frombuffer(raw, f"<i{width}").astype(np.float32) / (1 << (8 * width - 1))
    return x.reshape(-1, channels).mean(1), rate


def write_wav(samples: np.ndarray, rate: int) -> bytes:
    """16-bit mono file of samples in -1..1."""
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(2)
        w.setframerate(rate)
        w.writeframes((np.clip(samples, -1, 1) * 32767).astype("<i2").tobytes())
    return out.getvalue()


def spectrum(x: np.ndarray) -> np.ndarray:
    """Magnitudes, one row a frame."""
    x = np.pad(x, (0, max(0, FRAME - len(x))))
    frames = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP]
    return np.abs(np.fft.rfft(frames * np.hanning(FRAME).astype(np.float32), axis=1)).astype(np.float32)


def _highest(m: np.ndarray, reach: int, axis: int) -> np.ndarray:
    wide = np.pad(m, [(reach, reach) if a == axis else (0, 0) for a in (0, 1)], constant_values=-1)
    return np.lib.stride_tricks.sliding_window_view(wide, 2 * reach + 1, axis=axis).max(-1)


def peaks(x: np.ndarray) -> np.ndarray:
    """(frame, bin) of the peaks, by frame then bin; spectrogram blocks overlap by the reach of a peak."""
    n = 1 + max(0, -(-(len(x) - FRAME) // HOP))
    x = np.pad(x, (0, (n - 1) * HOP + FRAME - len(x)))
    level, found = np.float64(0), []
    for lo in range(0, n, BLOCK):
        m = spectrum(x[lo * HOP : (min(n, lo + BLOCK) - 1) * HOP + FRAME])
        level += m.sum(dtype=np.float64)
        a, b = max(0, lo - TIME_REACH), min(n, lo + BLOCK + TIME_REACH)
        if (a, b) != (lo, min(n, lo + BLOCK)):
            m = spectrum(x[a * HOP : (b - 1) * HOP + FRAME])
        top = (m > 0) & (m == _highest(_highest(m, TIME_REACH, 0), FREQ_REACH, 1))
        t, f = np.nonzero(top)
        ok = (t + a >= lo) & (t + a < lo + BLOCK)
        found.append((t[ok] + a, f[ok], m[t[ok], f[ok]]))
    t, f, v = (np.concatenate(z) for z in zip(*found))
    loud = v > FLOOR * level / (n * (FRAME // 2 + 1))
    return np.stack([t[loud], f[loud]], 1)


def fingerprint(x: np.ndarray) -> np.ndarray:
    """Ascending ``code << 32 | frame`` of the peak pairs."""
    p = peaks(x).astype(np.int64)
    t, f = p[:, 0], p[:, 1]
    begin = np.searchsorted(t, t, "right")
    out = []
    for k in range(FAN):
        j = begin + k
        i = np.flatnonzero(j < len(t))
        j = j[i]
        ok = t[j] - t[i] <= REACH
        i, j = i[ok], j[ok]
        out.append((f[i] << 15 | f[j] << 6 | (t[j] - t[i])) << 32 | t[i])
    return np.sort(np.concatenate(out)) if out else np.empty(0, np.int64)


def _fingerprints(batches):
    for b in batches:
        rates, seconds, prints, errors = [], [], [], []
        for data in b["media"]:
            rate = length = codes = error = None
            if data.is_valid:
                try:
                    x, rate = read_wav(data.as_py())
                    if not len(x):
                        raise ValueError("no samples")
                    length, codes = len(x) / rate, fingerprint(x)
                except (wave.Error, EOFError, ValueError, ZeroDivisionError) as e:
                    rate, error = None, str(e) or type(e).__name__
            rates.append(rate)
            seconds.append(length)
            prints.append(codes)
            errors.append(error)
        yield pa.record_batch(
            [b["key"], pa.array(rates, pa.int32()), pa.array(seconds, pa.float64()), pa.array(prints, pa.list_(pa.int64())), pa.array(errors, pa.string())],
            names=["key", "rate", "seconds", "fingerprint", "error"],
        )


def fingerprints(df: DataFrame, key: str, media: str) -> DataFrame:
    """(key, rate, seconds, fingerprint, error) of every row of a WAV column."""
    kind = df.select(key).schema[0].dataType.simpleString()
    base = df.select(F.col(key).alias("key"), F.col(media).alias("media"))
    return base.mapInArrow(common.lean(_fingerprints), f"key {kind}, rate int, seconds double, fingerprint array<long>, error string").withColumnRenamed("key", key)


def matches(prints: DataFrame, key: str, least: int = 5) -> DataFrame:
    """(left, right, shift, votes): pairs of recordings with at least ``least`` equal codes at one shift in frames."""
    codes = prints.select(F.col(key).alias("k"), F.explode("fingerprint").alias("c")).select("k", F.shiftright("c", 32).alias("code"), F.col("c").bitwiseAND(0xFFFFFFFF).alias("t"))
    a, b = codes.select(F.col("k").alias("left"), "code", F.col("t").alias("ta")), codes.select(F.col("k").alias("right"), "code", F.col("t").alias("tb"))
    votes = a.join(b, "code").where("left < right").groupBy("left", "right", (F.col("tb") - F.col("ta")).alias("shift")).agg(F.count("*").alias("votes")).where(F.col("votes") >= least)
    return votes.groupBy("left", "right").agg(F.max_by("shift", F.struct("votes", "shift")).alias("shift"), F.max("votes").alias("votes"))


RATE = 8000


def _tones(n: int) -> np.ndarray:
    """n decaying tones as rows, one a hop after the other, each of its own pitch."""
    t = np.arange(HOP * n + RATE // 4, dtype=np.float32) / RATE
    pitch = 150 + 3500 * np.arange(n) / n
    since = t[None, :] - (np.arange(n) * HOP / RATE)[:, None]
    return np.where(since >= 0, np.sin(2 * np.pi * pitch[:, None] * since) * np.exp(-6 * np.maximum(since, 0)), 0).astype(np.float32)


def _rendered(batches):
    """A sound per vector: every component drives the loudness of its own tone."""
    tones = {}
    for b in batches:
        sounds = []
        for v in b["embedding"].to_pylist():
            if not v:
                sounds.append(None)
                continue
            a = np.nan_to_num(np.array([0 if c is None else c for c in v], np.float32))
            if len(a) not in tones:
                tones[len(a)] = _tones(len(a))
            x = a @ tones[len(a)]
            sounds.append(write_wav(x / max(1e-9, np.abs(x).max()) * 0.9, RATE))
        yield pa.record_batch([b["vec_id"], pa.array(sounds, pa.binary())], names=["vec_id", "wav"])


def rendered(embeddings: DataFrame) -> DataFrame:
    """(vec_id, wav): the given tables hold no audio, so every vector is rendered as a sound."""
    return embeddings.select("vec_id", "embedding").mapInArrow(common.lean(_rendered), "vec_id long, wav binary")


def query(spark, sf_dir):
    return fingerprints(rendered(common.load(spark, sf_dir, "embeddings")), "vec_id", "wav")
