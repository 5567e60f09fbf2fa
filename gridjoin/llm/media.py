"""Media columns: 8-bit audio made from bytes, log-mel features and energy segments.

Samples are kept in a RIFF/WAVE container (mono, 8 bits, unsigned), which holds any bytes without loss. Features are read
from the stored bytes: the signal is resampled by a polyphase filter, cut into overlapping frames, turned into log-mel
energies and segmented by hysteresis thresholds on frame energy. Features are stored as fixed-shape Arrow tensors with time
spans, and segments and digests are computed from the tensors as they are read back. Signals are worked through in blocks of
frames; a text's stored forms (samples and tensors, a few times its bytes) are in memory as a whole, a text at a time.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from functools import lru_cache
from math import gcd

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from gridjoin.llm._common import picked, slices

UNIT = 576  # payloads are a positive multiple of this
FILL = b"\xff"
RATE = 16_000  # stored samples a second
TARGET = 12_000  # samples a second after resampling: three filter phases for four samples
HALF = 8  # zero crossings on either side of the resampling filter
FRAME, HOP, BANDS = 256, 128, 20
SPAN = 64  # frames of a tensor
BLOCK = 4096  # frames worked on at once
RISE, FALL = 0.5, -0.25  # hysteresis thresholds in deviations from the mean log energy

SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
FULL = SCHEMA + ", media binary, tensors binary, segments array<struct<start_s: double, end_s: double>>"


def payload_of(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes, filled up to a positive multiple of UNIT; the number of bytes before that. Null counts as empty."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + FILL * (-len(raw) % UNIT if raw else UNIT), len(raw)


def write_wave(payload: bytes) -> bytes:
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(payload) + len(payload) % 2, b"WAVE", b"fmt ", 16, 1, 1, RATE, RATE, 1, 8, b"data", len(payload))
    return head + payload + b"\0" * (len(payload) % 2)


def read_wave(media: bytes) -> bytes:
    """The samples of a mono 8-bit PCM file, found by walking its chunks."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a RIFF/WAVE file")
    at, form = 12, None
    while at + 8 <= len(media):
        name, size = media[at : at + 4], int.from_bytes(media[at + 4 : at + 8], "little")
        if name == b"fmt ":
            form = struct.unpack_from("<HHIIHH", media, at + 8)
        elif name == b"data":
            if form is None or (form[0], form[1], form[5]) != (1, 1, 8):
                raise ValueError("not mono 8-bit PCM")
            return media[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    raise ValueError("no samples")


@lru_cache
def _filter(up: int, down: int) -> np.ndarray:
    """Windowed-sinc low-pass at the lower of both Nyquist rates; one row of taps for each output phase."""
    wide = max(up, down)
    t = np.arange(-HALF * wide, HALF * wide + 1)
    taps = np.sinc(t / wide) * np.kaiser(len(t), 6.0)
    taps *= up / taps.sum()
    taps = np.append(taps, np.zeros(-len(taps) % up))
    return taps.reshape(-1, up).T.copy()


@lru_cache
def _mel() -> np.ndarray:
    top = 2595 * np.log10(1 + TARGET / 2 / 700)
    edges = 700 * (10 ** (np.linspace(0, top, BANDS + 2) / 2595) - 1)
    bins = np.fft.rfftfreq(FRAME, 1 / TARGET)
    left, mid, right = edges[:-2, None], edges[1:-1, None], edges[2:, None]
    return np.maximum(0, np.minimum((bins - left) / (mid - left), (right - bins) / (right - mid))).T.copy()


def resample(samples: np.ndarray, start: int, stop: int, up: int, down: int) -> np.ndarray:
    """Outputs start..stop of the polyphase resampling of all samples (zero outside)."""
    taps = _filter(up, down)
    width, delay = taps.shape[1], HALF * max(up, down)
    at = np.arange(start, stop, dtype=np.int64) * down + delay
    low, high = int(at[0] // up - width + 1), int(at[-1] // up + 1)
    part = np.zeros(high - low, np.float64)
    a, b = max(low, 0), min(high, len(samples))
    if b > a:
        part[a - low : b - low] = samples[a:b]
        part[a - low : b - low] -= 128.0
    out = np.zeros(stop - start)
    for phase in range(min(up, stop - start)):
        own = at[phase::up]
        first, row = int(own[0] // up - low), taps[int(own[0] % up)]
        around = np.lib.stride_tricks.sliding_window_view(part[first - width + 1 : first + down * (len(own) - 1) + 1], width)[::down]
        out[phase::up] = around @ row[::-1]
    return out / 128.0


def log_mel(samples: np.ndarray) -> np.ndarray:
    """Frames by bands; at least one frame."""
    g = gcd(RATE, TARGET)
    up, down = TARGET // g, RATE // g
    length = -(-len(samples) * up // down)
    frames = max(1, -(-(length - FRAME) // HOP) + 1)
    window, out = np.hanning(FRAME), np.empty((frames, BANDS), np.float32)
    for a in range(0, frames, BLOCK):
        b = min(a + BLOCK, frames)
        signal = resample(samples, a * HOP, (b - 1) * HOP + FRAME, up, down)
        cut = np.lib.stride_tricks.sliding_window_view(signal, FRAME)[::HOP] * window
        power = np.abs(np.fft.rfft(cut, axis=1))
        out[a:b] = np.log10(1e-6 + (power * power) @ _mel())
    return out


def segments(features: np.ndarray) -> list[tuple[float, float]]:
    """Spans in seconds in which log energy rose over the upper threshold and has not yet sunk under the lower one."""
    energy = features.astype(np.float64).mean(1)
    mid, dev = energy.mean(), energy.std()
    mark = np.where(energy > mid + RISE * dev, 1, np.where(energy < mid + FALL * dev, 0, -1))
    last = np.maximum.accumulate(np.where(mark >= 0, np.arange(len(mark)), -1))
    on = (last >= 0) & (mark[last] == 1)
    edge = np.diff(on.astype(np.int8), prepend=0, append=0)
    hop = HOP / TARGET
    return [(float(a * hop), float((b - 1) * hop + FRAME / TARGET)) for a, b in zip(np.flatnonzero(edge == 1), np.flatnonzero(edge == -1))]


TENSOR = pa.fixed_shape_tensor(pa.float32(), (SPAN, BANDS), dim_names=("frame", "band"))
STORED = pa.schema([("tensor", TENSOR), ("start_s", pa.float64()), ("end_s", pa.float64())])


def store_tensors(features: np.ndarray) -> bytes:
    """Arrow stream of tensors of SPAN frames with time spans; the last one is filled up with the floor value."""
    n = -(-len(features) // SPAN)
    padded = np.full((n * SPAN, BANDS), -6, np.float32)
    padded[: len(features)] = features
    flat = pa.FixedSizeListArray.from_arrays(pa.array(padded.ravel()), SPAN * BANDS)
    hop = HOP / TARGET
    start = np.arange(n) * SPAN * hop
    end = (np.minimum((np.arange(n) + 1) * SPAN, len(features)) - 1) * hop + FRAME / TARGET
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, STORED) as to:
        to.write_batch(pa.RecordBatch.from_arrays([pa.ExtensionArray.from_storage(TENSOR, flat), pa.array(start), pa.array(end)], schema=STORED))
    return sink.getvalue().to_pybytes()


def load_tensors(data: bytes) -> pa.Table:
    return pa.ipc.open_stream(data).read_all()


def features_of(data: bytes) -> np.ndarray:
    """Frames by bands from stored tensors, without the frames that fill up the last one: their number follows from its span."""
    table = load_tensors(data)
    flat = np.concatenate([c.to_numpy_ndarray() for c in table.column("tensor").chunks]).reshape(-1, BANDS)
    end = table.column("end_s")[-1].as_py()
    return flat[: round((end - FRAME / TARGET) * TARGET / HOP) + 1]


def digest(features: np.ndarray, spans: list) -> str:
    """Frames, segments, seconds in segments, mean of each fourth band, and a checksum of rounded features."""
    mean = features.astype(np.float64).mean(0)
    rough = np.round(features * 10).astype("<i2")
    return f"f{len(features)} s{len(spans)} t{sum(b - a for a, b in spans):.3f} m{','.join(f'{x:.2f}' for x in mean[::4])} c{zlib.crc32(rough.tobytes()):08x}"


def _convert(full: bool):
    def run(batches):
        names = [x.split()[0] for x in SCHEMA.split(", ")] + ["media", "tensors", "segments"] * full
        for batch in batches:
            for part in slices(batch, size=2 << 20):
                rows = []
                for text in part.column("text").to_pylist():
                    payload, n = payload_of(text)
                    media = write_wave(payload)
                    back = read_wave(media)
                    tensors = store_tensors(log_mel(np.frombuffer(back, np.uint8)))
                    features = features_of(tensors)
                    spans = segments(features)
                    row = (n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(media), hashlib.sha256(media).hexdigest(), digest(features, spans))
                    rows.append(row + (media, tensors, [{"start_s": a, "end_s": b} for a, b in spans]) * full)
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary(), pa.binary(), pa.list_(pa.struct([("start_s", pa.float64()), ("end_s", pa.float64())]))]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(c, k) for c, k in zip(zip(*rows), kinds))], names)

    return run


def media_columns(docs: DataFrame, full: bool = True) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each row: sizes and checksums of what is stored, and a feature digest.

    full adds the stored media, the tensors (an Arrow stream, see load_tensors) and the segments' time spans. Null and empty
    texts give one unit of fill; equal texts give equal values; null and repeated ids stay; other columns are ignored; an
    empty table gives no rows. Nothing is shuffled, each text is worked on alone.
    """
    return picked(docs, doc_id="long", text="string").mapInArrow(_convert(full), FULL if full else SCHEMA)
