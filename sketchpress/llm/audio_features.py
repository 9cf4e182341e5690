"""Audio features of a media column: resampled, as log-mel tensors of one shape with time spans, and segmented.

Sound is decoded from WAV bytes (PCM of 8 or 16 bits, any number of channels, which are averaged), resampled by a
polyphase filter, cut into overlapping frames, and stored as tensors of FRAMES x BANDS with the seconds they span.
Segments of sound begin where a frame's energy passes an upper threshold and last until it falls below a lower one.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from functools import cache
from math import gcd

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.llm.store import make_folder, open_folder

RATE = 16_000
FRAME, HOP, TRANSFORM = 400, 160, 512
BANDS, FRAMES = 32, 16
TAPS = 24
#: Decibels below a recording's loudest frame at which a segment begins, and ends.
BEGIN_DB, END_DB = 10.0, 16.0
_FLOOR = 1e-10
_BLOCK = 1 << 15
_SPANS = pa.list_(pa.struct([("start_s", pa.float64()), ("end_s", pa.float64())]))
SCHEMA = "doc_id long, chunk int, start_s double, end_s double, sounding boolean, segments array<struct<start_s: double, end_s: double>>, log_mel array<float>"


def wav_bytes(samples: Column, rate: int) -> Column:
    """WAV of one channel of 8 bits around the binary samples; null for null."""

    def little(n: Column) -> Column:
        digits = F.lpad(F.hex(n.cast("long")), 8, "0")
        return F.unhex(F.concat(*[F.substring(digits, i, 2) for i in (7, 5, 3, 1)]))

    n = F.length(samples)
    fmt = b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, rate, rate, 1, 8) + b"data"
    return F.concat(F.lit(bytearray(b"RIFF")), little(n + 36), F.lit(bytearray(fmt)), little(n), samples)


def decode_wav(data: bytes | None) -> tuple[np.ndarray, int] | None:
    """Samples in [-1, 1) as float32, and their rate; None for null and for what isn't such a WAV. A cut file counts as far as it goes."""
    if not data or len(data) < 12 or data[:4] != b"RIFF" or data[8:12] != b"WAVE":
        return None
    at, shape = 12, None
    while at + 8 <= len(data):
        name, (size,) = data[at : at + 4], struct.unpack_from("<I", data, at + 4)
        body = data[at + 8 : at + 8 + size]
        if name == b"fmt " and len(body) >= 16:
            shape = struct.unpack_from("<HHIIHH", body)
        if name == b"data" and shape:
            kind, channels, rate, _, _, bits = shape
            if kind != 1 or bits not in (8, 16) or not channels or not rate:
                return None
            raw = np.frombuffer(body, np.uint8 if bits == 8 else "<i2", len(body) * 8 // bits)
            x = (raw.astype(np.float32) - 128) / 128 if bits == 8 else raw.astype(np.float32) / 32768
            return x[: len(x) // channels * channels].reshape(-1, channels).mean(axis=1), rate
        at += 8 + size + size % 2
    return None


@cache
def _filter(rate: int) -> tuple[int, int, np.ndarray]:
    """Up and down factors, and the filter of each phase (up x TAPS) of a Hann-windowed sinc."""
    shared = gcd(rate, RATE)
    up, down = RATE // shared, rate // shared
    cutoff = min(1.0, up / down)
    offset = np.arange(TAPS) - (TAPS // 2 - 1)  # input sample k of a phase lies this far from the output's input sample
    x = offset[None, :] - np.arange(up)[:, None] / up
    taps = cutoff * np.sinc(cutoff * x) * (0.5 + 0.5 * np.cos(np.pi * x / (TAPS // 2))) * (abs(x) < TAPS // 2)
    return up, down, (taps / taps.sum(axis=1, keepdims=True)).astype(np.float32)


def resample(x: np.ndarray, rate: int) -> np.ndarray:
    """x at RATE: ceil(len * RATE / rate) samples; silence lies around it."""
    if rate == RATE or not len(x):
        return x
    up, down, taps = _filter(rate)
    padded = np.concatenate([np.zeros(TAPS // 2 - 1, np.float32), x, np.zeros(TAPS // 2 + 1, np.float32)])
    windows = np.lib.stride_tricks.sliding_window_view(padded, TAPS)
    n = -(-len(x) * up // down)
    out = np.empty(n, dtype=np.float32)
    for at in range(0, n, _BLOCK):
        place, phase = np.divmod(np.arange(at, min(n, at + _BLOCK), dtype=np.int64) * down, up)
        out[at : at + _BLOCK] = np.einsum("ij,ij->i", windows[place], taps[phase])
    return out


@cache
def mel_bands() -> np.ndarray:
    """Triangular filters over the power spectrum (TRANSFORM // 2 + 1 x BANDS), even on the mel scale up to RATE / 2."""
    mel = lambda hz: 2595 * np.log10(1 + hz / 700)
    edges = 700 * (10 ** (np.linspace(0, mel(RATE / 2), BANDS + 2) / 2595) - 1)
    hz = np.arange(TRANSFORM // 2 + 1)[:, None] * RATE / TRANSFORM
    rise, fall = (hz - edges[:-2]) / (edges[1:-1] - edges[:-2]), (edges[2:] - hz) / (edges[2:] - edges[1:-1])
    return np.maximum(0, np.minimum(rise, fall)).astype(np.float32)


def features(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log-mel rows and energies in dB of frames of FRAME samples every HOP; the last is filled up with silence."""
    n = max(1, -(-(len(x) - FRAME) // HOP) + 1)
    x = np.concatenate([x, np.zeros((n - 1) * HOP + FRAME - len(x), np.float32)])
    frames = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP]
    hann = np.hanning(FRAME + 1)[:-1].astype(np.float32)
    mel, energy = np.empty((n, BANDS), np.float32), np.empty(n)
    for at in range(0, n, 1024):
        part = frames[at : at + 1024]
        spectrum = np.fft.rfft(part * hann, TRANSFORM)
        mel[at : at + 1024] = np.log(np.maximum((spectrum.real**2 + spectrum.imag**2).astype(np.float32) @ mel_bands(), _FLOOR))
        energy[at : at + 1024] = 10 * np.log10(np.einsum("ij,ij->i", part, part) / FRAME + _FLOOR)
    return mel, energy


def sounding(energy: np.ndarray) -> np.ndarray:
    """Which frames lie in a segment: on from the upper threshold, off below the lower one, unchanged between."""
    peak = energy.max()
    state = np.where(energy >= peak - BEGIN_DB, 1, np.where(energy < peak - END_DB, 0, -1))
    last = np.maximum.accumulate(np.where(state >= 0, np.arange(len(state)), -1))
    return np.where(last >= 0, state[last], 0).astype(bool)


def _edges(on: np.ndarray, samples: int) -> tuple[np.ndarray, np.ndarray, list[dict[str, float]]]:
    """First and last frames of the segments, and the seconds they span."""
    edge = np.diff(np.r_[0, on, 0].astype(int))
    first, last = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1
    return first, last, [{"start_s": a * HOP / RATE, "end_s": min(samples, b * HOP + FRAME) / RATE} for a, b in zip(first.tolist(), last.tolist())]


def _chunks(doc_id: int | None, data: bytes | None) -> Iterator[tuple]:
    decoded = decode_wav(data)
    if decoded is None or not len(decoded[0]):
        return
    x = resample(*decoded)
    mel, energy = features(x)
    on, seconds = sounding(energy), len(x) / RATE
    first, last, spans = _edges(on, len(x))
    n = -(-len(mel) // FRAMES)
    tensors = np.full((n * FRAMES, BANDS), np.float32(np.log(_FLOOR)))
    tensors[: len(mel)] = mel
    tensors = tensors.reshape(n, FRAMES * BANDS)
    for i in range(n):
        end = min(seconds, (((i + 1) * FRAMES - 1) * HOP + FRAME) / RATE)
        met = spans[np.searchsorted(last, i * FRAMES) : np.searchsorted(first, (i + 1) * FRAMES)]
        yield doc_id, i, i * FRAMES * HOP / RATE, end, bool(on[i * FRAMES : (i + 1) * FRAMES].any()), met, tensors[i]


def log_mel(media: DataFrame) -> DataFrame:
    """(doc_id, chunk, start_s, end_s, sounding, segments, log_mel) for media (doc_id, audio): FRAMES x BANDS values in row order.

    segments has the whole spans of the segments that the chunk has frames of: one that goes on over several chunks
    stands in each of them with the same start and end.
    The last tensor of a recording is filled up with silence; end_s says where its sound ends. Null, empty or
    undecodable audio gives no rows; a null doc_id is kept; repeated rows give repeated tensors.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, audio in zip(batch.column(0), batch.column(1)):
                for row in _chunks(doc_id.as_py(), audio.as_py()):
                    rows.append(row)
                    if len(rows) >= 2048:
                        yield _tensor_rows(rows)
                        rows = []
            if rows:
                yield _tensor_rows(rows)

    return media.where("audio is not null").select(F.col("doc_id").cast("long"), "audio").mapInArrow(run, SCHEMA)


def _tensor_rows(rows: list[tuple]) -> pa.RecordBatch:
    ids, chunks, starts, ends, on, spans, tensors = zip(*rows)
    offsets = pa.array(np.arange(len(rows) + 1, dtype=np.int32) * FRAMES * BANDS)
    lists = pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(tensors)))
    columns = [pa.array(ids, pa.int64()), pa.array(chunks, pa.int32()), pa.array(starts), pa.array(ends), pa.array(on), pa.array(spans, _SPANS), lists]
    return pa.RecordBatch.from_arrays(columns, names=["doc_id", "chunk", "start_s", "end_s", "sounding", "segments", "log_mel"])


def segments(media: DataFrame) -> DataFrame:
    """(doc_id, start_s, end_s) of the segments of sound of media (doc_id, audio); cases as for log_mel."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, audio in zip(batch.column(0), batch.column(1)):
                decoded = decode_wav(audio.as_py())
                if decoded is not None and len(decoded[0]):
                    x = resample(*decoded)
                    rows.extend((doc_id.as_py(), s["start_s"], s["end_s"]) for s in _edges(sounding(features(x)[1]), len(x))[2])
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.float64(), pa.float64()))], names=["doc_id", "start_s", "end_s"])

    return media.where("audio is not null").select(F.col("doc_id").cast("long"), "audio").mapInArrow(run, "doc_id long, start_s double, end_s double")


def as_tensors(table: pa.Table) -> pa.Table:
    """The rows of log_mel with log_mel as Arrow tensors of the fixed shape FRAMES x BANDS."""
    kind = pa.fixed_shape_tensor(pa.float32(), [FRAMES, BANDS])
    flat = table.column("log_mel").combine_chunks()
    flat = flat.chunk(0) if isinstance(flat, pa.ChunkedArray) and flat.num_chunks else flat
    values = flat.flatten() if len(flat) else pa.array([], pa.float32())
    storage = pa.FixedSizeListArray.from_arrays(values, FRAMES * BANDS)
    return table.set_column(table.column_names.index("log_mel"), "log_mel", pa.ExtensionArray.from_storage(kind, storage))


def write_tensors(rows: DataFrame, folder: str) -> int:
    """Write the rows of log_mel as Parquet files whose log_mel is an Arrow tensor column; gives the number of rows.

    One file per partition, the same file if a task runs again.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, inner = open_folder(folder)
        writer, n = None, 0
        for batch in batches:
            table = as_tensors(pa.Table.from_batches([batch]))
            writer = writer or pq.ParquetWriter(f"{inner}/part-{TaskContext.get().partitionId():06d}.parquet", table.schema, filesystem=system)
            writer.write_table(table)
            n += len(table)
        if writer:
            writer.close()
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], names=["n"])

    make_folder(rows.sparkSession, folder)
    return rows.mapInArrow(run, "n long").agg(F.sum("n")).first()[0] or 0


def read_tensors(spark: SparkSession, folder: str) -> DataFrame:
    """The rows that write_tensors wrote, with log_mel as a plain array; none from a folder without files."""
    return spark.read.schema(SCHEMA).parquet(folder)
