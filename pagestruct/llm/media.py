"""Audio features of a media column.

A payload is stored as an 8-bit mono PCM file (RIFF), read back, resampled by a
rational factor with a polyphase filter, cut into overlapped frames, turned into
log-mel energies and segmented by a two-threshold (hysteresis) rule on frame
energy. Features leave as Arrow fixed-shape tensors of ``CHUNK`` frames x ``MELS``
bands with the time spans they cover and the active spans inside; the digest of a
recording is read back from them.

The filter's taps are whole numbers, so resampled values are exact and equal
texts give equal values wherever they are computed.

Defined cases: a null or empty text becomes one block of spaces; very long texts
are resampled and transformed in overlapping blocks of FRAMES_AT_ONCE frames; repeated
rows give equal values; only the two named columns are read, so others may have any
name; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RATE = 8000
UP, DOWN = 2, 3
BLOCK = 192  # bytes of payload per hop: BLOCK * UP / DOWN = HOP
FRAME, HOP = 256, 128
MELS, CHUNK = 16, 32
FRAMES_AT_ONCE = 4096
PIECE_CHUNKS = 1024  # chunks of a recording in one Arrow stream
PIECE_FIELDS = ["chunk", "start_s", "end_s", "frames", "active", "tensor"]
TAPS = 24  # of the prototype filter, TAPS / UP in each phase
RAISE_DB, FALL_DB = 1.0, -1.0


def payload(text: str | None) -> tuple[int, bytes]:
    """Unpadded length, and the UTF-8 bytes filled with spaces up to a positive multiple of BLOCK."""
    raw = (text or "").encode("utf-8")
    return len(raw), raw.ljust(max(BLOCK, -(-len(raw) // BLOCK) * BLOCK), b" ")


def store(samples: bytes, rate: int = RATE) -> bytes:
    """An 8-bit mono PCM file."""
    fmt = struct.pack("<4sIHHIIHH", b"fmt ", 16, 1, 1, rate, rate, 1, 8)
    data = struct.pack("<4sI", b"data", len(samples)) + samples + b"\0" * (len(samples) & 1)
    return struct.pack("<4sI4s", b"RIFF", 4 + len(fmt) + len(data), b"WAVE") + fmt + data


def load(media: bytes) -> tuple[int, bytes]:
    """Sample rate and samples of such a file, found by walking its chunks."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a RIFF/WAVE file")
    at, rate = 12, 0
    while at + 8 <= len(media):
        name, size = struct.unpack_from("<4sI", media, at)
        if name == b"fmt ":
            kind, channels, rate, _, _, bits = struct.unpack_from("<HHIIHH", media, at + 8)
            if (kind, channels, bits) != (1, 1, 8):
                raise ValueError("only 8-bit mono PCM")
        elif name == b"data":
            return rate, media[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no samples")


def _taps() -> np.ndarray:
    """Low-pass prototype at the narrower of the two bands: a Hamming-windowed sinc in whole numbers."""
    k = np.arange(TAPS) - (TAPS - 1) / 2
    h = np.sinc(k / max(UP, DOWN)) * np.hamming(TAPS)
    return np.rint(h / h.sum() * UP * 2**12)


def _mel_bank(rate: float) -> np.ndarray:
    """Triangular filters, MELS x (FRAME / 2 + 1), equally spaced on the mel scale from 60 Hz to half the rate."""
    mel = lambda f: 2595 * np.log10(1 + f / 700)
    edges = 700 * (10 ** (np.linspace(mel(60), mel(rate / 2), MELS + 2) / 2595) - 1)
    f = np.arange(FRAME // 2 + 1) * rate / FRAME
    up = (f - edges[:-2, None]) / (edges[1:-1] - edges[:-2])[:, None]
    down = (edges[2:, None] - f) / (edges[2:] - edges[1:-1])[:, None]
    return np.maximum(0, np.minimum(up, down))


_H = _taps()
_OUT_RATE = RATE * UP / DOWN
_BANK = _mel_bank(_OUT_RATE)
_WINDOW = np.hanning(FRAME)
_SPAN = pa.struct([("start_s", pa.float64()), ("end_s", pa.float64())])


def resample(x: np.ndarray, before: np.ndarray | None = None) -> np.ndarray:
    """Polyphase resampling by UP / DOWN: each residue of the output index uses one phase of the filter.

    ``before``: the samples in front of x (zeros at the start of a recording), so that a
    long recording can be resampled block by block with the same values.
    """
    per = TAPS // UP
    n_out = len(x) * UP // DOWN
    padded = np.concatenate([np.zeros(per - 1) if before is None else before, x, np.zeros(DOWN)])
    windows = np.lib.stride_tricks.sliding_window_view(padded, per)
    out = np.empty(n_out)
    for r in range(UP):
        n = len(range(r, n_out, UP))
        out[r::UP] = windows[r * DOWN // UP :: DOWN][:n] @ _H[r * DOWN % UP :: UP][::-1]
    return out / 2**12


def log_mel(samples: bytes, at_once: int = FRAMES_AT_ONCE) -> tuple[np.ndarray, np.ndarray]:
    """Log-mel energies (frames x MELS, 32-bit) and frame energies in dB; one frame for each BLOCK bytes.

    Frames are taken ``at_once`` by overlapping blocks of samples, so that beside the
    features only one block is held as numbers.
    """
    raw = np.frombuffer(samples, np.uint8)
    n, history = len(raw) // BLOCK, TAPS // UP - 1
    mel, energy = np.empty((n, MELS), np.float32), np.empty(n)
    for at in range(0, n, at_once):
        end = min(at + at_once, n)
        x = raw[max(0, at * BLOCK - history) : (end + 1) * BLOCK].astype(np.float64) - 128
        before = np.zeros(history) if at == 0 else x[:history]
        y = resample(x if at == 0 else x[history:], before)
        frames = np.lib.stride_tricks.sliding_window_view(np.concatenate([y, np.zeros(FRAME)]), FRAME)[: (end - at) * HOP : HOP]
        power = np.abs(np.fft.rfft(frames * _WINDOW, axis=1)) ** 2
        mel[at:end] = np.log10(power @ _BANK.T + 1e-6)
        energy[at:end] = 10 * np.log10((frames * frames).mean(axis=1) + 1e-6)
    return mel, energy


def segments(energy: np.ndarray) -> list[tuple[int, int]]:
    """Active stretches [from, to) of frames: on at RAISE_DB above the median, off below FALL_DB under it."""
    mid = np.median(energy)
    said = np.where(energy >= mid + RAISE_DB, 1, np.where(energy < mid + FALL_DB, 0, -1))
    last = np.maximum.accumulate(np.where(said >= 0, np.arange(len(said)), -1))
    on = np.concatenate([[0], np.where(last >= 0, said[last], 0), [0]])
    return list(zip(np.flatnonzero(np.diff(on) == 1).tolist(), np.flatnonzero(np.diff(on) == -1).tolist()))


def pieces(samples: bytes) -> Iterator[pa.RecordBatch]:
    """The features of a recording as record batches of chunk, start_s, end_s, frames, active and tensor.

    ``tensor`` is a column of Arrow's fixed-shape tensor type, CHUNK x MELS each, zero-filled behind
    the last frame; ``active`` lists the active time spans inside the chunk.
    """
    mel, energy = log_mel(samples)
    found, n = segments(energy), -(-len(mel) // CHUNK)
    hop_s = HOP / _OUT_RATE
    k = 0
    for at in range(0, n, PIECE_CHUNKS):
        many = min(PIECE_CHUNKS, n - at)
        full = np.zeros((many * CHUNK, MELS), np.float32)
        part = mel[at * CHUNK : (at + many) * CHUNK]
        full[: len(part)] = part
        first = np.arange(at, at + many) * CHUNK
        last = np.minimum(first + CHUNK, len(mel))
        active = []
        for a, b in zip(first.tolist(), last.tolist()):
            while k < len(found) and found[k][1] <= a:
                k += 1
            j, own = k, []
            while j < len(found) and found[j][0] < b:
                own.append({"start_s": max(found[j][0], a) * hop_s, "end_s": min(found[j][1], b) * hop_s})
                j += 1
            active.append(own)
        tensor = pa.FixedShapeTensorArray.from_numpy_ndarray(full.reshape(many, CHUNK, MELS))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(at, at + many)), pa.array(first * hop_s), pa.array(last * hop_s), pa.array(last - first), pa.array(active, pa.list_(_SPAN)), tensor], PIECE_FIELDS)


def to_ipc(batch: pa.RecordBatch) -> bytes:
    """An Arrow stream of one batch; the tensor type goes with it."""
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema) as w:
        w.write_batch(batch)
    return sink.getvalue().to_pybytes()


def from_ipc(raw: bytes) -> pa.RecordBatch:
    return pa.ipc.open_stream(raw).read_next_batch()


def summary(batches: Iterable[pa.RecordBatch]) -> str:
    """Frames, chunks, active stretches, active frames and the mean of each band to two places, from the tensors and their spans."""
    frames = chunks = stretches = 0
    active, ended = 0.0, -1.0
    total = np.zeros(MELS)
    for batch in batches:
        frames += sum(batch.column("frames").to_pylist())
        chunks += batch.num_rows
        total += batch.column("tensor").to_numpy_ndarray().sum(axis=(0, 1), dtype=np.float64)
        for s in (s for own in batch.column("active").to_pylist() for s in own):
            stretches += abs(s["start_s"] - ended) > 1e-9  # a stretch may go on in the next chunk
            active, ended = active + s["end_s"] - s["start_s"], s["end_s"]
    bands = np.floor(total / frames * 100 + 0.5).astype(int)
    return f"{frames}|{chunks}|{stretches}|{round(active * _OUT_RATE / HOP)}|" + ",".join(map(str, bands))


def stored_tensors(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, piece, arrow: each recording's features as Arrow streams of fixed-shape tensors (``from_ipc`` reads one)."""
    source = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                for k, piece in enumerate(pieces(load(store(payload(batch.column(1)[i].as_py())[1]))[1])):
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, 1), pa.array([k], pa.int32()), pa.array([to_ipc(piece)], pa.binary())], ["doc_id", "piece", "arrow"])

    return source.mapInArrow(run, f"doc_id {source.schema['doc_id'].dataType.simpleString()}, piece int, arrow binary")


def tensors(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per chunk: doc_id, chunk, start_s, end_s, frames, active, tensor (row-major CHUNK * MELS floats).

    The chunks of ``stored_tensors`` as columns; Spark has no tensor type, so the tensor's storage is shown.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                p = from_ipc(batch.column(1)[i].as_py())
                ids = pa.array([batch.column(0)[i].as_py()] * p.num_rows, batch.column(0).type)
                yield pa.RecordBatch.from_arrays([ids, *p.columns[:-1], p.column("tensor").storage.cast(pa.list_(pa.float32()))], ["doc_id", *PIECE_FIELDS])

    kept = stored_tensors(df, text, doc_id)
    kind = kept.schema["doc_id"].dataType.simpleString()
    return kept.select("doc_id", "arrow").mapInArrow(run, f"doc_id {kind}, chunk long, start_s double, end_s double, frames long, active array<struct<start_s:double,end_s:double>>, tensor array<float>")


def digests(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per document: lengths and hashes of payload and stored file, and a summary read from its stored tensors and spans."""
    source = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kind = source.schema["doc_id"].dataType.simpleString()
    fields = [("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]

    def one(text: str | None) -> tuple:
        n, raw = payload(text)
        media = store(raw)
        _, back = load(media)
        feature = summary(from_ipc(to_ipc(piece)) for piece in pieces(back))
        return n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest(), feature

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [one(t.as_py()) for t in batch.column(1)]
            cols = list(zip(*rows)) if rows else [[]] * len(fields)
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, (_, k) in zip(cols, fields)]], ["doc_id", *[f for f, _ in fields]])

    return source.mapInArrow(run, f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
