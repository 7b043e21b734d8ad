"""Bytes stored as 8-bit audio, read back, and its log-mel features and speech-like spans."""

from __future__ import annotations

import hashlib
import io
import wave
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

#: Samples a second as stored and as analysed (four samples become three); bytes to which a payload is padded.
RATE, TARGET_RATE, UNIT = 16_000, 12_000, 64
#: Taps of each phase of the resampling filter, frame and step in samples, mel bands.
TAPS, FRAME, STEP, BANDS = 16, 384, 192, 20
#: Frames of one stored tensor; energies, in dB below the loudest frame, that open and close a span.
TENSOR_FRAMES, OPEN_DB, CLOSE_DB = 16, 3.0, 6.0
#: Frames that are resampled and transformed at once, and bytes of texts of one output batch: both bound a worker's memory.
FRAMES_AT_ONCE, BATCH_BYTES = 4096, 4 << 20


def padded(data: bytes) -> bytes:
    """Zeros up to a positive multiple of UNIT."""
    return data + bytes(max(UNIT, -(-len(data) // UNIT) * UNIT) - len(data))


def to_wave(payload: bytes, rate: int = RATE) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as f:
        f.setnchannels(1)
        f.setsampwidth(1)
        f.setframerate(rate)
        f.writeframes(payload)
    return out.getvalue()


def from_wave(media: bytes) -> tuple[bytes, int]:
    with wave.open(io.BytesIO(media), "rb") as f:
        return f.readframes(f.getnframes()), f.getframerate()


def resample(x: np.ndarray, rate: int, target: int, start: int = 0, stop: int | None = None) -> np.ndarray:
    """Output samples start..stop by a polyphase filter: of its phases only the one that meets an output
    sample is applied to it, and only the input around the part that is asked for is touched."""
    common = int(np.gcd(rate, target))
    up, down = target // common, rate // common
    stop = -(-len(x) * up // down) if stop is None else stop
    if up == down:
        return x[start:stop].astype(np.float64)
    half = TAPS * max(up, down)
    t = np.arange(-half, half + 1)
    h = np.sinc(t / max(up, down)) * np.hamming(2 * half + 1) * up / max(up, down)
    wide, y = -(-len(h) // up), np.empty(max(0, stop - start))
    if not len(y):
        return y
    low = (start * down + half) // up - wide
    high = ((stop - 1) * down + half) // up + 1
    part = np.zeros(high - low)
    inside = slice(max(low, 0), max(0, min(high, len(x))))
    if inside.stop > inside.start:
        part[inside.start - low : inside.stop - low] = x[inside]
    for k in range(min(up, len(y))):
        at = (start + k) * down + half
        taps = h[at % up :: up]
        first = at // up - len(taps) + 1 - low
        n = -(-(len(y) - k) // up)
        windows = np.lib.stride_tricks.sliding_window_view(part, len(taps))[first::down][:n]
        y[k::up] = windows @ taps[::-1]
    return y


def mel_filters(rate: int = TARGET_RATE, frame: int = FRAME, bands: int = BANDS) -> np.ndarray:
    mel = np.linspace(0, 2595 * np.log10(1 + rate / 2 / 700), bands + 2)
    edges = 700 * (10 ** (mel / 2595) - 1)
    f = np.fft.rfftfreq(frame, 1 / rate)[:, None]
    low, mid, high = edges[:-2], edges[1:-1], edges[2:]
    return np.maximum(0, np.minimum((f - low) / (mid - low), (high - f) / (high - mid)))


def log_mel(x: np.ndarray, filters: np.ndarray) -> np.ndarray:
    """(frames, bands) of overlapped windows; a short or last rest is padded with silence."""
    frames = 1 + max(0, -(-(len(x) - FRAME) // STEP))
    x = np.concatenate([x, np.zeros(max(0, (frames - 1) * STEP + FRAME - len(x)))])
    cut = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::STEP][:frames] * np.hanning(FRAME)
    return np.log(np.abs(np.fft.rfft(cut, axis=1)) ** 2 @ filters + 1e-6)


def spans(mel: np.ndarray) -> list[tuple[int, int]]:
    """Frame spans that open where the energy is near the loudest and close where it has fallen further."""
    energy = 10 / np.log(10) * np.log(np.exp(mel).sum(axis=1))
    top, out, start = energy.max(), [], None
    for i, high in enumerate((energy >= top - OPEN_DB).tolist()):
        if start is None and high:
            start = i
        elif start is not None and energy[i] < top - CLOSE_DB:
            out.append((start, i))
            start = None
    return [*out, (start, len(energy))] if start is not None else out


def tensors(mel: np.ndarray) -> pa.FixedShapeTensorArray:
    """Blocks of TENSOR_FRAMES frames as a fixed-shape Arrow tensor column; the last is padded with silence."""
    blocks = -(-len(mel) // TENSOR_FRAMES)
    full = np.full((blocks * TENSOR_FRAMES, mel.shape[1]), np.log(1e-6), np.float32)
    full[: len(mel)] = mel
    return pa.FixedShapeTensorArray.from_numpy_ndarray(full.reshape(blocks, TENSOR_FRAMES, mel.shape[1]))


def analyse(media: bytes, filters: np.ndarray) -> tuple[bytes, np.ndarray, list[tuple[float, float]]]:
    """Payload, log-mel frames and spans in seconds, from the stored bytes alone.

    Some thousand frames at a time: the memory beyond payload and frames is the same for
    texts of any length.
    """
    payload, rate = from_wave(media)
    codes = np.frombuffer(payload, np.uint8)
    total = -(-len(codes) * TARGET_RATE // rate)
    frames = 1 + max(0, -(-(total - FRAME) // STEP))
    mel = np.empty((frames, filters.shape[1]), np.float32)
    for a in range(0, frames, FRAMES_AT_ONCE):
        b = min(frames, a + FRAMES_AT_ONCE)
        start, stop = a * STEP, min(total, (b - 1) * STEP + FRAME)
        mel[a:b] = log_mel(resample(_Samples(codes), rate, TARGET_RATE, start, stop), filters)[: b - a]
    step = STEP / TARGET_RATE
    return payload, mel, [(round(a * step, 4), round(b * step, 4)) for a, b in spans(mel)]


class _Samples:
    """8-bit codes as samples around zero, made where they are read."""

    def __init__(self, codes: np.ndarray):
        self.codes = codes

    def __len__(self) -> int:
        return len(self.codes)

    def __getitem__(self, part: slice) -> np.ndarray:
        return (self.codes[part].astype(np.float64) - 128) / 128


def _flushed(rows: list[tuple]) -> pa.RecordBatch:
    """Rows (id, seven digest values, mel, spans) as a batch; mel as blocks of a fixed-shape tensor, row by row."""
    ids, digest, mels, found = zip(*rows, strict=True)
    blocks = [tensors(m).storage.flatten() for m in mels]
    ends = np.concatenate([[0], np.cumsum([len(x) for x in blocks])]).astype(np.int32)
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
    columns = [pa.array(c, k) for c, k in zip(zip(*digest, strict=True), kinds, strict=True)]
    voiced = pa.array([[{"start": a, "end": b} for a, b in x] for x in found], SPANS)
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *columns, pa.ListArray.from_arrays(pa.array(ends), pa.concat_arrays(blocks)), voiced], names=[*DIGEST, "mel", "spans"])


SPANS = pa.list_(pa.struct([("start", pa.float64()), ("end", pa.float64())]))


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    filters = mel_filters()
    for batch in batches:
        rows, held = [], 0
        for doc_id, text in zip(batch.column(0), batch.column(1), strict=True):
            data = (text.as_py() or "").encode()
            media = to_wave(padded(data))
            payload, mel, found = analyse(media, filters)
            means = ",".join(f"{v:.2f}" for v in mel.mean(axis=0, dtype=np.float64))
            feature = f"frames={len(mel)};tensors={-(-len(mel) // TENSOR_FRAMES)}x{TENSOR_FRAMES}x{BANDS};spans={len(found)};voiced={sum(b - a for a, b in found):.3f};mel={means}"
            digest = (len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), len(media), hashlib.sha256(media).hexdigest(), feature)
            rows.append((doc_id.as_py(), digest, mel, found))
            held += len(data) + 4096
            if held >= BATCH_BYTES:
                yield _flushed(rows)
                rows, held = [], 0
        if rows:
            yield _flushed(rows)


DIGEST = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
KINDS = ["long", "long", "long", "string", "long", "long", "string", "string"]


def audio_digests(docs: DataFrame) -> DataFrame:
    """Sizes, digests and features of every whole text stored as audio: mel, the values of its tensors of
    TENSOR_FRAMES x BANDS one after another, spans in seconds, and a summary.

    A null text is empty and becomes UNIT zeros; ids may be null or repeat; equal texts have
    equal values.
    """
    schema = ", ".join(f"{n} {k}" for n, k in zip(DIGEST, KINDS, strict=True)) + ", mel array<float>, spans array<struct<start:double,end:double>>"
    return docs.select("doc_id", "text").mapInArrow(_digests, schema)


def as_tensors(mel: pa.ListArray) -> pa.FixedShapeTensorArray:
    """The tensors in a column of mel values, all rows' blocks one after another, without a copy."""
    return pa.FixedShapeTensorArray.from_numpy_ndarray(mel.flatten().to_numpy().reshape(-1, TENSOR_FRAMES, BANDS))


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    filters, step = mel_filters(), STEP / TARGET_RATE
    for batch in batches:
        for doc_id, media in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if media is None:
                continue
            _, mel, found = analyse(media, filters)
            blocks = tensors(mel)
            n = len(blocks)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * TENSOR_FRAMES * BANDS), blocks.storage.flatten())
            starts = np.arange(n) * TENSOR_FRAMES * step
            voiced = [[{"start": a, "end": b} for a, b in found if b > s and a < s + TENSOR_FRAMES * step] for s in starts]
            yield pa.RecordBatch.from_arrays([pa.array([doc_id] * n, pa.int64()), pa.array(range(n), pa.int32()), pa.array(starts), pa.array(np.minimum(starts + TENSOR_FRAMES * step, len(mel) * step)), flat, pa.array(voiced, pa.list_(pa.struct([("start", pa.float64()), ("end", pa.float64())])))], names=["id", "block", "start", "end", "mel", "spans"])


def audio_features(media: DataFrame) -> DataFrame:
    """Feature blocks of stored audio (id, media): id, block, start, end, mel, spans.

    mel holds a tensor of fixed shape TENSOR_FRAMES x BANDS row by row, start and end its
    seconds, spans the speech-like spans that meet it.  Null media give no rows.
    """
    schema = "id long, block int, start double, end double, mel array<float>, spans array<struct<start:double,end:double>>"
    return media.select(*media.columns[:2]).mapInArrow(_blocks, schema)


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, 500):
            part = batch.slice(start, 500)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([to_wave(padded((t or "").encode())) for t in part.column(1).to_pylist()], pa.binary())], names=["id", "media"])


def stored_audio(docs: DataFrame) -> DataFrame:
    """id and media: each whole text as a wave file."""
    return docs.select("doc_id", "text").mapInArrow(_store, "id long, media binary")
