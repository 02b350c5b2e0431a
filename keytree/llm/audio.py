"""Media columns: audio payloads, log-mel features and energy segments with time spans.

A payload is kept as 8-bit mono PCM in a RIFF/WAVE container.  Features read the
container back: polyphase resampling, overlapping Hann frames, a mel filterbank,
log energies, and segments by hysteresis (open above the high mark, close below
the low one).  Log-mel frames are dealt in clips of one fixed shape, so the
column is a fixed-shape Arrow tensor with a time span for each clip.  All clips and
all segments of a payload are written, and the digest is taken from what is read
back.

Edge cases: null text is an empty payload, padded to one unit of zeros; equal
payloads have equal features; a payload shorter than a frame gives one frame,
zero-padded; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import posixpath
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytree.llm import arrays
from keytree.llm.state import shared_dir

UNIT = 64
RATE_IN, UP, DOWN = 16_000, 1, 2
FRAME, HOP, MELS, CLIP = 256, 128, 24, 64
TAPS = 16
#: Decibels over the quietest tenth of frames at which a segment opens and closes.
OPEN_DB, CLOSE_DB = 3.0, 1.5
#: Samples of one payload that are worked on at once.
_SPAN = 1 << 20


def to_wav(samples: bytes, rate: int = RATE_IN) -> bytes:
    pad = len(samples) & 1
    fmt = struct.pack("<HHIIHH", 1, 1, rate, rate, 1, 8)
    return b"RIFF" + struct.pack("<I", 36 + len(samples) + pad) + b"WAVEfmt " + struct.pack("<I", 16) + fmt + b"data" + struct.pack("<I", len(samples)) + samples + b"\0" * pad


def read_wav(data: bytes) -> tuple[bytes, int]:
    """Samples and rate; other chunks are passed over."""
    if data[:4] != b"RIFF" or data[8:12] != b"WAVE":
        raise ValueError("no RIFF/WAVE data")
    at, rate = 12, 0
    while at + 8 <= len(data):
        name, (size,) = data[at : at + 4], struct.unpack_from("<I", data, at + 4)
        if name == b"fmt ":
            kind, channels, rate, _, _, bits = struct.unpack_from("<HHIIHH", data, at + 8)
            if (kind, channels, bits) != (1, 1, 8):
                raise ValueError("only 8-bit mono PCM")
        elif name == b"data":
            return data[at + 8 : at + 8 + size], rate
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


@lru_cache(maxsize=8)
def _filter(up: int, down: int) -> np.ndarray:
    """Windowed-sinc low-pass at the narrower band, one row for each of the ``up`` phases."""
    n = 2 * TAPS * max(up, down) + 1
    t = np.arange(n) - n // 2
    h = np.sinc(t / max(up, down)) / max(up, down) * np.hamming(n) * up
    return np.pad(h, (0, -n % up)).reshape(-1, up).T.astype(np.float32)


def resample(x: np.ndarray, up: int, down: int) -> np.ndarray:
    """Rational resampling; each output takes the one filter phase that it needs."""
    phases = _filter(up, down)
    taps = phases.shape[1]
    delay = (2 * TAPS * max(up, down) + 1) // 2
    n_out = (len(x) * up + down - 1) // down
    padded = np.concatenate([np.zeros(taps, np.float32), x.astype(np.float32), np.zeros(taps + delay // up + 1, np.float32)])
    out = np.zeros(n_out, np.float32)
    for first in range(min(up, n_out)):  # outputs first, first + up, ... share a phase
        tick = first * down + delay
        begin, phase = tick // up + taps, tick % up
        count = (n_out - first + up - 1) // up
        for k in range(taps):
            out[first::up] += phases[phase, k] * padded[begin - k : begin - k + count * down : down][:count]
    return out


@lru_cache(maxsize=8)
def mel_filters(rate: int, size: int, mels: int) -> np.ndarray:
    mel = lambda f: 2595 * np.log10(1 + f / 700)
    edge = 700 * (10 ** (np.linspace(mel(20), mel(rate / 2), mels + 2) / 2595) - 1)
    f = np.fft.rfftfreq(size, 1 / rate)
    low, mid, high = edge[:-2, None], edge[1:-1, None], edge[2:, None]
    return np.maximum(0, np.minimum((f - low) / (mid - low), (high - f) / (high - mid))).T.astype(np.float32)


def log_mel(x: np.ndarray, rate: int) -> np.ndarray:
    """Frames x mels, natural log; frames overlap by half and the last is zero-padded."""
    n = max(1, -(-max(0, len(x) - FRAME) // HOP) + 1)
    x = np.pad(x, (0, (n - 1) * HOP + FRAME - len(x)))
    frames = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP]
    power = np.abs(np.fft.rfft(frames * np.hanning(FRAME).astype(np.float32), axis=1)).astype(np.float32) ** 2
    # a product by threads would differ in its last bits with their number
    return np.log(np.einsum("fk,km->fm", power, mel_filters(rate, FRAME, MELS)) + 1e-8)


def energy_segments(mel: np.ndarray) -> list[tuple[int, int]]:
    """Runs of frames, half open, by two thresholds over the noise floor."""
    level = 10 / np.log(10) * np.log(np.exp(mel).mean(1))
    floor = np.partition(level, len(level) // 10)[len(level) // 10]
    high, low = level >= floor + OPEN_DB, level >= floor + CLOSE_DB
    edge = np.flatnonzero(np.diff(np.concatenate([[0], low.astype(np.int8), [0]])))
    heard = np.concatenate([[0], np.cumsum(high)])
    return [(int(a), int(b)) for a, b in zip(edge[::2], edge[1::2]) if heard[b] > heard[a]]


def features(wav: bytes) -> tuple[np.ndarray, list[tuple[int, int]], float]:
    """Log-mel frames, segments and seconds per frame of a stored payload."""
    samples, rate = read_wav(wav)
    x = (np.frombuffer(samples, np.uint8).astype(np.float32) - 128) / 128
    out_rate = rate * UP // DOWN
    parts = []
    step = _SPAN - _SPAN % (HOP * DOWN)
    for at in range(0, max(len(x), 1), step):  # long payloads in spans that start on a hop
        part = resample(x[at : at + step + FRAME * DOWN], UP, DOWN)
        mel = log_mel(part, out_rate)
        parts.append(mel[: step // DOWN // HOP] if at + step < len(x) else mel)
    mel = np.concatenate(parts)
    return mel, energy_segments(mel), HOP / out_rate


def clips(mel: np.ndarray, seconds: float) -> tuple[np.ndarray, list[tuple[float, float]]]:
    """The frames as (clips, CLIP, MELS), zero-padded, with the time span of each clip."""
    n = -(-len(mel) // CLIP)
    out = np.zeros((n * CLIP, MELS), np.float32)
    out[: len(mel)] = mel
    return out.reshape(n, CLIP, MELS), [(i * CLIP * seconds, min((i + 1) * CLIP, len(mel)) * seconds) for i in range(n)]


def tensor_array(column: pa.Array) -> pa.ExtensionArray:
    """A ``clip`` column of ``clip_rows`` (lists of CLIP * MELS floats) as fixed-shape tensors."""
    kind = pa.fixed_shape_tensor(pa.float32(), (CLIP, MELS), dim_names=("frame", "mel"))
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return pa.ExtensionArray.from_storage(kind, flat.cast(pa.list_(pa.float32(), CLIP * MELS)))


def store(docs: DataFrame, key: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """Writes each text as a padded 8-bit payload in its container; (doc_id, n_bytes, media) as read back from the files."""
    spark = docs.sparkSession
    path = path or posixpath.join(shared_dir(spark), f"media-{uuid.uuid4().hex}")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in arrays.slices(whole, "text"):
                raw, at = arrays.text_bytes(batch.column(1))
                media = []
                for a, b in zip(at[:-1], at[1:]):
                    data = raw[a:b].tobytes()
                    media.append(to_wav(data + b"\0" * (UNIT if not data else -len(data) % UNIT)))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(at)), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    rows.mapInArrow(pack, "doc_id long, n_bytes long, media binary").write.option("compression", "zstd").parquet(path)
    return spark.read.parquet(path)


_SPANS = pa.list_(pa.struct([("t0", pa.float64()), ("t1", pa.float64())]))
_CLIPS = pa.list_(pa.struct([("t0", pa.float64()), ("t1", pa.float64()), ("clip", pa.list_(pa.float32()))]))
_SIZES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string"
_SIZE_TYPES = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()]


def _span_list(spans: list[list[tuple[float, float]]], clip: np.ndarray | None = None) -> pa.ListArray:
    """A list of (t0, t1) or, with the frames of all clips one after another, (t0, t1, clip) for each payload."""
    flat = np.array([x for own in spans for x in own], np.float64).reshape(-1, 2)
    fields, names = [pa.array(flat[:, 0]), pa.array(flat[:, 1])], ["t0", "t1"]
    if clip is not None:
        fields.append(pa.ListArray.from_arrays(pa.array(np.arange(len(flat) + 1, dtype=np.int32) * CLIP * MELS), pa.array(clip.ravel())))
        names.append("clip")
    ends = np.cumsum([0, *map(len, spans)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays(fields, names)).cast(_SPANS if clip is None else _CLIPS)


def store_features(media: DataFrame, path: str | None = None) -> DataFrame:
    """Writes per stored payload its sizes, checksums, n_frames, all ``segments`` (t0, t1) and all ``clips`` (t0, t1, clip); as read back from the files."""
    spark = media.sparkSession
    path = path or posixpath.join(shared_dir(spark), f"features-{uuid.uuid4().hex}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [*(c.split()[0] for c in _SIZES.split(", ")), "n_frames", "segments", "clips"]
        for whole in batches:
            at = 0
            while at < whole.num_rows:
                cols: list[list] = [[] for _ in _SIZE_TYPES]
                n_frames, segments, data, spans = [], [], [], []
                first, held = at, 0
                while at < whole.num_rows and held < 4 << 20:
                    wav = whole.column(2)[at].as_py()
                    payload, _ = read_wav(wav)
                    mel, heard, seconds = features(wav)
                    own, times = clips(mel, seconds)
                    for c, v in zip(cols, (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), len(wav), hashlib.sha256(wav).hexdigest())):
                        c.append(v)
                    n_frames.append(len(mel))
                    segments.append([(a * seconds, b * seconds) for a, b in heard])
                    data.append(own)
                    spans.append(times)
                    at, held = at + 1, held + own.nbytes
                batch = whole.slice(first, at - first)
                sizes = [pa.array(c, t) for c, t in zip(cols, _SIZE_TYPES)]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *sizes, pa.array(n_frames, pa.int64()), _span_list(segments), _span_list(spans, np.concatenate(data))], names)

    span = "t0: double, t1: double"
    schema = f"{_SIZES}, n_frames long, segments array<struct<{span}>>, clips array<struct<{span}, clip: array<float>>>"
    media.select("doc_id", "n_bytes", "media").mapInArrow(run, schema).write.option("compression", "zstd").parquet(path)
    return spark.read.parquet(path)


def digests(media: DataFrame) -> DataFrame:
    """Per stored payload: sizes, checksums and ``feature``, a digest of the log-mel frames and all segments that ``store_features`` wrote."""
    sizes = [c.split()[0] for c in _SIZES.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            n_frames, segments, stored = (batch.column(batch.schema.get_field_index(c)) for c in ("n_frames", "segments", "clips"))
            frames = tensor_array(stored.flatten().field("clip")).to_numpy_ndarray().reshape(-1, MELS)
            first = (stored.offsets.to_numpy() - stored.offsets[0].as_py()) * CLIP
            told, counts = [], []
            for a, n, spans in zip(first, n_frames.to_pylist(), segments.to_pylist()):
                print_of = hashlib.blake2b(np.round(frames[a : a + n] * 8).astype("<i2").tobytes(), digest_size=12).hexdigest()
                told.append(f"{n}x{MELS}:{print_of}:" + ",".join(f"{x['t0']:.3f}-{x['t1']:.3f}" for x in spans))
                counts.append(len(spans))
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(sizes)], pa.array(told, pa.string()), n_frames, pa.array(counts, pa.int64())], [*sizes, "feature", "n_frames", "n_segments"])

    return store_features(media).select(*sizes, "n_frames", "segments", "clips").mapInArrow(run, f"{_SIZES}, feature string, n_frames long, n_segments long")


def clip_rows(media: DataFrame) -> DataFrame:
    """(doc_id, clip_no, t0, t1, clip): every clip of every payload, clip a list of CLIP * MELS floats for ``tensor_array``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc, value in zip(batch.column(0), batch.column(1)):
                mel, _, seconds = features(value.as_py())
                data, spans = clips(mel, seconds)
                for at in range(0, len(data), 256):
                    some = data[at : at + 256].reshape(-1, CLIP * MELS)
                    k = len(some)
                    lists = pa.ListArray.from_arrays(pa.array(np.arange(k + 1, dtype=np.int32) * CLIP * MELS), pa.array(some.ravel()))
                    t0, t1 = zip(*spans[at : at + k])
                    yield pa.RecordBatch.from_arrays([pa.array([doc.as_py()] * k, pa.int64()), pa.array(np.arange(at, at + k)), pa.array(t0), pa.array(t1), lists], ["doc_id", "clip_no", "t0", "t1", "clip"])

    return media.select("doc_id", "media").mapInArrow(run, "doc_id long, clip_no long, t0 double, t1 double, clip array<float>")
