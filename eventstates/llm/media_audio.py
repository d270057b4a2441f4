"""Audio features: polyphase resampling, overlapped log-mel filterbanks, hysteresis energy segmentation.

Media columns hold whole files. A payload of bytes is stored losslessly as the 8-bit samples of a WAV
file; features are computed from the bytes read back out of the file. Log-mel frames are cut into
tensors of one fixed shape (the last one filled up with the floor value), each with its time span, and
kept as an Arrow IPC stream whose tensor column has Arrow's fixed-shape tensor type.

Edge cases: null and empty texts become one block of 64 zero bytes and still give one frame; repeated
rows get equal results; long texts are worked through in blocks; an empty table gives no rows; other columns pass
through, except that one with the name of an added column is replaced.
"""

from __future__ import annotations

import struct
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from functools import cached_property
from math import gcd

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow_rows import map_texts
from .common import read, whole_text

BLOCK = 64
WAV_HEADER = 44
#: Fixed value of the Arrow stream format.
STREAM_END = b"\xff\xff\xff\xff\x00\x00\x00\x00"


def padded(raw: bytes) -> bytes:
    """Zero bytes up to a positive multiple of BLOCK."""
    return raw + b"\0" * (BLOCK * max(1, -(-len(raw) // BLOCK)) - len(raw))


def wav_bytes(payload: bytes, rate: int) -> bytes:
    """A mono WAV file with unsigned 8-bit samples."""
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(payload), b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(payload))
    return head + payload


def wav_samples(media: bytes) -> tuple[int, bytes]:
    """Rate and payload of an 8-bit mono WAV file; chunks other than format and data are skipped."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAV file")
    at, rate = 12, 0
    while at + 8 <= len(media):
        name, size = struct.unpack_from("<4sI", media, at)
        if name == b"fmt ":
            kind, channels, rate, _, _, bits = struct.unpack_from("<HHIIHH", media, at + 8)
            if (kind, channels, bits) != (1, 1, 8):
                raise ValueError("8-bit mono PCM is expected")
        elif name == b"data":
            return rate, media[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    raise ValueError("no data chunk")


@dataclass(frozen=True)
class AudioSpec:
    stored_rate: int = 24_000
    rate: int = 16_000
    window: int = 400
    hop: int = 160
    fft: int = 512
    mels: int = 40
    tensor_frames: int = 100
    taps: int = 16
    floor: float = -10.0
    #: of the range between the lower and the upper tenth of frame energies
    switch_on: float = 0.6
    switch_off: float = 0.4
    block_frames: int = 2048

    @cached_property
    def ratio(self) -> tuple[int, int]:
        g = gcd(self.stored_rate, self.rate)
        return self.rate // g, self.stored_rate // g

    @cached_property
    def phases(self) -> np.ndarray:
        """A Kaiser-windowed low-pass split into one filter per output phase, each of unit gain at frequency 0."""
        up, down = self.ratio
        n = up * self.taps
        t = np.arange(n) - (n - 1) / 2
        cut = 1 / max(up, down)
        h = (np.sinc(t * cut) * np.kaiser(n, 5.0)).reshape(self.taps, up).T[:, ::-1]
        return (h / h.sum(axis=1, keepdims=True)).astype(np.float32)

    @cached_property
    def hann(self) -> np.ndarray:
        return np.hanning(self.window + 1)[:-1].astype(np.float32)

    @cached_property
    def tensor_schema(self) -> pa.Schema:
        return pa.schema([("start_ms", pa.int64()), ("end_ms", pa.int64()), ("mel", pa.fixed_shape_tensor(pa.float32(), (self.tensor_frames, self.mels)))])

    @cached_property
    def stream_head(self) -> bytes:
        return self.tensor_schema.serialize().to_pybytes()

    @cached_property
    def filterbank(self) -> np.ndarray:
        """Triangles, evenly spaced on the mel scale from 0 Hz to half the rate."""
        mel = np.linspace(0, 2595 * np.log10(1 + self.rate / 2 / 700), self.mels + 2)
        hz = 700 * (10 ** (mel / 2595) - 1)
        f = np.fft.rfftfreq(self.fft, 1 / self.rate)[:, None]
        rise, fall = (f - hz[:-2]) / (hz[1:-1] - hz[:-2]), (hz[2:] - f) / (hz[2:] - hz[1:-1])
        return np.maximum(0, np.minimum(rise, fall)).astype(np.float32)


def windows_of(x: np.ndarray, width: int) -> np.ndarray:
    """All windows of a contiguous array as rows, without a copy."""
    return np.ndarray((len(x) - width + 1, width), x.dtype, x, 0, x.strides * 2)


def resample(samples: np.ndarray, spec: AudioSpec, first: int, count: int) -> np.ndarray:
    """Output samples first..first+count-1; outside the input there is silence."""
    up, down = spec.ratio
    out = np.empty(count, np.float32)
    index = np.arange(first, first + count) * down
    half = spec.taps // 2
    low = index[0] // up - half
    need = index[-1] // up - low + spec.taps
    padded_in = np.zeros(need, np.float32)
    a, b = max(0, low), min(len(samples), low + need)
    if b > a:
        padded_in[a - low : b - low] = samples[a:b]
    windows = windows_of(padded_in, spec.taps)
    for shift in range(min(up, count)):  # outputs of one phase stand ``up`` apart and move ``down`` inputs on
        start = index[shift]
        rows = windows[start // up - half - low :: down][: len(out[shift::up])]
        out[shift::up] = rows @ spec.phases[start % up]
    return out


def frame_count(n_samples: int, spec: AudioSpec) -> int:
    up, down = spec.ratio
    n = -(-n_samples * up // down)
    return max(1, -(-(n - spec.window + spec.hop) // spec.hop))


def log_mel(payload: bytes, spec: AudioSpec) -> tuple[np.ndarray, np.ndarray]:
    """Frames x mels, log10 of power rounded to 2 places, and the energy of each frame in dB."""
    samples = (np.frombuffer(payload, np.uint8).astype(np.float32) - 128) / 128
    frames = frame_count(len(samples), spec)
    out, energy = np.empty((frames, spec.mels), np.float32), np.empty(frames, np.float32)
    for a in range(0, frames, spec.block_frames):
        b = min(frames, a + spec.block_frames)
        part = resample(samples, spec, a * spec.hop, (b - a - 1) * spec.hop + spec.window)
        cut = windows_of(part, spec.window)[:: spec.hop]
        power = np.abs(np.fft.rfft(cut * spec.hann, spec.fft)).astype(np.float32) ** 2
        out[a:b] = np.round(np.log10(np.maximum(power @ spec.filterbank, 10.0**spec.floor)), 2)
        energy[a:b] = np.round(10 * np.log10(np.mean(cut * cut, axis=1) + 1e-10), 1)
    return out + np.float32(0), energy


def segments(energy: np.ndarray, spec: AudioSpec) -> list[tuple[int, int]]:
    """Runs of active frames: on above the higher threshold, off below the lower one, unchanged in between."""
    ranked = np.sort(energy)
    low, high = float(ranked[(len(ranked) - 1) // 10]), float(ranked[(len(ranked) - 1) * 9 // 10])
    on, off = low + spec.switch_on * (high - low), low + spec.switch_off * (high - low)
    mark = np.where(energy >= on, 1, np.where(energy < off, 0, -1))
    last = np.maximum.accumulate(np.where(mark >= 0, np.arange(len(mark)), -1))
    active = np.r_[False, np.where(last >= 0, mark[last], 0) == 1, False]
    edges = np.flatnonzero(active[1:] != active[:-1])
    return list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))


def tensor_stream(mel: np.ndarray, spec: AudioSpec) -> bytes:
    """Arrow IPC stream of (start_ms, end_ms, mel); the tensors have the shape (tensor_frames, mels)."""
    shape = (spec.tensor_frames, spec.mels)
    n = -(-len(mel) // shape[0])
    filled = np.full((n * shape[0], shape[1]), spec.floor, np.float32)
    filled[: len(mel)] = mel
    step = 1000 * spec.hop / spec.rate
    starts = np.arange(n) * shape[0] * step
    ends = np.minimum((np.arange(n) + 1) * shape[0], len(mel)) * step
    mel_type = spec.tensor_schema.field("mel").type
    cells = pa.FixedSizeListArray.from_arrays(pa.array(filled.reshape(-1)), shape[0] * shape[1])
    columns = [pa.array(starts.astype(np.int64)), pa.array(ends.astype(np.int64)), pa.ExtensionArray.from_storage(mel_type, cells)]
    batch = pa.RecordBatch.from_arrays(columns, schema=spec.tensor_schema)
    # a stream is its schema message, its batches and the end mark; the schema message is the same for all documents
    return spec.stream_head + batch.serialize().to_pybytes() + STREAM_END


def read_tensors(stream: bytes) -> pa.Table:
    with pa.ipc.open_stream(stream) as reader:
        return reader.read_all()


SPAN = T.StructType([T.StructField("start_ms", T.LongType()), T.StructField("end_ms", T.LongType())])
AUDIO = T.StructType(
    [T.StructField("media", T.BinaryType()), T.StructField("n_frames", T.LongType()), T.StructField("tensors", T.BinaryType()), T.StructField("active", T.ArrayType(SPAN))]
)


def audio_features(df: DataFrame, text: str = "text", spec: AudioSpec | None = None, keep_text: bool = True) -> DataFrame:
    """``df`` with the file of its text (``media``), its log-mel ``tensors`` and the ``active`` time spans."""
    spec = spec or AudioSpec()

    def kernel(texts: list[str]) -> Iterator[tuple[tuple, int]]:
        step = 1000 * spec.hop // spec.rate
        for x in texts:
            media = wav_bytes(padded(x.encode("utf-8", "surrogatepass")), spec.stored_rate)
            _, payload = wav_samples(media)
            mel, energy = log_mel(payload, spec)
            stream = tensor_stream(mel, spec)
            spans = [{"start_ms": a * step, "end_ms": b * step} for a, b in segments(energy, spec)]
            yield (media, len(mel), stream, spans), len(media) + len(stream) + 32 * len(spans)

    def start() -> Callable[[list[str]], Iterable[tuple[tuple, int]]]:
        return kernel

    return map_texts(df, text, AUDIO, start, keep_text)


def op2_audio_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    made = audio_features(docs.withColumn("n_bytes", F.octet_length(whole_text("text")).cast("long")), keep_text=False)
    payload = F.expr(f"substring(media, {WAV_HEADER + 1})")
    spans = F.array_join(F.transform("active", lambda s: F.concat_ws("-", s["start_ms"].cast("string"), s["end_ms"].cast("string"))), ",")
    return made.select(
        "doc_id",
        "n_bytes",
        F.octet_length(payload).cast("long").alias("payload_bytes"),
        F.sha2(payload, 256).alias("payload_sha256"),
        F.crc32(F.expr(f"substring(media, -{BLOCK})")).cast("long").alias("tail_crc32"),
        F.octet_length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        F.concat_ws("|", F.col("n_frames").cast("string"), F.sha2("tensors", 256), spans).alias("feature"),
    )
