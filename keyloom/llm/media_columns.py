"""Media columns: texts kept losslessly as 8-bit audio, and audio features in fixed-shape tensors.

Samples -> polyphase resampling -> overlapped frames -> log-mel filterbank -> tensors of a fixed shape with their
time spans, and segments of high energy found with hysteresis. Each row is computed by itself, so equal rows give
equal values wherever they run.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, filesystem, slices, workspace, written

UNIT, PAD = 576, 255
RATE, UP, DOWN = 8000, 4, 5
FRAME, HOP, MELS, WINDOW = 256, 128, 20, 32
HIGH_DB, LOW_DB = 2.0, -1.0
#: A task begins another file after so many windows, so what it keeps until it reads them back is bounded.
FILE_WINDOWS = 25_000
HEADER = struct.Struct("<4sI4s4sIHHIIHH4sI")


def payload_of(text: str | None) -> bytes:
    """UTF-8 of the text (null: empty), padded to a positive multiple of the unit."""
    raw = (text or "").encode()
    size = max(1, -(-len(raw) // UNIT)) * UNIT
    return raw.ljust(size, bytes([PAD]))


def to_wave(samples: bytes, rate: int = RATE) -> bytes:
    """A wave file of unsigned 8-bit mono samples."""
    return HEADER.pack(b"RIFF", 36 + len(samples), b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(samples)) + samples


def from_wave(media: bytes) -> tuple[bytes, int]:
    """(samples, rate)."""
    riff, _, wave, _, _, coding, channels, rate, _, _, bits, data, size = HEADER.unpack_from(media)
    if (riff, wave, data, coding, channels, bits) != (b"RIFF", b"WAVE", b"data", 1, 1, 8):
        raise ValueError("not an 8-bit mono wave file")
    return media[HEADER.size : HEADER.size + size], rate


@cache
def phases(up: int, down: int, taps: int = 8) -> np.ndarray:
    """Windowed-sinc low-pass filter, cut into one row for each phase."""
    n = up * taps
    t = np.arange(n) - (n - 1) / 2
    cut = 1 / max(up, down)
    h = np.sinc(t * cut) * cut * np.kaiser(n, 6.0)
    h *= up / h.sum()
    return h.reshape(taps, up).T[:, ::-1].astype(np.float32).copy()


def resample(x: np.ndarray, up: int = UP, down: int = DOWN) -> np.ndarray:
    """Rate times up / down: each output sample is one phase of the filter over its input samples, nothing else is computed."""
    bank = phases(up, down)
    taps = bank.shape[1]
    n = len(x) * up // down
    padded = np.concatenate([np.zeros(taps - 1, np.float32), x, np.zeros(taps, np.float32)])
    view = np.lib.stride_tricks.sliding_window_view(padded, taps)
    out = np.empty(n, np.float32)
    for k in range(up):  # outputs k, k + up, ... share a phase
        place = np.arange(k, n, up) * down
        out[k::up] = view[place // up] @ bank[place[0] % up] if len(place) else 0
    return out


@cache
def mel_bank(rate: float, frame: int, mels: int) -> np.ndarray:
    """Triangular filters, evenly spaced on the mel scale."""
    mel = lambda f: 2595 * np.log10(1 + f / 700)
    edges = 700 * (10 ** (np.linspace(mel(0.0), mel(rate / 2), mels + 2) / 2595) - 1)
    f = np.fft.rfftfreq(frame, 1 / rate)
    rise = (f - edges[:-2, None]) / (edges[1:-1] - edges[:-2])[:, None]
    fall = (edges[2:, None] - f) / (edges[2:] - edges[1:-1])[:, None]
    return np.maximum(0, np.minimum(rise, fall)).T.astype(np.float32).copy()


@cache
def hann(n: int) -> np.ndarray:
    return np.hanning(n).astype(np.float32)


def log_mel(x: np.ndarray, rate: float) -> tuple[np.ndarray, np.ndarray]:
    """(frames x mels of log energies, energy of each frame in dB); the last frame is filled with zeros."""
    count = max(1, -(-max(0, len(x) - FRAME) // HOP) + 1)
    x = np.concatenate([x, np.zeros((count - 1) * HOP + FRAME - len(x), np.float32)])
    frames = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP] * hann(FRAME)
    power = np.abs(np.fft.rfft(frames, axis=1)).astype(np.float32) ** 2
    return np.log(power @ mel_bank(rate, FRAME, MELS) + 1e-6), 10 * np.log10((frames * frames).mean(1) + 1e-9)


def active(db: np.ndarray, high: float = HIGH_DB, low: float = LOW_DB) -> list[tuple[int, int]]:
    """Runs of frames that begin above median + high and last until a frame is below median + low."""
    middle = np.median(db)
    sure = np.where(db >= middle + high, 1, np.where(db < middle + low, 0, -1))
    last = np.maximum.accumulate(np.where(sure >= 0, np.arange(len(db)), -1))
    on = np.where(last >= 0, sure[last], 0) == 1
    edge = np.flatnonzero(np.diff(np.concatenate([[0], on.astype(np.int8), [0]])))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist()))


def features(media: bytes) -> dict:
    """windows: (n, WINDOW, MELS) float32, filled with the least log energy; spans: seconds of each; segments: seconds of high energy."""
    samples, rate = from_wave(media)
    x = (np.frombuffer(samples, np.uint8).astype(np.float32) - 128) / 128
    rate = rate * UP / DOWN
    x = resample(x)
    mel, db = log_mel(x, rate)
    n = -(-len(mel) // WINDOW)
    windows = np.full((n * WINDOW, MELS), np.log(1e-6), np.float32)
    windows[: len(mel)] = mel
    second = lambda frame: frame * HOP / rate
    spans = [(second(i * WINDOW), second(min((i + 1) * WINDOW, len(mel)) - 1) + FRAME / rate) for i in range(n)]
    return {"windows": windows.reshape(n, WINDOW, MELS), "spans": spans, "segments": [(second(a), second(b - 1) + FRAME / rate) for a, b in active(db)], "frames": len(mel)}


def digest(windows: np.ndarray, spans: list[tuple[float, float]], segments: list[tuple[float, float]], frames: int) -> str:
    """Frames, segments, and a hash of the tensors in steps of 1/16 and of the times of windows and segments."""
    steps = np.round(windows * 16).astype(np.int16)
    times = ";".join(",".join(f"{a:.3f}-{b:.3f}" for a, b in some) for some in (spans, segments))
    return f"{frames}:{len(segments)}:{hashlib.sha1(steps.tobytes() + times.encode()).hexdigest()}"


def media_table(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns, n_bytes and the stored form (media) of each row."""
    source = docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("kept"), F.col(text).alias("text"))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = batch.column("text").to_pylist()
            media = [to_wave(payload_of(t)) for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column("kept"), pa.array([len((t or "").encode()) for t in texts], pa.int64()), pa.array(media, pa.binary())], ["kept", "n_bytes", "media"])

    kept = source.schema["kept"].dataType.simpleString()
    return source.mapInArrow(task, f"kept {kept}, n_bytes long, media binary").select("kept.*", "n_bytes", "media")


def digests(media: DataFrame, keep: tuple[str, ...] = ("doc_id",), root: str | None = None) -> DataFrame:
    """What a media table's stored bytes hold: payload and media checksums, and the digest of the stored features.

    Each task writes its rows' tensors, spans and segments to files below root, reads them back, and takes the digests
    from what it read."""
    source = media.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("kept"), "n_bytes", "media")
    names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    root = root or workspace(media.sparkSession, "tensors")

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, sums = TensorFile(root), []

        def read_back() -> Iterator[pa.RecordBatch]:
            store.close()
            for (kept, n_bytes, own), feature in zip(sums, store.read()):
                yield pa.RecordBatch.from_arrays([kept, n_bytes, *own, pa.array(feature, pa.string())], ["kept", "n_bytes", *names])

        for batch in slices(batches, "media"):
            if store.windows >= FILE_WINDOWS:
                yield from read_back()
                store, sums = TensorFile(root), []
            rows, found = [], []
            for m in batch.column("media").to_pylist():
                p = from_wave(m)[0]
                rows.append((len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]), len(m), hashlib.sha256(m).hexdigest()))
                found.append(features(m))
            ids = batch.column("kept").field(keep.index("doc_id")).to_pylist() if "doc_id" in keep else [None] * len(found)
            store.write(ids, found)
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()]
            every = np.arange(batch.num_rows)  # take() copies, so that the media are not held
            sums.append((batch.column("kept").take(every), batch.column("n_bytes").take(every), [pa.array(c, k) for c, k in zip(zip(*rows), kinds)]))
        yield from read_back()

    kept = source.schema["kept"].dataType.simpleString()
    out = source.mapInArrow(task, f"kept {kept}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
    return out.select("kept.*", "n_bytes", *names)


def tensor_batch(keys: list[int | None], found: list[dict]) -> pa.RecordBatch:
    """A row a window: doc_id, from_s, to_s, the window as a fixed-shape tensor, and the number of its frames that are
    filled. A text's first window (first) also holds the text's segments."""
    count = [len(f["windows"]) for f in found]
    kind = pa.fixed_shape_tensor(pa.float32(), (WINDOW, MELS), dim_names=["frame", "mel"])
    flat = np.concatenate([f["windows"] for f in found]).reshape(-1) if found else np.zeros(0, np.float32)
    tensor = pa.ExtensionArray.from_storage(kind, pa.FixedSizeListArray.from_arrays(pa.array(flat), WINDOW * MELS))
    spans = [s for f in found for s in f["spans"]]
    filled = [min(WINDOW, f["frames"] - i * WINDOW) for f, n in zip(found, count) for i in range(n)]
    first = [i == 0 for n in count for i in range(n)]
    segments = [[x for s in f["segments"] for x in s] if i == 0 else [] for f, n in zip(found, count) for i in range(n)]
    columns = [pa.array([k for k, n in zip(keys, count) for _ in range(n)], pa.int64()), pa.array([a for a, _ in spans], pa.float64()), pa.array([b for _, b in spans], pa.float64()), tensor, pa.array(filled, pa.int32()), pa.array(first, pa.bool_()), pa.array(segments, pa.list_(pa.float64()))]
    return pa.RecordBatch.from_arrays(columns, ["doc_id", "from_s", "to_s", "log_mel", "n_frames", "first", "segments"])


class TensorFile:
    """A task's tensors in an Arrow file below root; each batch holds whole texts."""

    def __init__(self, root: str):
        self.path = f"{root}/{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex[:12]}.arrow"
        self.sink = self.writer = None
        self.docs = self.windows = 0

    def write(self, keys: list[int | None], found: list[dict]) -> None:
        out = tensor_batch(keys, found)
        if self.writer is None:
            fs, place = filesystem(self.path)
            fs.create_dir(place.rsplit("/", 1)[0], recursive=True)
            self.sink = fs.open_output_stream(place)
            self.writer = pa.ipc.new_file(self.sink, out.schema, options=pa.ipc.IpcWriteOptions(compression="zstd"))
        self.writer.write_batch(out)
        self.docs, self.windows = self.docs + len(found), self.windows + out.num_rows

    def close(self) -> None:
        if self.writer is not None:
            self.writer.close()
            self.sink.close()

    def read(self) -> Iterator[list[str]]:
        """The digests of each batch's texts, from the stored file."""
        if self.writer is None:
            return
        fs, place = filesystem(self.path)
        with fs.open_input_file(place) as source:
            stored = pa.ipc.open_file(source)
            for k in range(stored.num_record_batches):
                batch = stored.get_batch(k)
                windows = batch.column("log_mel").storage.flatten().to_numpy().reshape(-1, WINDOW, MELS)
                spans = list(zip(batch.column("from_s").to_pylist(), batch.column("to_s").to_pylist()))
                frames, segments = batch.column("n_frames").to_pylist(), batch.column("segments")
                cuts = [*np.flatnonzero(batch.column("first").to_numpy(zero_copy_only=False)).tolist(), batch.num_rows]
                out = []
                for a, b in zip(cuts, cuts[1:]):
                    flat = segments[a].as_py()
                    out.append(digest(windows[a:b], spans[a:b], list(zip(flat[::2], flat[1::2])), sum(frames[a:b])))
                yield out


def write_tensors(media: DataFrame, root: str, key: str = "doc_id") -> DataFrame:
    """Write the tensors of a media table as Arrow files below root; return path, n_docs, n_windows of each file."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = TensorFile(root)
        for batch in slices(batches, "media"):
            store.write(batch.column("key").to_pylist(), [features(m) for m in batch.column("media").to_pylist()])
        store.close()
        if store.docs:
            yield pa.RecordBatch.from_pylist([{"path": store.path, "n_docs": store.docs, "n_windows": store.windows}], schema=pa.schema([("path", pa.string()), ("n_docs", pa.int64()), ("n_windows", pa.int64())]))

    return written(media.select(F.col(key).cast("long").alias("key"), "media").mapInArrow(task, "path string, n_docs long, n_windows long"), "tensors")


def op2_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(written(media_table(documents(spark, sf_dir)), "media", "zstd"))


def tensors_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tensors of all documents, in files; returns the list of files."""
    return write_tensors(written(media_table(documents(spark, sf_dir)), "media"), workspace(spark, "tensors"))
