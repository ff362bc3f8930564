"""Media columns: audio kept as a column of 8-bit WAV files, and their features as fixed-shape tensors with time spans.

A payload of bytes is stored losslessly as mono unsigned 8-bit PCM. Features are computed from the samples as read back:
polyphase resampling by up/down with a windowed-sinc filter, overlapped log-mel filterbanks whose last window is filled up with silence so that no sample is left out, and energy
segmentation with hysteresis (a segment opens above the upper level and closes below the lower one). Frames are cut
into patches of PATCH frames by MELS bands, one fixed-shape Arrow tensor each, with its start and end in seconds.

The store is a folder of Parquet files that Arrow writes, so the tensors keep their Arrow type: `media-*` with the files, `tensors-*` with the patches of each, and a manifest
that names both. Each is written under a temporary name, then renamed, and the manifests are published last; a task that runs again writes the same again.

Each file is resampled and transformed by itself in blocks of a fixed number of frames, so its features depend on nothing else in the batch and equal
files have equal features. A task holds one row group of about GROUP bytes, or one longer file, and the frames of one file, 0.6 bytes a sample.

Null texts are empty texts. Their payload is one block of zeros. Null ids are kept; repeated and tied rows give equal rows. Very long texts are one file each. An empty table
gives an empty result. Extra columns, of any name, are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import publish, shared_path, table

RATE, UP, DOWN = 16_000, 1, 2
WINDOW, HOP, FFT, MELS = 200, 80, 256, 24
PATCH = 64
BLOCK = 1024  # frames worked on at a time
UNIT = 64
GROUP, ROLL = 4 << 20, 64 << 20  # bytes of media to a row group and to a file
MANIFEST = "part int, media string, tensors string, files long, patches long"
MEDIA = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])
SPAN = pa.struct([("start_frame", pa.int64()), ("end_frame", pa.int64())])
TENSORS = pa.schema([("doc_id", pa.int64()), ("patch", pa.int32()), ("frames", pa.int32()), ("start_s", pa.float64()), ("end_s", pa.float64()), ("active", pa.list_(SPAN)), ("tensor", pa.fixed_shape_tensor(pa.float32(), [PATCH, MELS]))])


def padded(data: bytes, unit: int = UNIT) -> bytes:
    return data + bytes(-len(data) % unit or (unit if not data else 0))


def wav(samples: bytes, rate: int = RATE) -> bytes:
    """The samples as a RIFF/WAVE file of mono unsigned 8-bit PCM."""
    pad = b"\0" * (len(samples) % 2)
    return struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(samples) + len(pad), b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(samples)) + samples + pad


def samples_of(media: bytes) -> tuple[int, bytes]:
    """(rate, samples) of a WAVE file, found by walking its chunks."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAVE file")
    at, rate = 12, 0
    while at + 8 <= len(media):
        name, size = struct.unpack_from("<4sI", media, at)
        if name == b"fmt ":
            kind, channels, rate, _, _, bits = struct.unpack_from("<HHIIHH", media, at + 8)
            if (kind, channels, bits) != (1, 1, 8):
                raise ValueError("mono 8-bit PCM only")
        elif name == b"data":
            return rate, media[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    raise ValueError("no data chunk")


@functools.cache
def lowpass(up: int, down: int, half: int = 8) -> np.ndarray:
    """Windowed-sinc filter for a polyphase change of rate by up/down."""
    top = max(up, down)
    n = np.arange(-half * top, half * top + 1)
    taps = np.sinc(n / top) * np.hamming(len(n))
    return (taps * up / taps.sum()).astype(np.float32)


def resampled(x: np.ndarray, up: int = UP, down: int = DOWN, start: int = 0, stop: int | None = None) -> np.ndarray:
    """Samples [start:stop) of x (floats, or unsigned bytes) at up/down of its rate, zeros beyond its end.

    Polyphase: output k needs only the taps of phase (k * down) mod up, so no zeros are multiplied, and only the stretch of x that it stands on is read.
    """
    h = lowpass(up, down)
    centre = len(h) // 2
    whole = -(-len(x) * up // down)
    stop = whole if stop is None else stop
    out = np.zeros(max(stop - start, 0), dtype=np.float32)
    end = min(stop, whole)
    if end <= start:
        return out
    low, high = (start * down + centre) // up - len(h) // up - 1, ((end - 1) * down + centre) // up + 1
    part = x[max(low, 0) : high]
    part = (part.astype(np.float32) - 128) / 128 if x.dtype == np.uint8 else part
    part = np.concatenate([np.zeros(max(-low, 0), np.float32), part, np.zeros(max(high - len(x), 0), np.float32)])
    for first in range(start, min(start + up, end)):
        n = len(range(first, end, up))
        newest, phase = divmod(first * down + centre, up)
        acc = np.zeros(n, dtype=np.float32)
        for j, tap in enumerate(h[phase::up]):
            at = newest - j - low
            acc += tap * part[at : at + down * (n - 1) + 1 : down]
        out[first - start : end - start : up] = acc
    return out


@functools.cache
def mel_bands(rate: int, size: int = FFT, bands: int = MELS) -> np.ndarray:
    """Triangles of equal width on the mel scale."""
    mel = lambda f: 2595 * np.log10(1 + f / 700)
    edges = 700 * (10 ** (np.linspace(mel(50.0), mel(rate / 2), bands + 2) / 2595) - 1)
    bins = np.arange(size // 2 + 1) * rate / size
    left, mid, right = edges[:-2, None], edges[1:-1, None], edges[2:, None]
    return np.maximum(0, np.minimum((bins - left) / (mid - left), (right - bins) / (right - mid))).T.astype(np.float32)


def log_mel(x: np.ndarray, rate: int, up: int = 1, down: int = 1) -> np.ndarray:
    """(frames, MELS) of x at up/down of its rate: overlapped windows, the last one filled up with zeros. rate: that of the frames."""
    size = -(-len(x) * up // down)
    n = 1 + max(0, -(-(size - WINDOW) // HOP))
    taper, bands = np.hanning(WINDOW + 2)[1:-1].astype(np.float32), mel_bands(rate)  # nowhere zero, so the first and last samples count
    out = np.empty((n, MELS), dtype=np.float32)
    block = np.zeros((BLOCK, WINDOW), dtype=np.float32)
    for k in range(0, n, BLOCK):
        m = min(BLOCK, n - k)
        y = resampled(x, up, down, k * HOP, (k + m - 1) * HOP + WINDOW)
        block[:m] = np.lib.stride_tricks.sliding_window_view(y, WINDOW)[::HOP] * taper
        block[m:] = 0
        rows = block if m > 64 else block[:64]  # the same shapes for any file of this length
        power = np.abs(np.fft.rfft(rows, FFT, axis=1)).astype(np.float32) ** 2
        out[k : k + m] = np.log(np.einsum("fb,bm->fm", power, bands) + 1e-6)[:m]  # a matrix product would round by the number of threads
    return out


def segments(energy: np.ndarray, upper: float = 0.6, lower: float = 0.4, least: int = 3) -> list[tuple[int, int]]:
    """Frame spans by hysteresis between two levels, given as shares of the way from the least to the greatest energy."""
    lo, hi = float(energy.min()), float(energy.max())
    if hi - lo < 1e-9:
        return [(0, len(energy))]
    above, below = energy >= lo + upper * (hi - lo), energy < lo + lower * (hi - lo)
    marks = np.where(above, 1, np.where(below, -1, 0))
    decided = np.maximum.accumulate(np.where(marks != 0, np.arange(len(marks)), -1))
    on = np.where(decided >= 0, marks[np.maximum(decided, 0)] > 0, False).astype(np.int8)
    edges = np.flatnonzero(np.diff(np.concatenate([[0], on, [0]])))
    return [(int(a), int(b)) for a, b in zip(edges[::2], edges[1::2], strict=True) if b - a >= least]


def features(media: bytes) -> tuple[np.ndarray, list[tuple[int, int]], int]:
    """(log-mel frames, segments in frames, rate after resampling)."""
    rate, raw = samples_of(media)
    rate = rate * UP // DOWN
    mel = log_mel(np.frombuffer(raw, dtype=np.uint8), rate, UP, DOWN)
    return mel, segments(mel.mean(axis=1)), rate


def patches(mel: np.ndarray, rate: int) -> list[tuple[float, float, np.ndarray]]:
    """Time spans and fixed-shape (PATCH, MELS) tensors; the last one is filled up with its own least value."""
    out = []
    for k in range(0, len(mel), PATCH):
        own = mel[k : k + PATCH]
        if len(own) < PATCH:
            own = np.concatenate([own, np.full((PATCH - len(own), MELS), own.min(), dtype=np.float32)])
        end = (min(k + PATCH, len(mel)) - 1) * HOP + WINDOW
        out.append((k * HOP / rate, end / rate, own))
    return out


def tensor_column(values: list[np.ndarray]) -> pa.ExtensionArray:
    """Patches as an Arrow fixed-shape tensor array."""
    kind = pa.fixed_shape_tensor(pa.float32(), [PATCH, MELS])
    flat = np.concatenate([v.ravel() for v in values]) if values else np.empty(0, np.float32)
    return pa.ExtensionArray.from_storage(kind, pa.FixedSizeListArray.from_arrays(pa.array(flat, pa.float32()), PATCH * MELS))


def frames_in(payload: int) -> int:
    return 1 + max(0, -(-(-(-payload * UP // DOWN) - WINDOW) // HOP))


class _Parquet:
    """One Parquet file, under a temporary name until it is whole."""

    def __init__(self, uri: str, name: str, schema: pa.Schema):
        task = TaskContext.get()
        self.fs, self.root = pafs.FileSystem.from_uri(uri)
        self.name, self.temporary = name, f"{self.root}/_temporary/{name}.{task.stageId()}-{task.taskAttemptId()}"
        self.out = self.fs.open_output_stream(self.temporary, compression=None)
        self.writer = pq.ParquetWriter(self.out, schema, compression="zstd", compression_level=1 if "tensor" in schema.names else 12, data_page_size=GROUP, use_dictionary=False, write_statistics=False)

    def add(self, columns: list, schema: pa.Schema) -> None:
        self.writer.write_table(pa.Table.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, t) for c, t in zip(columns, schema.types, strict=True)], schema=schema), row_group_size=1 << 30)

    def close(self) -> None:
        self.writer.close()
        self.out.close()
        publish(self.fs, self.temporary, f"{self.root}/{self.name}")


def _manifest(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int64()), strict=True)], ["part", "media", "tensors", "files", "patches"])


def store_media(docs: DataFrame, uri: str, doc: str = "doc_id", text: str = "text", group: int = GROUP, roll: int = ROLL) -> DataFrame:
    """Each whole text as an audio file, in Parquet files of (doc_id, n_bytes, media) under uri. Returns the manifest, published at uri/media."""
    fs, root = pafs.FileSystem.from_uri(uri)
    fs.create_dir(f"{root}/_temporary", recursive=True)

    def run(batches):
        part = TaskContext.get().partitionId()
        file, held, size, done = None, [], 0, []

        def flush():
            nonlocal held, size
            file.add([list(c) for c in zip(*held, strict=True)], MEDIA)
            held, size = [], 0

        def close():
            if held:
                flush()
            file.close()
            done.append((part, file.name, None, files, 0))

        for batch in batches:
            for key, value in zip(batch.column(0), batch.column(1), strict=True):
                if file is None:
                    file, files, total = _Parquet(uri, f"media-{part:06d}-{len(done):05d}.parquet", MEDIA), 0, 0
                data = (value.as_py() or "").encode("utf-8", "surrogatepass")
                held.append((key.as_py(), len(data), wav(padded(data))))
                size, total, files = size + len(data) + 64, total + len(data) + 64, files + 1
                if size > group:
                    flush()
                if total > roll:
                    close()
                    file = None
        if file is not None:
            close()
        if done:
            yield _manifest(done)

    docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, MANIFEST).write.parquet(f"{uri}/media")
    return docs.sparkSession.read.schema(MANIFEST).parquet(f"{uri}/media")


def _files(spark: SparkSession, uri: str, manifest: str) -> DataFrame:
    """The manifest's rows, one task for each file."""
    rows = sorted(tuple(r) for r in spark.read.schema(MANIFEST).parquet(f"{uri}/{manifest}").collect())  # one row to some tens of megabytes
    numbered = spark.createDataFrame([(*r, k) for k, r in enumerate(rows)], MANIFEST + ", number int")
    return numbered.repartitionById(max(1, len(rows)), "number").select("part", "media", "tensors", "files", "patches")


def _groups(fs, path: str):
    """The row groups of a Parquet file, one held at a time."""
    with fs.open_input_file(path) as source:
        file = pq.ParquetFile(source)
        for k in range(file.num_row_groups):
            yield file.read_row_group(k)


def store_tensors(spark: SparkSession, uri: str) -> DataFrame:
    """Reads the media files back and writes the patches of each: (doc_id, patch, frames, start_s, end_s, active, tensor), where active are the segments that begin in the patch. Returns the manifest, published at uri/tensors."""

    def run(batches):
        fs, root = pafs.FileSystem.from_uri(uri)
        for batch in batches:
            for part, media, _, files, _ in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                file, held, count = _Parquet(uri, media.replace("media-", "tensors-"), TENSORS), [], 0

                def flush(file=file):
                    nonlocal held
                    c = list(zip(*held, strict=True))
                    file.add([*map(list, c[:-1]), tensor_column(list(c[-1]))], TENSORS)
                    held = []

                for group in _groups(fs, f"{root}/{media}"):
                    for key, value in zip(group["doc_id"], group["media"], strict=True):
                        mel, spans, rate = features(value.as_py())
                        for k, (start, end, tensor) in enumerate(patches(mel, rate)):
                            own = [{"start_frame": a, "end_frame": b} for a, b in spans if k * PATCH <= a < (k + 1) * PATCH]
                            held.append((key.as_py(), k, min(PATCH, len(mel) - k * PATCH), start, end, own, tensor))
                            count += 1
                            if len(held) >= 512:
                                flush()
                if held:
                    flush()
                file.close()
                yield _manifest([(part, media, file.name, files, count)])

    _files(spark, uri, "media").mapInArrow(run, MANIFEST).write.parquet(f"{uri}/tensors")
    fs, root = pafs.FileSystem.from_uri(uri)
    fs.delete_dir(f"{root}/_temporary")
    return spark.read.schema(MANIFEST).parquet(f"{uri}/tensors")


def stored_media(spark: SparkSession, uri: str) -> DataFrame:
    """(doc_id, n_bytes, media) as stored."""
    return spark.read.schema("doc_id long, n_bytes long, media binary").parquet(f"{uri}/media-*.parquet")


def stored_patches(spark: SparkSession, uri: str) -> DataFrame:
    """(doc_id, patch, frames, start_s, end_s, active, tensor) as stored; to Spark a tensor is a list of PATCH * MELS floats, row by row."""
    return spark.read.schema("doc_id long, patch int, frames int, start_s double, end_s double, active array<struct<start_frame:long,end_frame:long>>, tensor array<float>").parquet(f"{uri}/tensors-*.parquet")


def summary(frames: int, spans: list[tuple[int, int]], sums: np.ndarray, tensors: str, rate: int = RATE * UP // DOWN) -> str:
    """frames, segments, their share of the frames, all their spans in milliseconds, the band means to one decimal, and a digest of the tensors."""
    ms = lambda f: f * HOP * 1000 // rate
    covered = sum(b - a for a, b in spans)
    means = " ".join(f"{v:.1f}" for v in sums / frames + 0.0)
    shown = " ".join(f"{ms(a)}-{ms(b)}" for a, b in spans)
    return f"frames={frames};segments={len(spans)};active={covered / frames:.2f};spans={shown};mel={means};tensors={tensors}"


def digests(spark: SparkSession, uri: str) -> DataFrame:
    """Describes each stored file by what is read back: its bytes, and its stored tensors and spans."""
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]

    def run(batches):
        fs, root = pafs.FileSystem.from_uri(uri)

        def tensors(path):
            for group in _groups(fs, path):
                flat = group["tensor"].combine_chunks().storage.flatten().to_numpy().reshape(-1, PATCH, MELS)
                yield from zip(group["frames"].to_pylist(), group["active"].to_pylist(), flat, strict=True)

        for batch in batches:
            for _, media, tensor, files, _ in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                cut, seen = tensors(f"{root}/{tensor}"), 0
                for group in _groups(fs, f"{root}/{media}"):
                    rows = []
                    for key, size, value in zip(group["doc_id"], group["n_bytes"], group["media"], strict=True):
                        file = value.as_py()
                        _, payload = samples_of(file)
                        left = frames = frames_in(len(payload))
                        spans, sums, sha = [], np.zeros(MELS), hashlib.sha256()
                        while left > 0:
                            own, active, values = next(cut)
                            left -= own
                            spans += [(s["start_frame"], s["end_frame"]) for s in active]
                            sums += values[:own].sum(axis=0, dtype=np.float64)
                            sha.update(values.tobytes())
                        rows.append((key.as_py(), size.as_py(), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), len(file), hashlib.sha256(file).hexdigest(), summary(frames, spans, sums, sha.hexdigest()[:16])))
                    seen += len(rows)
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)
                if seen != files or next(cut, None) is not None:
                    raise ValueError(f"{media}: {seen} of {files} files, or patches left over")

    return _files(spark, uri, "tensors").mapInArrow(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def described(docs: DataFrame, doc: str = "doc_id", text: str = "text", uri: str | None = None) -> DataFrame:
    """Stores each text as a file and its features as tensors, reads both back and describes them."""
    uri = uri or shared_path(docs.sparkSession, "media")
    store_media(docs, uri, doc, text)
    store_tensors(docs.sparkSession, uri)
    return digests(docs.sparkSession, uri)


def op5_media(spark, sf_dir: str) -> DataFrame:
    return described(table(spark, sf_dir, "documents"))


QUERIES = {"op5_audio_features": op5_media}
ORACLES: dict[str, str] = {}
