"""Plumbing that all corpus operators share: the shared folder, lineage cuts, vectorised words."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
#: Python works on slices of about so many bytes of text, whatever Arrow's batch size is.
SLICE_BYTES = 1 << 20


def shared_dir(spark: SparkSession) -> str:
    """URI of the folder that all executors share: spark.checkpoint.dir, or a temporary one where it is unset (tests)."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not where:
        where = "file://" + tempfile.mkdtemp(prefix="keyloom-")
        spark.sparkContext.setCheckpointDir(where)
    return where.rstrip("/")


def workspace(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark)}/keyloom-{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str, compression: str = "snappy") -> DataFrame:
    """df written to the shared folder and read again: lineage ends here, and each row is computed once.

    Then the driver collects its garbage: Spark deletes the shuffle files of finished stages only when their handles go."""
    spark = df.sparkSession
    path = workspace(spark, name)
    df.write.parquet(path, compression=compression)
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    return spark.read.schema(df.schema).parquet(path)


def dropped(*tables: DataFrame) -> None:
    """Delete written() tables of which everything that is still needed has been written, too."""
    for df in tables:
        spark = df.sparkSession
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            at = spark._jvm.org.apache.hadoop.fs.Path(folder)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def remainder(doc_id: str, modulus: int):
    """crc32(doc_id as text) mod modulus; a null doc_id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def filesystem(uri: str):
    """(pyarrow file system, path) of a URI, on the driver or an executor; a bare path is local."""
    from pyarrow import fs

    if "://" not in uri and uri.startswith("file:"):
        uri = "file://" + uri[len("file:") :]
    if "://" not in uri:
        return fs.LocalFileSystem(), uri
    return fs.FileSystem.from_uri(uri)


_cache: dict[str, object] = {}


def cached(name: str, make):
    """Something that a worker process keeps between tasks of one operator; any other operator's tasks drop it."""
    if name not in _cache:
        _cache.clear()
        _cache[name] = make()
    return _cache[name]


def _trim() -> None:
    """Give freed memory back to the system, where the libraries can."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def kept_and_text(docs: DataFrame, keep, text: str) -> tuple[DataFrame, str, str | None]:
    """(the kept columns as one struct and the text, the struct's type, the text's name if it travels inside the struct).

    Within a struct no column's name can meet an operator's, and a text that is kept is sent to the workers once."""
    kept = F.struct(*[F.col(f"`{c}`") for c in keep]).alias("kept")
    inside = text if text in keep else None
    source = docs.select(kept) if inside else docs.select(kept, F.col(f"`{text}`").alias("text"))
    return source, source.schema["kept"].dataType.simpleString(), inside


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = SLICE_BYTES, caching: bool = False, inside: str | None = None) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches into runs of rows of at most about limit bytes of text; one longer text makes a run of its own.

    inside: the field of the struct `kept` that becomes the column `text`, without a copy."""
    if not caching and _cache:
        _cache.clear()
        _trim()
    for batch in batches:
        if not batch.num_rows:
            continue
        if inside is not None:
            batch = batch.append_column("text", pc.struct_field(batch.column("kept"), [batch.column("kept").type.get_field_index(inside)]))
        size = np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0)).astype(np.int64)
        part = np.cumsum(size) // limit
        cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:]):
            yield batch.slice(a, b - a)
        del batch
        _trim()


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(all bytes of a string or binary column, row offsets); nulls are empty."""
    column = pc.fill_null(column, "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary())
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and len(off) else np.zeros(0, np.uint8)
    return raw, off - off[0]


SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_mixer = np.random.Generator(np.random.PCG64(20240517))
BYTE_CODE = _mixer.integers(0, 1 << 64, 256, dtype=U64)
STEP = U64(0x9E3779B97F4A7C15 | 1)
_powers = np.ones(1, U64)
_inverse = np.ones(1, U64)


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers, _inverse
    if len(_powers) < n:
        n = max(n, SLICE_BYTES + SLICE_BYTES // 4)
        with np.errstate(over="ignore"):
            _powers = np.cumprod(np.concatenate([np.ones(1, U64), np.full(n - 1, STEP)]), dtype=U64)
            _inverse = np.cumprod(np.concatenate([np.ones(1, U64), np.full(n - 1, U64(pow(int(STEP), -1, 1 << 64)))]), dtype=U64)
    return _powers, _inverse


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads 64 bits."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
        return x ^ (x >> U64(31))


def running(codes: np.ndarray) -> np.ndarray:
    """Running sums from which span_hashes() takes the hash of any span of the symbols with these codes in constant time."""
    powers, _ = _power_tables(len(codes) + 1)
    out = np.zeros(len(codes) + 1, U64)
    with np.errstate(over="ignore"):
        np.cumsum(codes * powers[: len(codes)], dtype=U64, out=out[1:])
    return out


def prefix_hashes(raw: np.ndarray) -> np.ndarray:
    return running(BYTE_CODE[raw])


def unpowered(n: int) -> np.ndarray:
    """What brings a difference of running sums that begins at each of the first n places down to its first power."""
    return _power_tables(n)[1][:n]


def span_hashes(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    _, inverse = _power_tables(len(sums))
    with np.errstate(over="ignore"):
        return mix((sums[end] - sums[start]) * inverse[start] + (end - start).astype(U64) * U64(0xD6E8FEB86659FD93))


def words_of(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of bytes other than ASCII white space that no document border cuts: (starts, ends, words before each document)."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    inside = ~SPACE[raw]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    border = offsets[:-1][(offsets[:-1] < len(raw))]
    first[border] = inside[border]
    border = border[border > 0] - 1
    last[border] = inside[border]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(start, offsets)


def word_hashes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash of each word `[^\\x20\\x09-\\x0D]+` with A-Z lower-cased, words before each row)."""
    raw, offsets = column_bytes(column)
    raw = LOWER[raw]
    start, end, before = words_of(raw, offsets)
    return span_hashes(prefix_hashes(raw), start, end), before


class HashTable:
    """Sorted 64-bit keys behind a directory of their leading bits: find() gives positions, -1 where absent."""

    def __init__(self, keys: np.ndarray):
        self.keys = keys
        self.bits = max(1, int(len(keys)).bit_length() + 1)
        self.first = np.searchsorted(keys >> U64(64 - self.bits), np.arange((1 << self.bits) + 1, dtype=U64)).astype(np.int32)
        self.depth = int(np.diff(self.first).max(initial=0))

    def find(self, query: np.ndarray) -> np.ndarray:
        out = np.full(len(query), -1, np.int64)
        if not len(self.keys):
            return out
        slot = (query >> U64(64 - self.bits)).astype(np.int64)
        at, stop = self.first[slot], self.first[slot + 1]
        todo = np.flatnonzero(at < stop)
        at, stop = at[todo], stop[todo]
        for _ in range(self.depth):
            hit = self.keys[at] == query[todo]
            out[todo[hit]] = at[hit]
            at = at + 1
            more = ~hit & (at < stop)
            todo, at, stop = todo[more], at[more], stop[more]
            if not len(todo):
                break
        return out


def arrow_ids(batch: pa.RecordBatch, name: str = "doc_id") -> pa.Array:
    return batch.column(name)
