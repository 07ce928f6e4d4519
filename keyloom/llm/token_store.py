"""Token ids in binary shards, each with a minimal perfect hash index for access by key.

encode -> raw little-endian ids, in ascending key order, in shards of bounded size. A shard ends in an
index: a minimal perfect hash sends each key to a slot, the slot holds the key's fingerprint and the
place of its ids, so one access costs a few bit tests and two reads, whatever the shard's size.

File: payload ids | keys | repeats | level sizes | level bits | slot fingerprints | slot starts | slot lengths | footer.
"""

from __future__ import annotations

import io
import os
import re
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import U64, cached, documents, filesystem, mix, slices, workspace, written

MAGIC = b"KLTOKEN1"
FOOTER = struct.Struct("<8s7Q")
GAMMA, LEVELS = 2.0, 40


# ---- minimal perfect hash


class PerfectHash:
    """Levels of bit arrays: a key takes the first level where no other key met its bit; its slot is the rank of that bit."""

    def __init__(self, sizes: np.ndarray, bits: np.ndarray):
        self.sizes, self.bits = sizes.astype(np.int64), bits
        self.base = np.concatenate([[0], np.cumsum(self.sizes)])
        flat = np.unpackbits(bits, bitorder="little")[: self.base[-1]]
        self.flat = flat.astype(bool)
        self.rank = np.concatenate([[0], np.cumsum(flat, dtype=np.int64)])

    @staticmethod
    def _place(hashes: np.ndarray, level: int, size: int) -> np.ndarray:
        with np.errstate(over="ignore"):
            return (mix(hashes + U64(level + 1) * U64(0x9E3779B97F4A7C15)) % U64(size)).astype(np.int64)

    @classmethod
    def build(cls, hashes: np.ndarray) -> PerfectHash:
        """hashes: distinct 64-bit values."""
        sizes, arrays, rest = [], [], hashes
        while len(rest):
            if len(sizes) >= LEVELS:
                raise ValueError("keys are not distinct")
            size = int(len(rest) * GAMMA) + 64
            at = cls._place(rest, len(sizes), size)
            alone = np.bincount(at, minlength=size) == 1
            sizes.append(size)
            arrays.append(alone)
            rest = rest[~alone[at]]
        flat = np.concatenate(arrays) if arrays else np.zeros(0, bool)
        return cls(np.array(sizes, np.int64), np.packbits(flat, bitorder="little"))

    def slot(self, hashes: np.ndarray) -> np.ndarray:
        """Slot of each hash; of a hash that was not built in, any slot or -1."""
        out, rest = np.full(len(hashes), -1, np.int64), np.arange(len(hashes))
        for level, size in enumerate(self.sizes):
            if not len(rest):
                break
            at = self.base[level] + self._place(hashes[rest], level, int(size))
            hit = self.flat[at]
            out[rest[hit]] = self.rank[at[hit]]
            rest = rest[~hit]
        return out


def key_hashes(keys: np.ndarray, repeats: np.ndarray) -> np.ndarray:
    """A key's hash; repeats tells the rows of one key apart (0, 1, ... in file order)."""
    with np.errstate(over="ignore"):
        return mix(mix(keys.astype(np.int64).view(U64) + U64(0xA0761D6478BD642F)) ^ (repeats.astype(U64) * U64(0xE7037ED1A0B428DB)))


def fingerprints(hashes: np.ndarray) -> np.ndarray:
    return (mix(hashes ^ U64(0x8EBC6AF09C88C6E3)) >> U64(32)).astype(np.uint32)


# ---- one shard


class ShardWriter:
    """Streams payload to a file and ends it with the index. Null keys are held as the smallest long and flagged."""

    def __init__(self, uri: str, width: int):
        fs, path = filesystem(uri)
        fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
        self.uri, self.out, self.width = uri, fs.open_output_stream(path), width
        self.keys: list[int | None] = []
        self.lengths: list[int] = []
        self.bytes = 0

    def add(self, key: int | None, payload: bytes) -> None:
        self.keys.append(key)
        self.lengths.append(len(payload) // self.width)
        self.bytes += len(payload)
        self.out.write(payload)

    def close(self) -> dict:
        null = np.array([k is None for k in self.keys], bool)
        keys = np.array([-(1 << 63) if k is None else k for k in self.keys], np.int64)
        length = np.array(self.lengths, np.int64)
        start = np.cumsum(length) - length
        repeats = np.zeros(len(keys), np.int64)
        order = np.lexsort((np.arange(len(keys)), keys, null))
        fresh = np.ones(len(keys), bool)
        fresh[1:] = (keys[order][1:] != keys[order][:-1]) | (null[order][1:] != null[order][:-1])
        run = np.flatnonzero(fresh)
        repeats[order] = np.arange(len(keys)) - np.repeat(run, np.diff([*run, len(keys)]))
        repeats |= null.astype(np.int64) << 62
        hashes = key_hashes(keys, repeats)
        table = PerfectHash.build(hashes)
        slot = table.slot(hashes)
        prints, at, size = np.zeros(len(keys), np.uint32), np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        prints[slot], at[slot], size[slot] = fingerprints(hashes), start, length
        parts = [x.tobytes() for x in (keys, repeats, table.sizes, table.bits, prints, at, size)]
        self.out.write(b"".join(parts))
        self.out.write(FOOTER.pack(MAGIC, self.bytes, len(keys), len(table.sizes), len(table.bits), self.width, sum(map(len, parts)), 0))
        self.out.close()
        return {"path": self.uri, "n_docs": len(keys), "n_ids": int(length.sum())}


class ShardReader:
    """Random access to a shard: the index is read once, ids by range."""

    def __init__(self, uri: str):
        fs, path = filesystem(uri)
        self.file = fs.open_input_file(path)
        size = self.file.size()
        magic, self.payload, n, levels, bits, self.width, index, _ = FOOTER.unpack(self.file.read_at(FOOTER.size, size - FOOTER.size))
        if magic != MAGIC:
            raise ValueError(f"not a token shard: {uri}")
        raw = io.BytesIO(self.file.read_at(index, self.payload))
        take = lambda kind, k: np.frombuffer(raw.read(k * np.dtype(kind).itemsize), kind)
        self.keys, self.repeats = take(np.int64, n), take(np.int64, n)
        self.table = PerfectHash(take(np.int64, levels), take(np.uint8, bits))
        self.prints, self.start, self.length = take(np.uint32, n), take(np.int64, n), take(np.int64, n)

    def locate(self, keys: np.ndarray, repeats: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(found, first id, number of ids) of each key. An absent key passes the fingerprint test once in 2^32 times."""
        hashes = key_hashes(keys, np.zeros(len(keys), np.int64) if repeats is None else repeats)
        slot = self.table.slot(hashes)
        found = slot >= 0
        found[found] = self.prints[slot[found]] == fingerprints(hashes[found])
        slot = np.where(found, slot, 0)
        none = np.zeros(len(keys), np.int64)
        return found, self.start[slot] if len(self.start) else none, self.length[slot] if len(self.start) else none

    def ids(self, key: int, repeat: int = 0) -> np.ndarray | None:
        found, start, length = self.locate(np.array([key]), np.array([repeat]))
        return self.read(int(start[0]), int(length[0])) if found[0] else None

    def read(self, start: int, length: int) -> np.ndarray:
        return np.frombuffer(self.file.read_at(length * self.width, start * self.width), f"<u{self.width}")


# ---- the encoder


class MemoEncoder:
    """Encodes texts with the tokenizers library, asking it once for each piece that begins at a space or line break.

    The byte-level pre-tokeniser always cuts before a space or line break that is not one of several in a row, so a
    piece's ids don't depend on its surroundings and can be kept; it also cuts between a letter and a full stop or
    comma. New pieces go to the library many at a time, as one text; their ids part where a token begins with the space
    or is the line break. A text with two spaces or line breaks in a row or a special token goes to the library as a
    whole, and so does every text if the file's pre-tokeniser is another one.
    """

    def __init__(self, path: str, kept: int = 1_000_000):
        import json

        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        about = json.loads(self.tokenizer.to_str())
        pre = about["pre_tokenizer"] or {}
        self.by_piece = about["normalizer"] is None and pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space", True)
        special = [t["content"] for t in about["added_tokens"]]
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.kind = f"<u{self.width}"
        self.memo: dict[str, bytes] = {}
        self.kept = kept
        self.begins = np.zeros(1 + max(self.tokenizer.get_vocab().values(), default=0), bool)
        for token, i in self.tokenizer.get_vocab().items():
            self.begins[i] = token.startswith("\u0120")  # the space's stand-in
        self.breaks = np.zeros_like(self.begins)
        self.stops: dict[str, bytes] = {}
        if self.by_piece:
            ids = self.tokenizer.encode("\n", add_special_tokens=False).ids
            self.breaks[ids] = len(ids) == 1
            self.stops = dict(zip(".,", self.alone([".", ","])))
        self.special = special

    def whole(self, text: str) -> bool:
        return "  " in text or "\n\n" in text or any(x in text for x in self.special)

    def packed(self, encoding) -> bytes:
        return np.array(encoding.ids, self.kind).tobytes()

    def alone(self, texts: list[str]) -> list[bytes]:
        return [self.packed(e) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, new: set[str]) -> None:
        """new: pieces; those that follow a space are given without it."""
        stems, lines, later, stops = set(), [], [], self.stops
        for p in new:
            if p[0] == "\n":
                lines.append(p[1:])
            elif p[-1] in stops and p[-2:-1].isalpha():
                stems.add(p[:-1])
                later.append(p)
            else:
                stems.add(p)
        memo = self.memo
        memo.update(self._parted(list(stems.difference(memo)), " ", self.begins))
        memo.update(("\n" + p, ids) for p, ids in self._parted(lines, "\n", self.breaks))
        memo.update([(p, memo[p[:-1]] + stops[p[-1]]) for p in later])

    def _parted(self, new: list[str], before: str, begins: np.ndarray) -> Iterator[tuple[str, bytes]]:
        """Each part and its ids when a space or line break stands before it, which the ids include."""
        for a in range(0, len(new), 2048):
            part = new[a : a + 2048]
            ids = np.array(self.tokenizer.encode_batch_fast([before + before.join(part)], add_special_tokens=False)[0].ids, np.int64)
            cut = np.flatnonzero(begins[ids])
            if len(cut) != len(part):  # can't be told apart
                yield from zip(part, self.alone([before + p for p in part]))
                continue
            raw = ids.astype(self.kind).tobytes()
            cut = (np.append(cut, len(ids)) * self.width).tolist()
            yield from zip(part, map(raw.__getitem__, map(slice, cut, cut[1:])))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian ids of each text, self.width bytes each."""
        if not self.by_piece:
            return self.alone(texts)
        cut = [None if self.whole(t) else t.replace("\n", " \n").split(" ") for t in texts]
        heads = self.alone([t if c is None else c[0] for t, c in zip(texts, cut)])
        used = set().union(*(c[1:] for c in cut if c))
        if len(self.memo) > self.kept:  # what this call needs stays
            self.memo = {p: self.memo[p] for p in used.intersection(self.memo)}
        new = used.difference(self.memo)
        if "" in new:  # a space that ends its text
            new.discard("")
            self.memo[""] = self.alone([" "])[0]
        self._learn(new)
        get = self.memo.__getitem__
        return [h if c is None or len(c) == 1 else h + b"".join(map(get, c[1:])) for h, c in zip(heads, cut)]


def encoder_of(path: str) -> MemoEncoder:
    """One encoder a worker process, kept between tasks."""
    return cached(f"encoder {path}", lambda: MemoEncoder(path))


# ---- the operator


def write_store(docs: DataFrame, root: str, vocabulary: str, key: str = "doc_id", text: str = "text", end_id: int = 0, shard_bytes: int = 64 << 20) -> DataFrame:
    """Write the ids of every text below root, in ascending key order; return the manifest, a row a shard:
    path, n_docs, n_ids, start (ids of all shards before it).

    Null texts are empty (the end id alone), null keys come first, rows of one key follow the hash of their text.
    A lost task is written anew under another name; only files in the manifest count. Other columns are ignored.
    """

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, seq, writer = encoder_of(vocabulary), TaskContext.get().partitionId(), 0, None
        end = np.array([end_id], f"<u{encoder.width}").tobytes()

        def closed() -> pa.RecordBatch:
            return pa.RecordBatch.from_pylist([writer.close() | {"part": part, "seq": seq}], schema=fields)

        for batch in slices(batches, limit=2 << 20, caching=True):
            texts = ["" if t is None else t for t in batch.column("text").to_pylist()]
            for k, ids in zip(batch.column("key").to_pylist(), encoder.encode(texts)):
                if writer is not None and writer.bytes + len(ids) > shard_bytes and writer.bytes:
                    yield closed()
                    writer, seq = None, seq + 1
                if writer is None:
                    writer = ShardWriter(f"{root}/shards/{part:06d}-{seq:04d}-{uuid.uuid4().hex[:12]}.ids", encoder.width)
                writer.add(k, ids + end)
        if writer is not None:
            yield closed()

    fields = pa.schema([("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("part", pa.int64()), ("seq", pa.int64())])
    rows = docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text")).withColumn("tie", F.xxhash64("text"))
    rows = rows.repartitionByRange("key", "tie").sortWithinPartitions("key", "tie").select("key", "text")
    shards = written(rows.mapInArrow(task, "path string, n_docs long, n_ids long, part long, seq long"), "shards")
    before = Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)
    return shards.withColumn("start", F.coalesce(F.sum("n_ids").over(before), F.lit(0).cast("long"))).select("path", "n_docs", "n_ids", "start")


def read_store(manifest: DataFrame) -> DataFrame:
    """Look every stored key up again: doc_id, start, n_tokens, ids_crc32, in shard order within a task."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, first in zip(batch.column("path").to_pylist(), batch.column("start").to_pylist()):
                shard = ShardReader(path)
                found, start, length = shard.locate(shard.keys, shard.repeats)
                if not found.all():
                    raise ValueError(f"{path}: index and keys disagree")
                crc = np.zeros(len(start), np.int64)
                for a in range(0, len(start), 4096):
                    b = min(a + 4096, len(start))
                    low, high = int(start[a]), int(start[b - 1] + length[b - 1])
                    ids = shard.read(low, high - low).astype("<u4")
                    for i in range(a, b):
                        crc[i] = zlib.crc32(ids[start[i] - low : start[i] - low + length[i]])
                null = (shard.repeats >> 62) & 1 == 1
                for a in range(0, len(start), 20_000):
                    part = slice(a, a + 20_000)
                    yield pa.RecordBatch.from_arrays([pa.array(shard.keys[part], mask=null[part]), pa.array(first + start[part]), pa.array(length[part]), pa.array(crc[part])], ["doc_id", "start", "n_tokens", "ids_crc32"])

    n = max(1, min(manifest.count(), 10_000))
    return manifest.select("path", "start").repartition(n).mapInArrow(task, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op5_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyloom import _tokenizer_assets

    manifest = write_store(documents(spark, sf_dir), workspace(spark, "tokens"), _tokenizer_assets.path("byte_bpe_50k.json"))
    return read_store(written(manifest, "manifest"))
