"""Removal of every byte that a long string covers which also starts anywhere else, by suffix arrays.

A string of LENGTH bytes contains the gram of least hash among its grams, and equal strings contain it at the same
place: their anchor. A text's strings are dealt by their anchors: those that begin well before it meet all others with
the same bytes before it, the rest meet those with the same bytes after it. Equal stretches of text become one with a
count. What is left in a group is concatenated with its neighbours up to a bounded size, its suffix array is built, and
runs of suffixes whose common prefixes reach LENGTH are repeats. Groups too large for a task are first dealt again: the
strings that begin at about the same distance from the anchor have nearly all their bytes in common, and those decide.

The same with words for bytes finds the passages of over 50 words that several documents share.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, column_bytes, documents, mix, prefix_hashes, running, slices, span_hashes, unpowered, words_of, written
from .suffix_array import common_prefixes, suffix_array

LENGTH = 400
#: Words of a passage, and bytes that stand for a word where suffixes are sorted.
PASSAGE, WORD_BYTES = 51, 4
BLOCK_BYTES = 2 << 20
#: Bytes of stretches for a task that sorts suffixes.
TASK_BYTES = 4 << 20
LARGE_GROUP = 20_000
#: Starts at so many distances from an anchor are dealt together when a large group is dealt again.
NEAR = 16
BLOOM_BITS = 1 << 26


def symbols(column: pa.Array, words: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(running sums of the symbols' codes, symbols before each text, bytes that stand for them): bytes, or words of 28 bits each."""
    raw, offsets = column_bytes(column)
    sums = prefix_hashes(raw)
    if not words:
        return sums, offsets, raw
    start, end, before = words_of(raw, offsets)
    code = span_hashes(sums, start, end)
    digits = [(code >> U64(7 * k)).astype(np.uint8) & 127 for k in range(WORD_BYTES)]
    return running(code), before, np.stack(digits, 1).reshape(-1)


def anchors(sums: np.ndarray, offsets: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, anchor, first start, last start) of the strings of all texts: each start has one anchor, the leftmost gram of least hash."""
    gram = max(4, length // 8)
    window = length - gram + 1
    total = len(sums) - 1
    n = total - gram + 1
    if n < window:
        none = np.zeros(0, np.int64)
        return none, none, none, none
    with np.errstate(over="ignore"):  # leading bits order the grams
        value = (sums[gram : gram + n] - sums[:n]) * unpowered(n) * U64(0xD6E8FEB86659FD93)
    full = -(-n // window) * window
    padded = np.full(full, ~U64(0))
    np.bitwise_or(value & ~U64((1 << 28) - 1), np.arange(n, dtype=U64), out=padded[:n])
    rows = padded.reshape(-1, window)
    left = np.minimum.accumulate(rows, 1).reshape(-1)
    right = np.minimum.accumulate(rows[:, ::-1], 1)[:, ::-1].reshape(-1)
    starts = n - window + 1
    at = (np.minimum(right[:starts], left[window - 1 : window - 1 + starts]) & U64((1 << 28) - 1)).astype(np.int64)
    size = np.maximum(np.diff(offsets) - length + 1, 0)  # starts of each text
    text = np.repeat(np.arange(len(size)), size)
    start = np.arange(len(text)) + np.repeat(offsets[:-1] - np.cumsum(size) + size, size)
    at = at[start]
    fresh = np.ones(len(at), bool)
    fresh[1:] = (at[1:] != at[:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(fresh)
    last = np.append(first[1:], len(at)) - 1
    return text[first], at[first], start[first], start[last] if len(first) else first


def stretches(sums: np.ndarray, offsets: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, key, stretch, first start in its text, number of starts): where the strings of all texts are dealt to, and a hash of the
    symbols that they span."""
    text, anchor, first, last = anchors(sums, offsets, length)
    half = length // 2
    early, late = first <= anchor - half, last > anchor - half
    a, f, t = anchor[early], first[early], np.minimum(last, anchor - half)[early]
    b, g, u = anchor[late], np.maximum(first, anchor - half + 1)[late], last[late]
    row = np.concatenate([text[early], text[late]])
    key = np.concatenate([span_hashes(sums, a - half, a) ^ U64(0x5BF0A8B145769231), span_hashes(sums, b, b + half)])
    at, count, mark = np.concatenate([f, g]), np.concatenate([t - f, u - g]) + 1, np.concatenate([a - f, b - g + (1 << 20)])
    with np.errstate(over="ignore"):
        stretch = mix(span_hashes(sums, at, at + count - 1 + length) + mark.astype(U64) * U64(0x9E3779B97F4A7C15))
    return row, key, stretch, at - offsets[row], count


def _occurrences(docs: DataFrame, length: int, words: bool = False, only: np.ndarray | None = None) -> DataFrame:
    """docs: (th, size, text). A row for each stretch of each text and where it begins in it; only: a filter of their keys."""
    shared = None if only is None else docs.sparkSession.sparkContext.broadcast(only)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sums, offsets, _ = symbols(batch.column("text"), words)
            row, key, stretch, at, count = stretches(sums, offsets, length)
            if shared is not None:
                own = passes(shared.value, key)
                row, key, stretch, at, count = row[own], key[own], stretch[own], at[own], count[own]
            order = np.lexsort((stretch, row))
            row, stretch = row[order], stretch[order]
            fresh = np.ones(len(row), bool)
            fresh[1:] = (row[1:] != row[:-1]) | (stretch[1:] != stretch[:-1])
            first = np.flatnonzero(fresh)
            one, take = order[first], pa.array(row[first])
            lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(row)).astype(np.int32)), pa.array(at[order].astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column("th").take(take), batch.column("size").take(take), pa.array(key[one].view(np.int64)), pa.array(stretch[first].view(np.int64)), pa.array(count[one].astype(np.int32)), lists], ["th", "size", "key", "stretch", "starts", "places"])

    return docs.mapInArrow(task, "th long, size int, key long, stretch long, starts int, places array<int>")


def _common_keys(docs: DataFrame, length: int, words: bool) -> DataFrame:
    """(key) of the groups that several stretches may be in; each worker sends a key of its texts at most twice."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def flushed() -> pa.RecordBatch:
            key, n = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(np.minimum(n, 2).astype(np.int32))], ["key", "n"])

        for batch in slices(batches):
            sums, offsets, _ = symbols(batch.column("text"), words)
            held.append(stretches(sums, offsets, length)[1])
            size += len(sums)
            if size > 8_000_000:
                yield flushed()
                size = 0
        if held:
            yield flushed()

    return docs.select("text").mapInArrow(task, "key long, n int").groupBy("key").agg(F.sum("n").alias("n")).where("n > 1").select("key")


def bloom(keys: DataFrame) -> np.ndarray:
    """A filter of a fixed size over the keys; it only spares work."""
    slot = F.pmod("key", F.lit(BLOOM_BITS))
    bits = keys.select(slot.alias("slot")).groupBy(F.expr("bitmap_bucket_number(slot + 1)").alias("b")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(slot + 1))").alias("bits")).toArrow()
    flat = np.zeros(BLOOM_BITS // 8 + 4096, np.uint8)
    for b, part in zip(bits.column("b").to_pylist(), bits.column("bits").to_pylist()):
        flat[(b - 1) * 4096 : b * 4096] = np.frombuffer(part, np.uint8)
    return flat


def passes(flat: np.ndarray, key: np.ndarray) -> np.ndarray:
    slot = key.view(np.int64) % BLOOM_BITS
    return (flat[slot >> 3] >> (slot & 7).astype(np.uint8) & 1).astype(bool)


def _contents(docs: DataFrame, keys: DataFrame, length: int, words: bool = False) -> DataFrame:
    """(key, stretch, content) of the stretches with these keys; a Bloom filter keeps most others in the workers."""
    shared, step = docs.sparkSession.sparkContext.broadcast(bloom(keys)), WORD_BYTES if words else 1

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = set()
        for batch in slices(batches):
            (sums, offsets, content), found = symbols(batch.column("text"), words), ([], [], [])
            row, key, stretch, at, count = stretches(sums, offsets, length)
            own = np.flatnonzero(passes(shared.value, key))
            low = (offsets[row] + at)[own]
            for k, s, a, b in zip(key[own].tolist(), stretch[own].tolist(), (low * step).tolist(), ((low + count[own] - 1 + length) * step).tolist()):
                if (k, s) not in seen:
                    seen.add((k, s))
                    found[0].append(k), found[1].append(s), found[2].append(content[a:b].tobytes())
            if found[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.array(found[0], U64).view(np.int64)), pa.array(np.array(found[1], U64).view(np.int64)), pa.array(found[2], pa.binary())], ["key", "stretch", "content"])

    return docs.mapInArrow(task, "key long, stretch long, content binary")


def repeats_in(contents: list[bytes], times: np.ndarray, length: int, step: int = 1, owners: np.ndarray | None = None) -> list[list[tuple[int, int]]]:
    """Of stretches that occur so many times each: runs (first, last) of starts whose string occurs twice or more.

    length and starts are in symbols of `step` bytes. owners: a text of each stretch; then a string must occur in two texts,
    and times are those of texts."""
    size = np.array([len(c) for c in contents], np.int64)
    begin = np.cumsum(size + 1) - size - 1
    text = np.zeros(int(size.sum()) + len(size), np.uint8)
    flat = np.frombuffer(b"\0".join(contents) + b"\0", np.uint8)
    text[:] = np.where(flat == 255, 255, flat + 1)  # UTF-8 has no byte 255
    text[begin + size] = 0
    owner = np.repeat(np.arange(len(size)), size + 1)
    place = np.arange(len(text)) - begin[owner]
    inside = (place <= size[owner] - length * step) & (place % step == 0)
    order = suffix_array(text, length * step)
    order = order[inside[order]]
    if not len(order):
        return [[] for _ in contents]
    same = common_prefixes(text, order, length * step) >= length * step
    same[0] = False
    group = np.cumsum(~same) - 1
    if owners is None:
        good = np.bincount(group, times[owner[order]]) >= 2
    else:
        first, own = np.flatnonzero(~same), owners[owner[order]]
        good = (np.maximum.reduceat(times[owner[order]], first) >= 2) | (np.minimum.reduceat(own, first) != np.maximum.reduceat(own, first))
    hit = np.sort(order[good[group]])
    out: list[list[tuple[int, int]]] = [[] for _ in contents]
    edge = np.flatnonzero(np.diff(hit) != step) + 1
    for a, b in zip(np.concatenate([[0], edge]).tolist() if len(hit) else [], [*edge.tolist(), len(hit)]):
        o = owner[hit[a]]
        out[o].append((int(hit[a] - begin[o]) // step, int(hit[b - 1] - begin[o]) // step))
    return out


def _repeats(stretched: DataFrame, length: int, words: bool) -> DataFrame:
    """stretched: (key, stretch, times, owner, content), sorted by key within partitions -> runs of repeated starts."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], tuple[int, int, bytes]] = {}
        size, now = 0, None

        def flushed() -> pa.RecordBatch:
            times, owner, content = zip(*held.values())
            found = repeats_in(list(content), np.array(times, np.int64), length, WORD_BYTES if words else 1, np.array(owner, np.int64) if words else None)
            rows = [(k, s, a, b) for (k, s), runs in zip(held, found) for a, b in runs]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names) if rows else pa.RecordBatch.from_arrays([pa.array([], t) for t in kinds], names)

        for batch in batches:
            for key, stretch, *rest in zip(*(batch.column(c).to_pylist() for c in ("key", "stretch", "times", "owner", "content"))):
                if key != now and size > BLOCK_BYTES:
                    yield flushed()
                    held.clear()
                    size = 0
                now = key
                if (key, stretch) not in held:
                    held[key, stretch] = tuple(rest)
                    size += len(rest[-1])
        if held:
            yield flushed()

    kinds, names = [pa.int64(), pa.int64(), pa.int32(), pa.int32()], ["key", "stretch", "a", "b"]
    return stretched.mapInArrow(task, "key long, stretch long, a int, b int")


def _spread(stretched: DataFrame) -> DataFrame:
    """Groups together, in as many tasks as their bytes ask for."""
    parts = -(-(stretched.agg(F.sum(F.octet_length("content"))).first()[0] or 0) // TASK_BYTES) or 1
    return stretched.repartition(parts, "key").sortWithinPartitions("key")


def _pieces(stretched: DataFrame, length: int, words: bool) -> DataFrame:
    """Large groups dealt again: key, stretch, times, owner, from, key2, stretch2, starts, content of the starts at NEAR neighbouring
    distances before an anchor. The symbols that all those strings have make the new key."""
    step = WORD_BYTES if words else 1

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "content"):
            raw, offsets = column_bytes(batch.column("content"))
            sums = running(mix(np.ascontiguousarray(raw).view(np.uint32).astype(U64))) if words else prefix_hashes(raw)
            offsets = offsets // step
            row, place, first, last = anchors(sums, offsets, length)
            least = (place - last) // NEAR
            n = (place - first) // NEAR - least + 1
            one = np.repeat(np.arange(len(row)), n)
            near = least[one] + np.arange(len(one)) - np.repeat(np.cumsum(n) - n, n)
            same = place[one] - near * NEAR
            low, high, rows = np.maximum(first[one], same - NEAR + 1), np.minimum(last[one], same), row[one]
            place, begin = place[one], offsets[rows]
            with np.errstate(over="ignore"):
                key = mix(span_hashes(sums, same, same - NEAR + 1 + length) + near.astype(U64) * U64(0x9E3779B97F4A7C15))
                stretch = mix(span_hashes(sums, low, high + length) + (near << 20 | place - low).astype(U64) * U64(0x9E3779B97F4A7C15))
            content = [raw[u:v].tobytes() for u, v in zip((low * step).tolist(), ((high + length) * step).tolist())]
            take = pa.array(rows, pa.int64())
            own = [batch.column(c).take(take) for c in ("key", "stretch", "times", "owner")]
            new = [pa.array((low - begin).astype(np.int32)), pa.array(key.view(np.int64)), pa.array(stretch.view(np.int64)), pa.array((high - low + 1).astype(np.int32)), pa.array(content, pa.binary())]
            yield pa.RecordBatch.from_arrays([*own, *new], ["key", "stretch", "times", "owner", "from", "key2", "stretch2", "starts", "content"])

    return stretched.select("key", "stretch", "times", "owner", "content").mapInArrow(task, "key long, stretch long, times long, owner long, from int, key2 long, stretch2 long, starts int, content binary")


def _repeats_of_large(stretched: DataFrame, length: int, words: bool) -> DataFrame:
    """The same for groups of any size: dealt again by a longer context, then by suffix sorting, too."""
    each = written(_pieces(stretched.dropDuplicates(["key", "stretch"]), length, words), "pieces")
    times = F.when(F.min("owner") == F.max("owner"), F.max("times")).otherwise(F.sum("times")) if words else F.sum("times")
    one = written(each.groupBy("key2", "stretch2").agg(times.alias("times"), F.min("owner").alias("owner"), F.first("content").alias("content")), "pieces")
    runs = _repeats(_spread(one.select(F.col("key2").alias("key"), F.col("stretch2").alias("stretch"), "times", "owner", "content")), length, words)
    runs = runs.withColumnsRenamed({"key": "key2", "stretch": "stretch2"})
    return each.select("key", "stretch", "from", "key2", "stretch2").join(runs, ["key2", "stretch2"]).select("key", "stretch", (F.col("from") + F.col("a")).alias("a"), (F.col("from") + F.col("b")).alias("b"))


def repeated_runs(docs: DataFrame, length: int = LENGTH, large: int = LARGE_GROUP, words: bool = False) -> DataFrame:
    """docs: (th, size, text) -> (th, size, runs): the runs (first symbol, end) that repeated strings cover, of each distinct text that has any.

    words: strings are of so many words, and repeat only if two rows of docs have them."""
    only = bloom(_common_keys(docs, length, words)) if words else None
    found = written(_occurrences(docs, length, words, only), "stretches")
    groups = found.groupBy("key").agg(F.sum(F.size("places")).alias("n"), F.min("stretch").alias("a"), F.max("stretch").alias("b")).where("n > 1")
    shared = written(found.join(groups.select("key", (F.col("a") != F.col("b")).alias("mixed")), "key"), "shared")
    times = F.count("*") if words else F.sum(F.size("places"))
    counted = written(shared.groupBy("key", "stretch", "mixed", "starts").agg(times.alias("times"), F.min("th").alias("owner")), "counted")
    whole = counted.where("times > 1").select("key", "stretch", F.lit(0).alias("a"), (F.col("starts") - 1).alias("b"))
    mixed = counted.where("mixed")
    size = mixed.groupBy("key").agg(F.count("*").alias("members"))
    contents = _contents(docs, size.select("key"), length, words)
    members = written(mixed.select("key", "stretch", "times", "owner").join(size, "key").join(contents, ["key", "stretch"]), "members")
    runs = _repeats(_spread(members.where(F.col("members") <= large).drop("members")), length, words)
    big = members.where(F.col("members") > large).drop("members")
    if not big.isEmpty():
        runs = runs.unionByName(_repeats_of_large(big, length, words))
    once = mixed.where("times = 1").select("key", "stretch")
    runs = whole.unionByName(runs.join(once, ["key", "stretch"], "left_semi"))
    placed = shared.select("th", "size", "key", "stretch", "places").distinct().join(runs, ["key", "stretch"])
    spans = placed.select("th", "size", F.explode("places").alias("p"), "a", "b").select("th", "size", F.struct((F.col("p") + F.col("a")).alias("a"), (F.col("p") + F.col("b") + length).alias("b")).alias("run"))
    return spans.groupBy("th", "size").agg(F.collect_list("run").alias("runs"))


def merged(spans: list[dict] | None) -> list[list[int]]:
    """Maximal runs (first, end) that the spans cover together."""
    out: list[list[int]] = []
    for a, b in sorted((s["a"], s["b"]) for s in spans or ()):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def without_repeats(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), length: int = LENGTH, large: int = LARGE_GROUP, passage: int | None = PASSAGE) -> DataFrame:
    """The kept columns, n_bytes, n_removed, n_spans, kept_sha256, kept_text, n_passages and passage_words of each row.

    Null texts are empty, texts under `length` bytes lose nothing, each of several equal texts of at least that many
    loses all. Bytes are removed as they are, so kept_text (binary) may cut a character. n_passages counts the maximal runs,
    and passage_words the words, that strings of `passage` words cover which another row has, too; nothing of them is removed
    but what the bytes ask for. passage=None looks for none."""
    source = docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("kept"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    source = source.withColumn("th", F.xxhash64("text")).withColumn("size", F.octet_length("text"))
    inputs = source.select("th", "size", "text")
    joined = source.join(repeated_runs(inputs, length, large), ["th", "size"], "left")
    if passage is not None:
        joined = joined.join(repeated_runs(inputs, passage, large, True).withColumnRenamed("runs", "shared"), ["th", "size"], "left")
    else:
        joined = joined.withColumn("shared", F.lit(None).cast("array<struct<a:int,b:int>>"))
    names = ["n_bytes", "n_removed", "n_spans", "kept_sha256", "kept_text", "n_passages", "passage_words"]

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows = []
            for t, spans, shared in zip(*(batch.column(c).to_pylist() for c in ("text", "runs", "shared"))):
                raw, gone, passages = t.encode(), merged(spans), merged(shared)
                cuts = [0, *(x for m in gone for x in m), len(raw)]
                left = b"".join(raw[a:b] for a, b in zip(cuts[::2], cuts[1::2]))
                rows.append((len(raw), len(raw) - len(left), len(gone), hashlib.sha256(left).hexdigest(), left, len(passages), sum(b - a for a, b in passages)))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column("kept"), *(pa.array(c, k) for c, k in zip(zip(*rows), kinds))], ["kept", *names])

    kept = source.schema["kept"].dataType.simpleString()
    out = joined.select("kept", "text", "runs", "shared").mapInArrow(task, f"kept {kept}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_text binary, n_passages long, passage_words long")
    return out.select("kept.*", *names)


def op7_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return without_repeats(documents(spark, sf_dir)).drop("kept_text")
