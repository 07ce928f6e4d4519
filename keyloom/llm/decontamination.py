"""Benchmark passages in documents: q-gram lemma filtering in diagonal bands, then banded alignment.

Each benchmark item is cut into overlapping windows. A window occurs in a text if it can be turned into a piece of the
text with at most k edits, k a share of its length. If it does, the two have at least (length - q + 1 - k * q) q-grams
in common whose diagonals (place in text less place in window) differ by at most k; so shared q-grams are counted in
bands of diagonals that overlap by k, regions whose band holds enough are kept, and only those are aligned.
Characters are code points, in lower case.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, HashTable, documents, kept_and_text, mix, slices

Q = 10
BUDGET = 0.08
#: A verbatim excerpt of WINDOW + STRIDE - 1 characters of a longer item holds a whole window, wherever it begins.
WINDOW, STRIDE = 96, 16
#: Shorter items name nothing in particular; they are found verbatim only, where they begin and end as words do.
SHORTEST = 24
BAND = 16
#: Items are held by the workers in parts of at most so many characters; a larger benchmark takes several passes.
PART_CHARS = 8 << 20
#: Shared q-grams of one text that are counted at a time.
HITS = 1 << 20
POWERS = (U64(0x9E3779B97F4A7C15) ** np.arange(SHORTEST, dtype=U64)).astype(U64)


def lowered(text: str) -> str:
    """In lower case, code point by code point: the capital dotted I is the one that would become two."""
    return text.replace("\u0130", "i").lower()


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def gram_hashes(points: np.ndarray, q: int = Q) -> np.ndarray:
    """Hash of the q-gram at each place."""
    n = max(0, len(points) - q + 1)
    out = np.zeros(n, U64)
    wide = points.astype(U64)
    with np.errstate(over="ignore"):
        for k in range(q):
            out += wide[k : k + n] * POWERS[k]
    return mix(out)


@dataclass
class Patterns:
    """Windows of the items and an index of their q-grams."""

    items: list[int]
    texts: list[str]

    def __post_init__(self) -> None:
        self.window: list[tuple[int, str]] = []  # (item's place in items, window)
        self.short: dict[int, dict[str, list[int]]] = {}  # by length: the short items of each text
        for i, t in enumerate(self.texts):
            if len(t) < SHORTEST:
                if t.strip():
                    self.short.setdefault(len(t), {}).setdefault(t, []).append(i)
                continue
            starts = {*range(0, max(1, len(t) - WINDOW + 1), STRIDE), max(0, len(t) - WINDOW)}
            self.window += [(i, t[s : s + WINDOW]) for s in sorted(starts)]
        self.length = np.array([len(w) for _, w in self.window], np.int64)
        self.budget = np.minimum((self.length * BUDGET).astype(np.int64), (self.length - Q) // Q)
        self.need = self.length - Q + 1 - self.budget * Q
        grams = [gram_hashes(code_points(w)) for _, w in self.window]
        flat = np.concatenate(grams) if grams else np.zeros(0, U64)
        owner = np.repeat(np.arange(len(grams)), [len(g) for g in grams])
        place = np.concatenate([np.arange(len(g)) for g in grams]) if grams else np.zeros(0, np.int64)
        order = np.argsort(flat, kind="stable")
        keys, first, count = np.unique(flat[order], return_index=True, return_counts=True)
        self.owner, self.place, self.first, self.count = owner[order], place[order], first, count
        self.table = HashTable(keys)
        self.sought: dict[int, np.ndarray] = {}
        self.sieve = np.zeros(1 << 24, bool)
        self.sieve[(keys >> U64(40)).astype(np.int64)] = True

    def regions(self, grams: np.ndarray) -> list[tuple[int, int, int]]:
        """(window, first diagonal, last diagonal) of every band that holds enough shared q-grams."""
        at = np.flatnonzero(self.sieve[(grams >> U64(40)).astype(np.int64)])
        if not len(at):
            return []
        key = self.table.find(grams[at])
        at, key = at[key >= 0], key[key >= 0]
        if not len(at):
            return []
        count = self.count[key]
        codes, sums = np.zeros(0, np.int64), np.zeros(0, np.int64)
        part = np.cumsum(count) // HITS  # what many windows share is counted piece by piece
        for cut in np.split(np.arange(len(at)), np.flatnonzero(np.diff(part)) + 1):
            own = count[cut]
            hit = np.repeat(self.first[key[cut]], own) + np.arange(own.sum()) - np.repeat(np.cumsum(own) - own, own)
            window, diagonal = self.owner[hit], np.repeat(at[cut], own) - self.place[hit] + WINDOW
            k = self.budget[window]
            band = diagonal // BAND
            low = diagonal - band * BAND <= k  # also within reach of the band before
            window, band = np.concatenate([window, window[low]]), np.concatenate([band, band[low] - 1])
            code, n = np.unique(window << 40 | (band + 1), return_counts=True)
            codes, where = np.unique(np.concatenate([codes, code]), return_inverse=True)
            sums = np.bincount(where, np.concatenate([sums, n]), len(codes)).astype(np.int64)
        window, band = codes >> 40, (codes & ((1 << 40) - 1)) - 1
        enough = sums >= self.need[window]
        return [(w, b * BAND - WINDOW, b * BAND + BAND + int(self.budget[w]) - WINDOW) for w, b in zip(window[enough].tolist(), band[enough].tolist())]

    def verbatim(self, text: str, points: np.ndarray) -> list[tuple[int, int, int]]:
        """(item's place, start, end) of the short items that stand in the text as words or between words."""
        out = []
        for length, known in self.short.items():
            if length not in self.sought:
                self.sought[length] = np.sort(np.concatenate([gram_hashes(code_points(t), length) for t in known]))
            grams, keys = gram_hashes(points, length), self.sought[length]
            spot = np.searchsorted(keys, grams)
            spot[spot == len(keys)] = 0
            for a in np.flatnonzero(keys[spot] == grams).tolist():
                b = a + length
                joined = lambda i: 0 < i < len(text) and text[i - 1].isalnum() and text[i].isalnum()
                if not joined(a) and not joined(b):
                    out += [(i, a, b) for i in known.get(text[a:b], ())]
        return out


def aligned(patterns: list[str], regions: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Least edit distance of each pattern to a piece of its region, and that piece's start and end; all pairs step together."""
    n = len(patterns)
    rows, width = max(map(len, patterns)), max(map(len, regions))
    p = np.zeros((n, rows), np.uint32)
    r = np.full((n, width), 0xFFFFFFFF, np.uint32)
    for i, (a, b) in enumerate(zip(patterns, regions)):
        p[i, : len(a)] = code_points(a)
        r[i, : len(b)] = code_points(b)
    size = np.array([len(a) for a in patterns])
    limit = np.array([len(b) for b in regions])
    # cost * 2^20 + (2^20 - 1 - start): the least is the cheapest, then the latest start
    one, top = np.int64(1 << 20), np.int64((1 << 20) - 1)
    column = np.arange(width + 1, dtype=np.int64)
    beyond = column[None, :] > limit[:, None]
    row = np.where(beyond, np.int64(1) << 50, top - column[None, :])
    best = np.zeros((n, width + 1), np.int64)
    for i in range(rows):
        across = row[:, :-1] + np.where(r == p[:, i : i + 1], 0, one)
        new = row + one
        new[:, 1:] = np.minimum(new[:, 1:], across)
        new = np.minimum.accumulate(new - column * one, axis=1) + column * one
        row = np.where(beyond, np.int64(1) << 50, new)
        best[size == i + 1] = row[size == i + 1]
    end = best.argmin(1)
    value = best[np.arange(n), end]
    return value >> 20, top - (value & top), end


def leaks_in(texts: list[str], patterns: Patterns) -> list[list[tuple[int, int, int, int, int]]]:
    """For each text (item's place, start, end, windows found, least distance) of the items that occur in it."""
    out: list[list[tuple[int, int, int, int, int]]] = []
    found: list[list[tuple[int, int, int, int]]] = [[] for _ in texts]
    todo = []
    low = [lowered(t) for t in texts]
    for i, t in enumerate(low):
        points = code_points(t)
        found[i] += [(item, a, b, 0) for item, a, b in patterns.verbatim(t, points)]
        for w, first, last in patterns.regions(gram_hashes(points)):
            item, pattern = patterns.window[w]
            k = int(patterns.budget[w])
            a, b = max(0, first - k), min(len(t), last + len(pattern) + k)
            at = t.find(pattern, a, b)
            if at >= 0:
                found[i].append((item, at, at + len(pattern), 0))
            elif k and b > a:
                todo.append((i, item, pattern, a, t[a:b], k))
    for s in range(0, len(todo), 256):
        part = todo[s : s + 256]
        cost, start, end = aligned([x[2] for x in part], [x[4] for x in part])
        for (i, item, _, a, _, k), c, u, v in zip(part, cost.tolist(), start.tolist(), end.tolist()):
            if c <= k:
                found[i].append((item, a + u, a + v, c))
    for hits in found:
        by: dict[int, list[tuple[int, int, int, int]]] = {}
        for h in hits:
            by.setdefault(h[0], []).append(h)
        out.append([(item, min(h[1] for h in hs), max(h[2] for h in hs), len({h[1:3] for h in hs}), min(h[3] for h in hs)) for item, hs in sorted(by.items())])
    return out


def _parts(benchmark: DataFrame, item: str, text: str) -> Iterator[tuple[list[int], list[str]]]:
    """The items (ids, lowered texts) in parts of bounded size."""
    items = benchmark.where(F.col(text).isNotNull()).select(F.col(item).cast("long").alias("item"), F.col(text).alias("text"))
    total = items.agg(F.sum(F.length("text"))).first()[0] or 0
    passes = -(-total // PART_CHARS) or 1
    for n in range(passes):
        part = items.where(F.pmod(F.xxhash64("item", "text"), F.lit(passes)) == n).orderBy("item", "text").collect()
        yield [r[0] for r in part], [lowered(r[1]) for r in part]


def find_leaks(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """doc_id, item_id, start, end, n_windows, distance: a row for each item of which a window occurs in a document.

    start and end (code points, end exclusive) span all windows found. Null texts hold nothing, null and blank items are
    never found, items under SHORTEST only verbatim; a document that is repeated is reported as often, an item too."""
    source = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    kind = source.schema["key"].dataType.simpleString()
    names = ["key", "item_id", "start", "end", "n_windows", "distance"]
    out = None
    for part in _parts(benchmark, item, item_text):
        shared = docs.sparkSession.sparkContext.broadcast(part)

        def task(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            patterns = Patterns(*shared.value)
            for batch in slices(batches):
                rows, columns = [], [[], [], [], [], []]
                for i, hits in enumerate(leaks_in([t or "" for t in batch.column("text").to_pylist()], patterns)):
                    for place, a, b, windows, cost in hits:
                        rows.append(i)
                        for c, v in zip(columns, (patterns.items[place], a, b, windows, cost)):
                            c.append(v)
                yield pa.RecordBatch.from_arrays([batch.column("key").take(pa.array(rows, pa.int64())), *(pa.array(c, pa.int64()) for c in columns)], names)

        found = source.mapInArrow(task, f"key {kind}, item_id long, start long, end long, n_windows long, distance long").withColumnRenamed("key", key)
        out = found if out is None else out.unionByName(found)
    return out


def mark_leaks(docs: DataFrame, benchmark: DataFrame, keep: tuple[str, ...], text: str = "text", item: str = "item_id", item_text: str = "text", flat: bool = True) -> DataFrame:
    """The kept columns (flat=False: as one struct, kept) and n_leaks, the number of items of which a window occurs in the
    row's text, 0 for a null text. No row is moved, and of repeated rows each has its own."""
    source, kind, inside = kept_and_text(docs, keep, text)
    more = "" if inside else ", text string"
    now = source.withColumn("n_leaks", F.lit(0).cast("long"))
    for part in _parts(benchmark, item, item_text):
        shared = docs.sparkSession.sparkContext.broadcast(part)

        def task(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            patterns = Patterns(*shared.value)
            for batch in slices(batches, inside=inside):
                hits = leaks_in([t or "" for t in batch.column("text").to_pylist()], patterns)
                n = pa.array(np.asarray(batch.column("n_leaks")) + np.array([len(h) for h in hits]))
                sent = ["kept"] if inside else ["kept", "text"]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in sent), n], [*sent, "n_leaks"])

        now = now.select(*(["kept"] if inside else ["kept", "text"]), "n_leaks").mapInArrow(task, f"kept {kind}{more}, n_leaks long")
    return now.select("kept.*" if flat else "kept", "n_leaks")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_leaks(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
