"""Exact Jaccard self-join of documents on word shingles, as a blocked sparse product of the document by shingle matrix.

Rows with equal shingle sets become one node. Of each row only the columns in its size-derived prefix are multiplied
first: two rows that are similar enough share a column there, whatever order all rows put their columns in. Rare
columns come first, by tables of frequent columns and words that are bounded by the share that makes one frequent. In
each column the rows are paired with one of them, so the number of pairs is linear in the entries; a few rounds take
other centres for rows that are still apart, and what a column then still holds in different components meets in full, tile
by tile, so that no link is lost. Pairs are discarded by the bounds that follow from their sizes and from block sums of
their rows, in more blocks the larger the row is; what is left is multiplied out in blocks of rows that share a left
side. Links are counted last: they lie within components, whose rows are multiplied out tile by tile.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, HashTable, documents, mix, slices, word_hashes, written
from .components import components

WORDS, NUMERATOR, DENOMINATOR = 4, 85, 100
#: A column is frequent if it makes up this share of all entries; so there are at most 2^21 of them.
FREQUENT = 2.0**-21
BLOOM_BITS = 1 << 26
#: A row's entries are summed up in at least so many blocks of columns, and in a block for every two to four entries.
BLOCKS = 256
CENTRES = 2
TILE = 1024
#: Links are counted among at most about so many rows and entries at once.
LINK_ROWS, LINK_ENTRIES = 1024, 1 << 20


def shingle_sets(column: pa.Array, size: int = WORDS, levels=None) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
    """(sorted distinct hashes of each row's shingles, their commonness, hashes of all words).

    Fewer words than size make one shingle, no word none. levels: what each word adds to a shingle's commonness."""
    word, before = word_hashes(column)
    count = np.diff(before)
    level = np.zeros(len(word), np.int64) if levels is None else levels(word)
    with np.errstate(over="ignore"):

        def gram(first: np.ndarray, n: int) -> np.ndarray:
            h = np.full(len(first), n * 0x9E3779B97F4A7C15 & (1 << 64) - 1, U64)
            for k in range(n):
                h = mix(h * U64(0xD1342543DE82EF95) + word[first + k])
            return h

        places = max(0, len(word) - size + 1)
        whole = gram(np.arange(places), size)
        common = sum((level[k : k + places] for k in range(size)), np.zeros(places, np.int64))
        short = {n: dict(zip((rows := np.flatnonzero(count == n)).tolist(), gram(before[rows], n).tolist())) for n in range(1, size)}
    none, zero = np.zeros(0, U64), np.zeros(1, np.int64)
    sets, commons = [], []
    for r, (a, n) in enumerate(zip(before.tolist(), count.tolist())):
        if n >= size:
            found, at = np.unique(whole[a : a + n - size + 1], return_index=True)
            sets.append(found)
            commons.append(common[a + at])
        else:
            sets.append(np.array([short[n][r]], U64) if n else none)
            commons.append(zero[: len(sets[-1])])
    return sets, commons, word


def n_blocks(n: int) -> int:
    """Blocks of a row of n entries: a power of two, so that the blocks of a larger row add up to those of a smaller one."""
    return max(BLOCKS, 1 << max(0, -(-n // 4) - 1).bit_length())


def block_sums(shingles: np.ndarray) -> bytes:
    """Entries in each block of columns; a row too large for 16 bits a block says nothing (all at the top)."""
    if len(shingles) > 65_535:
        return b"\xff\xff" * BLOCKS
    k = n_blocks(len(shingles))
    return np.bincount((shingles >> U64(65 - k.bit_length())).astype(np.int64), minlength=k).astype("<u2").tobytes()


def node_of(shingles: np.ndarray) -> int:
    """Digest of a set."""
    with np.errstate(over="ignore"):
        total = mix(shingles ^ U64(0xA24BAED4963EE407)).sum(dtype=U64) + U64(len(shingles))
        return int(mix(np.array([total ^ np.bitwise_xor.reduce(mix(shingles + U64(0x9FB21C651E98DF25)))], U64)).view(np.int64)[0])


def least_overlap(n: int | np.ndarray, numerator: int, denominator: int):
    """Entries that a row of n must share with any row similar to it."""
    return -(-numerator * n // denominator)


def _nodes(docs: DataFrame, key: str, text: str, size: int) -> DataFrame:
    """Of each row: key, text hash, node, set size and block sums (kind 0); of each run of rows: its frequent shingles
    (kind 1) and words (kind 2), with their numbers."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, words, entries = [], [], 0

        def frequent(arrays: list[np.ndarray], what: int) -> pa.RecordBatch:
            h, n = np.unique(np.concatenate(arrays), return_counts=True)
            some = n >= max(3, n.sum() * FREQUENT)
            k = int(some.sum())
            return pa.RecordBatch.from_arrays([pa.array(np.full(k, what, np.int32)), pa.nulls(k, kind), pa.nulls(k, pa.int64()), pa.array(h[some].view(np.int64)), pa.array(n[some].astype(np.int64)), pa.nulls(k, pa.binary())], names)

        kind = pa.int64()
        for batch in slices(batches):
            kind = batch.schema.field("key").type
            sets, _, word = shingle_sets(batch.column("text"), size)
            rows = len(sets)
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(rows, np.int32)), batch.column("key"), batch.column("th"), pa.array([node_of(s) if len(s) else None for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(list(map(block_sums, sets)), pa.binary())], names)
            held += sets
            words.append(word)
            entries += sum(map(len, sets))
            if entries > 1_000_000:
                yield frequent(held, 1)
                yield frequent(words, 2)
                held, words, entries = [], [], 0
        if entries:
            yield frequent(held, 1)
            yield frequent(words, 2)

    names = ["kind", "key", "th", "node", "n", "blocks"]
    source = docs.select(F.col(key).alias("key"), F.xxhash64(F.col(text)).alias("th"), F.col(text).alias("text"))
    return source.mapInArrow(task, f"kind int, key {source.schema['key'].dataType.simpleString()}, th long, node long, n long, blocks binary")


class Order:
    """The order of columns: by how frequent the column is, then by how frequent its words are, then by hash."""

    def __init__(self, columns: tuple[np.ndarray, np.ndarray], words: tuple[np.ndarray, np.ndarray]):
        self.columns, self.counts = HashTable(columns[0]), np.append(columns[1], 0)
        self.words, self.level = HashTable(words[0]), np.append(np.round(4 * np.log2(1 + words[1])).astype(np.int64), 0)

    def levels(self, word: np.ndarray) -> np.ndarray:
        return self.level[self.words.find(word)]

    def rank(self, columns: np.ndarray, common: np.ndarray) -> np.ndarray:
        return self.counts[self.columns.find(columns)] << 12 | np.minimum(common, 4095)


def _entries(docs: DataFrame, text: str, size: int, ratio: tuple[int, int], tables: tuple) -> DataFrame:
    """(shingle, node, n) for the shingles in each row's prefix; copies within a task count once."""
    shared = docs.sparkSession.sparkContext.broadcast(tables)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, seen = Order(*shared.value), set()
        for batch in slices(batches):
            picked, nodes, sizes = [], [], []
            sets, commons, _ = shingle_sets(batch.column("text"), size, order.levels)
            rank = order.rank(np.concatenate(sets), np.concatenate(commons)) if sets else None
            a = 0
            for s in sets:
                r, a = rank[a : a + len(s)], a + len(s)
                if not len(s) or (node := node_of(s)) in seen:
                    continue
                seen.add(node)
                k = len(s) - least_overlap(len(s), *ratio) + 1
                picked.append(s[np.argsort(r, kind="stable")[:k]])
                nodes.append(node)
                sizes.append(len(s))
            if picked:
                repeat = [len(p) for p in picked]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(picked).view(np.int64)), pa.array(np.repeat(np.array(nodes, np.int64), repeat)), pa.array(np.repeat(np.array(sizes, np.int32), repeat))], ["shingle", "node", "n"])

    return docs.select(F.col(text).alias("text")).mapInArrow(task, "shingle long, node long, n int")


def _sets(docs: DataFrame, text: str, size: int, wanted: DataFrame) -> DataFrame:
    """(node, set) for the wanted nodes; a Bloom filter of fixed size keeps most others from leaving the workers."""
    wanted = wanted.distinct()
    slot = F.pmod("node", F.lit(BLOOM_BITS))
    bits = wanted.select(slot.alias("slot")).groupBy(F.expr("bitmap_bucket_number(slot + 1)").alias("b")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(slot + 1))").alias("bits")).toArrow()
    flat = np.zeros(BLOOM_BITS // 8 + 4096, np.uint8)
    for b, raw in zip(bits.column("b").to_pylist(), bits.column("bits").to_pylist()):
        flat[(b - 1) * 4096 : b * 4096] = np.frombuffer(raw, np.uint8)
    shared = docs.sparkSession.sparkContext.broadcast(flat)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flat, seen = shared.value, set()
        for batch in slices(batches):
            nodes, sets = [], []
            for s in shingle_sets(batch.column("text"), size)[0]:
                if len(s):
                    node = node_of(s)
                    at = node % BLOOM_BITS
                    if flat[at >> 3] >> (at & 7) & 1 and node not in seen:
                        seen.add(node)
                        nodes.append(node)
                        sets.append(s.tobytes())
            if nodes:
                yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(sets, pa.binary())], ["node", "set"])

    found = docs.select(F.col(text).alias("text")).mapInArrow(task, "node long, set binary").join(wanted, "node", "left_semi")
    out = written(found, "sets")
    shared.unpersist()
    return out


def _bounded(pairs: DataFrame, rows: DataFrame, ratio: tuple[int, int]) -> DataFrame:
    """Of pairs (u, v), those that their sizes and block sums allow to be similar: the overlap is at most the sum of the
    lesser block sums. rows: (node, blocks)."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "right"):
            left, right = batch.column("left").to_pylist(), batch.column("right").to_pylist()
            shape = np.array([(len(x), len(y)) for x, y in zip(left, right)], np.int64).reshape(-1, 2)
            keep = np.zeros(len(left), bool)
            for one in np.unique(shape, axis=0):
                k = int(one.min()) // 2
                for rows in np.array_split(some := np.flatnonzero((shape == one).all(1)), 1 + len(some) * k // (1 << 21)):
                    x, y = (np.frombuffer(b"".join([side[r] for r in rows]), "<u2").reshape(len(rows), k, -1) for side in (left, right))
                    unknown = (x[:, 0, 0] == 65_535) | (y[:, 0, 0] == 65_535)
                    x, y = x.sum(2, dtype=np.int64), y.sum(2, dtype=np.int64)
                    most, size = np.minimum(x, y).sum(1), x.sum(1) + y.sum(1)
                    keep[rows] = (ratio[1] * most >= ratio[0] * (size - most)) | unknown
            some = batch.filter(pa.array(keep))
            yield pa.RecordBatch.from_arrays([some.column("u"), some.column("v")], ["u", "v"])

    both = pairs.join(rows.select(F.col("node").alias("v"), F.col("blocks").alias("right")), "v").join(rows.select(F.col("node").alias("u"), F.col("blocks").alias("left")), "u")
    return written(both.select("u", "v", "left", "right").mapInArrow(task, "u long, v long"), "bounded")


def _coarse(blocks: DataFrame) -> DataFrame:
    """(node, coarse): sums of half as many blocks, in a byte each; a sum at the top says nothing."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sums = [np.minimum(np.frombuffer(b, "<u2").reshape(-1, 2).sum(1, dtype=np.int64), 255).astype(np.uint8).tobytes() for b in batch.column("blocks").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array(sums, pa.binary())], ["node", "coarse"])

    return blocks.mapInArrow(task, "node long, coarse binary")


def _close_pairs(apart: DataFrame, ratio: tuple[int, int]) -> DataFrame:
    """Pairs (u, v) of rows that share a column and are in different components, if coarse block sums allow them to be
    similar. apart: (shingle, node, root, coarse), sorted by shingle within partitions.

    A column's rows meet tile by tile; only pairs within the bound ever leave a tile."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, int, bytes]] = []
        out: tuple[list, list] = ([], [])
        now = None

        def meet() -> None:
            if len({r for _, r, _ in held}) < 2:
                return
            node = np.array([n for n, _, _ in held], np.int64)
            root = np.array([r for _, r, _ in held], np.int64)
            rows = [np.frombuffer(c, np.uint8) for _, _, c in held]
            size = np.array([c.sum(dtype=np.int64) for c in rows])
            known = np.array([c.max() < 255 for c in rows])
            width = np.array([len(c) for c in rows])
            order = np.lexsort((size, width))
            node, root, size, known, width = node[order], root[order], size[order], known[order], width[order]
            cuts = [0, *(np.flatnonzero(np.diff(width)) + 1).tolist(), len(node)]
            tiles = [(s, min(s + TILE, stop)) for start, stop in zip(cuts, cuts[1:]) for s in range(start, stop, TILE)]
            sums = [np.stack([rows[r] for r in order[a:b]]) for a, b in tiles]
            for n, (a, enda) in enumerate(tiles):
                left, k = sums[n], width[a]
                for right, (b, endb) in zip(sums[n:], tiles[n:]):
                    if known[a:enda].all() and known[b:endb].all() and ratio[1] * size[a:enda].max() < ratio[0] * size[b:endb].min():
                        continue
                    differ = root[a:enda, None] != root[None, b:endb]
                    if a == b:
                        differ = np.triu(differ, 1)
                    i, j = np.nonzero(differ)
                    fits = ratio[1] * np.minimum(size[a + i], size[b + j]) >= ratio[0] * np.maximum(size[a + i], size[b + j])
                    fits |= ~known[a + i] | ~known[b + j]
                    i, j = i[fits], j[fits]
                    if len(i) and right.shape[1] > k:
                        right = right.reshape(len(right), k, -1).sum(2, dtype=np.uint16)
                    step = max(1, 25_600_000 // int(k))
                    for s in range(0, len(i), step):
                        x, y = i[s : s + step], j[s : s + step]
                        most = np.minimum(left[x], right[y]).sum(1, dtype=np.int64)
                        total = size[a + x] + size[b + y]
                        keep = (ratio[1] * most >= ratio[0] * (total - most)) | ~known[a + x] | ~known[b + y]
                        out[0].append(node[a + x[keep]])
                        out[1].append(node[b + y[keep]])

        def flushed() -> pa.RecordBatch:
            u, v = (np.concatenate(c) if c else np.zeros(0, np.int64) for c in out)
            both = np.unique(np.stack([np.minimum(u, v), np.maximum(u, v)], 1), axis=0) if len(u) else np.zeros((0, 2), np.int64)
            out[0].clear(), out[1].clear()
            return pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], ["u", "v"])

        for batch in batches:
            for shingle, *row in zip(*(batch.column(c).to_pylist() for c in ("shingle", "node", "root", "coarse"))):
                if shingle != now:
                    meet()
                    held.clear()
                    now = shingle
                held.append(tuple(row))
            if sum(map(len, out[0])) > 100_000:
                yield flushed()
        meet()
        yield flushed()

    return apart.mapInArrow(task, "u long, v long")


def _product(pairs: DataFrame, docs: DataFrame, text: str, size: int, ratio: tuple[int, int]) -> tuple[DataFrame, DataFrame]:
    """Of pairs (u, v), those whose overlap reaches the bound of their sizes, with the overlap; and (node, set) of all their rows.

    A node's set may come from several tasks; which one is met doesn't matter, so copies are dropped after the product."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "right", 8 << 20):
            u = np.asarray(batch.column("u"))
            order = np.argsort(u, kind="stable")
            left, right = batch.column("left").to_pylist(), batch.column("right").to_pylist()
            overlap, size = np.zeros(len(u), np.int64), np.zeros(len(u), np.int64)
            for block in np.split(order, np.flatnonzero(np.diff(u[order])) + 1):  # rows that share a left side
                row = np.frombuffer(left[block[0]], U64)
                others = [np.frombuffer(right[i], U64) for i in block]
                flat = np.concatenate(others)
                at = np.searchsorted(row, flat)
                at[at == len(row)] = 0
                start = np.cumsum([0, *map(len, others)])
                overlap[block] = np.add.reduceat((row[at] == flat).astype(np.int64), start[:-1])
                size[block] = len(row) + np.diff(start)
            keep = ratio[1] * overlap >= ratio[0] * (size - overlap)
            some = batch.filter(pa.array(keep))
            yield pa.RecordBatch.from_arrays([some.column("u"), some.column("v"), pa.array(overlap[keep])], ["u", "v", "overlap"])

    sets = _sets(docs, text, size, pairs.select(F.col("u").alias("node")).unionByName(pairs.select(F.col("v").alias("node"))))
    rows = pairs.join(sets.select(F.col("node").alias("v"), F.col("set").alias("right")), "v").join(sets.select(F.col("node").alias("u"), F.col("set").alias("left")), "u")
    return written(rows.select("u", "v", "left", "right").mapInArrow(task, "u long, v long, overlap long").dropDuplicates(["u", "v"]), "links"), sets


def _count_links(members: DataFrame, sets: DataFrame, ratio: tuple[int, int]) -> DataFrame:
    """(node, found): the number of rows in other nodes that each node links with. members: (node, root, n, copies) of all
    nodes that have a link; sets: (node, set), where a node may occur several times.

    A component of many rows or entries is cut into tiles, each of which meets each; no pair ever leaves a task."""
    per = members.groupBy("root").agg(F.greatest(F.ceil(F.count("*") / LINK_ROWS), F.ceil(F.sum("n") / LINK_ENTRIES)).alias("tiles"))
    dealt = members.join(per, "root").withColumn("tile", F.pmod(F.xxhash64("node"), F.col("tiles"))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1)))
    dealt = dealt.select("node", "copies", "tile", "root", F.least("tile", "other").alias("a"), F.greatest("tile", "other").alias("b"))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[int, int, np.ndarray]] = {}
        now = None

        def meet() -> pa.RecordBatch:
            node = np.array(list(held), np.int64)
            copies, tile = (np.array([v[k] for v in held.values()], np.int64) for k in (0, 1))
            size = np.array([len(v[2]) for v in held.values()], np.int64)
            row = np.repeat(np.arange(len(node)), size)
            _, column, count = np.unique(np.concatenate([v[2] for v in held.values()]), return_inverse=True, return_counts=True)
            some = count > 1
            row, column = row[some[column]], (np.cumsum(some) - 1)[column[some[column]]]
            order = np.argsort(column, kind="stable")
            row, column = row[order], column[order]
            kind = np.float32 if size.max() < 1 << 24 else np.float64  # counts stay exact
            overlap = np.zeros((len(node), len(node)), kind)
            for c in range(0, int(some.sum()), TILE):
                a, b = np.searchsorted(column, (c, c + TILE))
                part = np.zeros((len(node), TILE), kind)
                part[row[a:b], column[a:b] - c] = 1
                overlap += part @ part.T
            link = (ratio[0] + ratio[1]) * overlap.astype(np.int64) >= ratio[0] * (size[:, None] + size)
            np.fill_diagonal(link, False)
            if now[1] != now[2]:
                link &= tile[:, None] != tile
            return pa.RecordBatch.from_arrays([pa.array(node), pa.array(link @ copies)], ["node", "found"])

        for batch in slices(batches, "set", 8 << 20):
            for node, copies, tile, found, *group in zip(*(batch.column(c).to_pylist() for c in ("node", "copies", "tile", "set", "root", "a", "b"))):
                if group != now:
                    if len(held) > 1:
                        yield meet()
                    held.clear()
                    now = group
                if node not in held:
                    held[node] = copies, tile, np.frombuffer(found, U64)
        if len(held) > 1:
            yield meet()

    met = dealt.join(sets, "node").repartition("root", "a", "b").sortWithinPartitions("root", "a", "b")
    return met.mapInArrow(task, "node long, found long").groupBy("node").agg(F.sum("found").alias("found"))


def join_components(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = WORDS, ratio: tuple[int, int] = (NUMERATOR, DENOMINATOR), counted: bool = True) -> DataFrame:
    """key, text_hash, n_shingles, component_id (least key reachable by links), n_links (the number of other rows that
    this one links with; only if counted), component (a number of the component's own, null without shingles).

    Null and blank texts have no shingles and their own key as component. Null keys take part in links; a component of
    null keys alone has a null id. Equal texts are linked, repeated rows too."""
    seen = written(_nodes(docs, key, text, size), "nodes")
    rows = seen.where("kind = 0").drop("kind")

    def table(kind: int) -> tuple[np.ndarray, np.ndarray]:
        frequent = seen.where(F.col("kind") == kind).groupBy("node").agg(F.sum("n").alias("n"))
        held = frequent.where(F.col("n") >= max(3.0, total * FREQUENT)).toArrow()  # at most about 1 / share rows
        found, counts = held.column("node").to_numpy().view(U64), held.column("n").to_numpy()
        order = np.argsort(found)
        return found[order], counts[order]

    total = rows.agg(F.sum("n")).first()[0] or 0
    entries = written(_entries(docs, text, size, ratio, (table(1), table(2))), "entries")
    lead = entries.groupBy("shingle").agg(F.min("node").alias("least"), F.max("node").alias("most")).where("least <> most").select("shingle")
    shared = written(entries.join(lead, "shingle").distinct(), "shared")
    # columns that hold the very same rows pair the same rows: one of them is enough
    same = shared.groupBy("shingle").agg(F.count("*").alias("c"), F.bit_xor(F.xxhash64("node")).alias("x"), F.sum(F.xxhash64("node").cast("decimal(38,0)")).alias("s"))
    one = same.groupBy("c", "x", "s").agg(F.min("shingle").alias("shingle")).select("shingle")
    shared = written(shared.join(one, "shingle", "left_semi"), "columns")
    blocks = rows.join(shared.select("node").distinct(), "node", "left_semi").groupBy("node").agg(F.min("blocks").alias("blocks"), F.count("*").alias("copies"))
    blocks = written(blocks, "blocks")
    fits = F.lit(ratio[1]) * F.least("un", "vn") >= F.lit(ratio[0]) * F.greatest("un", "vn")
    every = tried = root = held = None
    for step in range(CENTRES + 1):
        placed = shared if root is None else shared.join(root, "node", "left")
        placed = placed.withColumn("root", F.col("node") if root is None else F.coalesce("root", "node"))
        if step == 0:  # the text with the most copies is the likeliest original of the others
            placed = placed.join(blocks.select("node", "copies"), "node")
        rank = F.struct(*(["copies"] if step == 0 else []), F.xxhash64("node", F.lit(step)))
        open_ = placed.groupBy("shingle").agg(F.min("root").alias("a"), F.max("root").alias("b"), F.max_by(F.struct("node", "n", "root"), rank).alias("centre")).where("a <> b")
        apart = placed.join(open_.select("shingle", "centre"), "shingle")
        if step < CENTRES:  # one centre a column
            pairs = apart.where("root <> centre.root").select(F.col("centre.node").alias("u"), F.col("centre.n").alias("un"), F.col("node").alias("v"), F.col("n").alias("vn"))
            pairs = pairs.where(fits).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"))
        else:  # all that is left
            apart = apart.select("shingle", "node", "root").join(_coarse(blocks.select("node", "blocks")), "node")
            pairs = _close_pairs(apart.repartition("shingle").sortWithinPartitions("shingle"), ratio)
        pairs = pairs.distinct()
        pairs = written(pairs if tried is None else pairs.join(tried, ["u", "v"], "left_anti"), "pairs")
        links, sets = _product(_bounded(pairs, blocks, ratio), docs, text, size, ratio)
        held = sets if held is None else held.unionByName(sets)
        tried = pairs if tried is None else tried.unionByName(pairs)
        every = links if every is None else every.unionByName(links)
        root = written(components(every), "roots")
    label = rows.groupBy("node").agg(F.min("key").alias("least"), F.min("n").alias("n"), F.count("*").alias("copies")).where(F.col("node").isNotNull())
    label = written(label.join(root, "node", "left").withColumn("root", F.coalesce("root", "node")), "labels")
    label = label.join(label.groupBy("root").agg(F.min("least").alias("component_id")), "root")
    columns = ["component_id", F.col("root").alias("component")]
    if counted:
        found = written(_count_links(root.join(label.select("node", "n", "copies"), "node"), held, ratio), "counts")
        label = label.join(found, "node", "left")
        columns.insert(1, (F.coalesce("found", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    out = rows.join(label.select("node", *columns), "node", "left")
    chosen = [F.col(key_).alias(name) for key_, name in (("key", key), ("th", "text_hash"), ("n", "n_shingles"))]
    chosen.append(F.when(F.col("node").isNull(), F.col("key")).otherwise(F.col("component_id")).alias("component_id"))
    return out.select(*chosen, *[F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links")] * counted, "component")


def one_of_each(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = WORDS, ratio: tuple[int, int] = (NUMERATOR, DENOMINATOR)) -> DataFrame:
    """docs with one row of each component: that of the least key (nulls last), then text hash. Rows without shingles stay,
    each being its own group; of wholly repeated keys and texts one row stays."""
    found = written(join_components(docs, key, text, size, ratio, counted=False).select(F.col(key).alias("k"), F.col("text_hash").alias("h"), "component"), "components")
    first = found.where(F.col("component").isNotNull()).groupBy("component").agg(F.min(F.struct(F.col("k").isNull().alias("last"), "k", "h")).alias("one"))
    stay = first.select("one.k", "one.h").unionByName(found.where(F.col("component").isNull()).select("k", "h").distinct())
    marked = docs.select(F.struct("*").alias("row"), F.col(key).alias("k"), F.xxhash64(F.col(text)).alias("h"))
    kept = marked.join(stay.withColumnsRenamed({"k": "sk", "h": "sh"}), F.col("k").eqNullSafe(F.col("sk")) & (F.col("h") == F.col("sh")), "left_semi")
    if found.where(F.col("component").isNotNull()).groupBy("k", "h").count().where("count > 1").limit(1).count():
        kept = kept.dropDuplicates(["k", "h"])
    return kept.select("row.*")


def op1_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_components(documents(spark, sf_dir)).select("doc_id", "n_shingles", "component_id", "n_links")
