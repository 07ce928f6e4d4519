"""Language-model scoring with a weighted backoff automaton.

States are n-gram histories, arcs carry log10 probabilities of the n-grams that were kept, and a failure arc leads
from each state to the history one word shorter with a backoff weight. A text is scored in one pass from left to
right: the current state is the longest history that is a state. The lowest order, add-0.1 unigrams, covers every
word of the training texts. A kept n-gram has its discounted share of the history's occurrences and what the history's
backoff weight leaves it of the shorter history's probability, so each state's probabilities add up to 1. fit_tables()
and score_tables() keep every n-gram over a fixed count in partitioned tables, which grow with the input, and join the
texts' n-grams with them. fit() and score() are the automaton itself for models that fit into one worker: their
thresholds are shares of all training tokens, so what is broadcast has a fixed bound.

Words that are frequent (share >= 2^-20) are known to every worker; the others leave the workers as hashes and meet
their counts in a join. Words and n-grams are told apart by 64-bit hashes throughout.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import STEP, U64, HashTable, documents, dropped, mix, remainder, slices, word_hashes, written

ADD = 0.1
DISCOUNT = 0.5
#: A fixed value no word's hash takes in practice: the token that ends each text.
END = U64(0x5851F42D4C957F2D)
#: The model keeps an n-gram of each order that occurs so often, on any input.
LEAST = {2: 2, 3: 4}
#: Tokens of the training texts for each part of the n-gram tables.
PART = 2_000_000
#: Bounds of what workers hold to spare the join work; no result depends on them.
HELD_GRAMS = 1 << 21
SIEVE_BITS = 1 << 27
#: What a text gathers in a part is added up in whole numbers of this, so in any order to the same sum.
UNIT = 1e-9


@dataclass(frozen=True)
class Shares:
    """Least shares of the training tokens: a word that workers hold; a word in bigrams; in trigrams; an n-gram."""

    word: float = 2.0**-20
    bigram_word: float = 2.0**-11
    trigram_word: float = 2.0**-9
    ngram: float = 2.0**-20


@dataclass
class Automaton:
    """words: sorted hashes, counts beside them. Ids of n-gram words are positions in `inner`.

    State 0 is the empty history; state 1 + i is the inner word i; above are kept bigrams. Arcs are sorted by
    (state, word); failure[state] is the state of the history without its first word.
    """

    words: np.ndarray
    counts: np.ndarray
    total: int
    distinct: int
    inner: np.ndarray = field(default_factory=lambda: np.zeros(0, U64))
    arc_key: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    arc_log: np.ndarray = field(default_factory=lambda: np.zeros(0))
    arc_to: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    failure: np.ndarray = field(default_factory=lambda: np.zeros(1, np.int64))
    backoff: np.ndarray = field(default_factory=lambda: np.zeros(1))

    @property
    def scale(self) -> float:
        return self.total + ADD * (self.distinct + 1)

    def unigram(self, counts: np.ndarray) -> np.ndarray:
        return np.log10((counts + ADD) / self.scale)

    def build(self, inner: np.ndarray, bigrams: np.ndarray, bigram_n: np.ndarray, trigrams: np.ndarray, trigram_n: np.ndarray) -> Automaton:
        """inner: positions in words of the inner words; n-grams as rows of positions in inner."""
        m = len(inner)
        self.inner = self.words[inner]
        if not m:
            return self
        order = np.lexsort((bigrams[:, 1], bigrams[:, 0])) if len(bigrams) else np.zeros(0, np.int64)
        bigrams, bigram_n = bigrams[order], bigram_n[order]
        pair = bigrams[:, 0] * m + bigrams[:, 1] if len(bigrams) else np.zeros(0, np.int64)
        if len(trigrams):  # a trigram's history must be a state
            at = np.searchsorted(pair, trigrams[:, 0] * m + trigrams[:, 1])
            at[at == len(pair)] = 0
            fit = (pair[at] if len(pair) else np.full(len(at), -1)) == trigrams[:, 0] * m + trigrams[:, 1]
            trigrams, trigram_n, at = trigrams[fit], trigram_n[fit], at[fit]
            order = np.lexsort((trigrams[:, 2], at))
            trigrams, trigram_n, at = trigrams[order], trigram_n[order], at[order]
        else:
            at = np.zeros(0, np.int64)
        states = 1 + m + len(pair)
        one = (self.counts[inner] + ADD) / self.scale
        # second order
        share2 = (bigram_n - DISCOUNT) / self.counts[inner][bigrams[:, 0]] if len(pair) else np.zeros(0)
        bow1 = 1 - np.bincount(bigrams[:, 0], share2, m) if len(pair) else np.ones(m)
        p2 = share2 + bow1[bigrams[:, 0]] * one[bigrams[:, 1]] if len(pair) else np.zeros(0)
        backoff = np.ones(states)
        backoff[1 : 1 + m] = bow1
        failure = np.zeros(states, np.int64)
        failure[1 + m :] = 1 + (bigrams[:, 1] if len(pair) else np.zeros(0, np.int64))
        key2 = (1 + bigrams[:, 0]) * m + bigrams[:, 1] if len(pair) else np.zeros(0, np.int64)
        to2 = 1 + m + np.arange(len(pair))
        # third order
        if len(trigrams):
            share3 = (trigram_n - DISCOUNT) / bigram_n[at]
            under = trigrams[:, 1] * m + trigrams[:, 2]
            spot = np.searchsorted(pair, under)
            spot[spot == len(pair)] = 0
            low = np.where(pair[spot] == under, p2[spot], bow1[trigrams[:, 1]] * one[trigrams[:, 2]])
            bow2 = 1 - np.bincount(at, share3, len(pair))
            backoff[1 + m :] = bow2
            p3 = share3 + bow2[at] * low
            key3 = (1 + m + at) * m + trigrams[:, 2]
            to3 = np.where(pair[spot] == under, 1 + m + spot, 1 + trigrams[:, 2])
        else:
            p3, key3, to3 = np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.arc_key = np.concatenate([key2, key3])
        self.arc_log = np.log10(np.concatenate([p2, p3]))
        self.arc_to = np.concatenate([to2, to3])
        self.failure, self.backoff = failure, np.log10(np.maximum(backoff, 1e-12))
        return self

    def tables(self) -> None:
        """Derived look-ups, made once in each worker."""
        self.find_word = HashTable(self.words)
        self.word_log = self.unigram(self.counts)
        spot = np.searchsorted(self.words, self.inner)
        self.inner_of = np.full(len(self.words) + 1, -1, np.int64)  # the last is for words that workers don't hold
        self.inner_of[spot] = np.arange(len(self.inner))

    def follow(self, state: np.ndarray, inner: np.ndarray) -> np.ndarray:
        """The arc of each (state, inner word), -1 where there is none."""
        if not len(self.arc_key):
            return np.full(len(state), -1, np.int64)
        key = state * len(self.inner) + inner
        arc = np.searchsorted(self.arc_key, key)
        arc[arc == len(self.arc_key)] = 0
        return np.where((inner >= 0) & (self.arc_key[arc] == key), arc, -1)

    def traverse(self, word: np.ndarray, first: np.ndarray) -> np.ndarray:
        """log10 probability of each token given its history, without the unigram part of words that workers don't hold.

        word: positions in words, -1 if not held; first: whether the token begins a text. Where a text is depends
        on its last two words only, so all texts take each step of the pass at once.
        """
        inner = self.inner_of[word]
        m = len(self.inner)
        before = np.concatenate([[-1], inner[:-1]])
        before[first] = -1
        single = np.where(before >= 0, 1 + before, 0)
        earlier = np.concatenate([[-1], before[:-1]])
        earlier[first] = -1
        # the state in which each token is read: the pair before it if that is a state, else the word before it
        state = single.copy()
        two = np.flatnonzero((earlier >= 0) & (before >= 0))
        if m and len(two):
            arc = self.follow(1 + earlier[two], before[two])
            state[two] = np.where(arc >= 0, self.arc_to[arc], single[two])
        out = np.where(word >= 0, self.word_log[word] if len(self.word_log) else 0.0, 0.0)
        todo = np.arange(len(word))
        weight = np.zeros(len(word))
        while len(todo):
            todo = todo[state[todo] > 0]
            arc = self.follow(state[todo], inner[todo])
            hit = arc >= 0
            out[todo[hit]] = self.arc_log[arc[hit]]
            todo = todo[~hit]
            weight[todo] += self.backoff[state[todo]]
            state[todo] = self.failure[state[todo]]
        return out + weight


def token_hashes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of each text's words and its end, tokens before each text)."""
    words, before = word_hashes(column)
    rows = len(before) - 1
    out = np.empty(len(words) + rows, U64)
    start = before + np.arange(rows + 1)
    end = np.zeros(len(out), bool)
    end[start[1:] - 1] = True
    out[end], out[~end] = END, words
    return out, start


def _counted(codes: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return np.unique(np.concatenate(codes) if codes else np.zeros(0, np.int64), return_counts=True)


def count_tokens(train: DataFrame, text: str = "text") -> DataFrame:
    """(h, n): how often each token occurs, in all whole texts."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def flushed() -> pa.RecordBatch:
            h, n = _counted(held)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(h), pa.array(n.astype(np.int64))], ["h", "n"])

        for batch in slices(batches):
            held.append(token_hashes(batch.column("text"))[0].view(np.int64))
            size += len(held[-1])
            if size > 4_000_000:
                yield flushed()
                size = 0
        if held:
            yield flushed()

    return train.select(F.col(text).alias("text")).mapInArrow(task, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"))


def count_ngrams(train: DataFrame, words: np.ndarray, order: int, text: str = "text") -> DataFrame:
    """(code, n): how often each n-gram of these words (sorted hashes) occurs; the code has the words' positions as digits."""
    shared = train.sparkSession.sparkContext.broadcast(words)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, m, held, size = HashTable(shared.value), len(shared.value), [], 0

        def flushed() -> pa.RecordBatch:
            code, n = _counted(held)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(code), pa.array(n.astype(np.int64))], ["code", "n"])

        for batch in slices(batches):
            h, start = token_hashes(batch.column("text"))
            at = table.find(h)
            code, good = at.copy(), at >= 0
            for k in range(1, order):
                code = code[:-1] * m + at[k:]
                good = good[:-1] & (at[k:] >= 0)
                border = start[1:-1, None] - np.arange(1, k + 1) if len(start) > 2 else np.zeros((0, 1), np.int64)
                border = border[(border >= 0) & (border < len(good))]
                good[border] = False
            held.append(code[good])
            size += len(held[-1])
            if size > 4_000_000:
                yield flushed()
                size = 0
        if held:
            yield flushed()

    return train.select(F.col(text).alias("text")).mapInArrow(task, "code long, n long").groupBy("code").agg(F.sum("n").alias("n"))


def fit(train: DataFrame, counts: DataFrame, text: str = "text", shares: Shares = Shares()) -> Automaton:
    """The automaton of the training texts; counts is count_tokens() of them."""
    row = counts.agg(F.sum("n"), F.count("n")).first()
    total, distinct = int(row[0] or 0), int(row[1] or 0)
    held = counts.where(F.col("n") >= max(1.0, total * shares.word)).toArrow()  # at most 1 / share rows
    words, n = held.column("h").to_numpy().view(U64), held.column("n").to_numpy()
    order = np.argsort(words)
    out = Automaton(words[order], n[order], total, distinct)
    inner = np.flatnonzero(out.counts >= max(1.0, total * shares.bigram_word))
    core = np.flatnonzero(out.counts[inner] >= max(1.0, total * shares.trigram_word))

    def grams(within: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        if not len(within):
            return np.zeros((0, size), np.int64), np.zeros(0, np.int64)
        kept = count_ngrams(train, out.words[inner[within]], size, text).where(F.col("n") >= max(LEAST[size], total * shares.ngram)).toArrow()
        code, digits = kept.column("code").to_numpy(), []
        for _ in range(size):
            digits.append(within[code % len(within)])
            code = code // len(within)
        return np.stack(digits[::-1], 1) if len(digits[0]) else np.zeros((0, size), np.int64), kept.column("n").to_numpy()

    two, two_n = grams(np.arange(len(inner)), 2)
    three, three_n = grams(core, 3)
    return out.build(inner, two, two_n, three, three_n)


def score(docs: DataFrame, model: Automaton, counts: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_tokens, n_known, base_score, score of each row; a null or empty text has its end token alone.

    Rows of one key stay apart. Words that workers don't hold are joined with their counts."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own: Automaton = shared.value
        own.tables()
        row = TaskContext.get().partitionId() << 36
        for batch in slices(batches):
            h, start = token_hashes(batch.column("text"))
            rows = len(start) - 1
            word = own.find_word.find(h)
            first = np.zeros(len(h), bool)
            first[start[:-1]] = True
            logs = own.traverse(word, first)
            known = word >= 0
            base = np.where(known, own.word_log[word] if len(own.word_log) else 0.0, 0.0)
            rare = h[~known].view(np.int64)
            cut = np.concatenate([[0], np.cumsum(np.add.reduceat(~known, start[:-1], dtype=np.int64))]).astype(np.int32)
            sums = [np.add.reduceat(x, start[:-1]) for x in (known.astype(np.int64), base, logs)]
            yield pa.RecordBatch.from_arrays([pa.array(row + np.arange(rows)), batch.column("key"), pa.array(np.diff(start)), *map(pa.array, sums), pa.ListArray.from_arrays(pa.array(cut), pa.array(rare))], ["row", "key", "n_tokens", "n_known", "base", "log", "rare"])
            row += rows

    source = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    kind = source.schema["key"].dataType.simpleString()
    seen = written(source.mapInArrow(task, f"row long, key {kind}, n_tokens long, n_known long, base double, log double, rare array<long>"), "scored")
    rare = seen.select("row", F.explode("rare").alias("h")).join(counts, "h", "left")
    part = rare.groupBy("row").agg(F.count("n").alias("found"), exact_sum(F.log10((F.coalesce("n", F.lit(0)) + F.lit(ADD)) / F.lit(model.scale))).alias("more"))
    joined = seen.drop("rare").join(part, "row", "left")
    more = F.coalesce("more", F.lit(0.0))
    return joined.select(F.col("key").alias(key), "n_tokens", (F.col("n_known") + F.coalesce("found", F.lit(0))).alias("n_known"), (F.col("base") + more).alias("base_score"), (F.col("log") + more).alias("score"))


# ---- the whole model, in partitioned tables


@dataclass
class Tables:
    """Every bigram and trigram that occurs LEAST times, however large the input is.

    The scores telescope: a text's is the sum of its words' log10 unigram and backoff weights, and of the values of each
    of its bigrams and trigrams: what the n-gram's probability adds to the shorter history's, and for a bigram that is a
    state its backoff weight. So each order is looked up by one key and no state crosses a join; a code may have several
    values, which are added. words, counts and weights are of the frequent words only, whose number in an n-gram is their
    position; any other word's is its hash, made negative."""

    words: np.ndarray
    counts: np.ndarray
    weights: np.ndarray
    total: int
    distinct: int
    rare: DataFrame  # h, n, weight
    values: DataFrame  # code, n, value

    @property
    def scale(self) -> float:
        return self.total + ADD * (self.distinct + 1)


def gram_codes(grams: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each row of numbers."""
    with np.errstate(over="ignore"):
        out = np.full(len(grams), U64(grams.shape[1]), U64)
        for k in range(grams.shape[1]):
            out = mix(out * STEP + grams[:, k].view(U64))
    return out.view(np.int64)


def numbered(h: np.ndarray, table: HashTable) -> np.ndarray:
    at = table.find(h)
    return np.where(at >= 0, at, (h | U64(1 << 63)).view(np.int64))


def grams_of(numbers: np.ndarray, start: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """(n-grams that lie in one text, the place of each one's last token)."""
    last = np.zeros(len(numbers), bool)
    last[start[1:] - 1] = True
    n = max(0, len(numbers) - order + 1)
    good = np.ones(n, bool)
    for k in range(order - 1):
        good &= ~last[k : k + n]
    at = np.flatnonzero(good)
    return np.stack([numbers[at + k] for k in range(order)], 1), at + order - 1


def planes(column: np.ndarray) -> bytes:
    """Numbers, byte by byte, which compresses what many of them have in common; before it their size and how many bytes there are."""
    raw = np.ascontiguousarray(column).view(np.uint8).reshape(-1, column.dtype.itemsize).T.tobytes()
    return bytes([column.dtype.itemsize]) + len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def from_planes(data: bytes, kind: type = np.int64) -> np.ndarray:
    raw = np.frombuffer(pa.decompress(data[9:], int.from_bytes(data[1:9], "little"), codec="zstd"), np.uint8)
    return np.ascontiguousarray(raw.reshape(data[0], -1).T).view(kind).reshape(-1)


def dealt(code: np.ndarray, parts: int, then: tuple[np.ndarray, ...], columns: list[np.ndarray]) -> pa.RecordBatch:
    """A row a part that these codes fall into: part and the columns' planes, ordered by `then` (the last one first)."""
    part = (code.view(U64) >> U64(32)).astype(np.int64) % parts
    order = np.lexsort((*then, part))
    own, first = np.unique(part[order], return_index=True)
    cuts = [*first.tolist(), len(order)]
    data = [pa.array([planes(c[order[a:b]]) for a, b in zip(cuts, cuts[1:])], pa.binary()) for c in columns]
    return pa.RecordBatch.from_arrays([pa.array(own), *data], ["part", *(f"c{k}" for k in range(len(columns)))])


def joined_planes(table: pa.Table, k: int, kind: type = np.int64) -> np.ndarray:
    return np.concatenate([from_planes(x, kind) for x in table.column(f"c{k}").to_pylist()])


def parts_for(total: int) -> int:
    return max(1, -(-total // PART))


def sieve(codes: DataFrame) -> np.ndarray:
    """A filter of a fixed size over the codes; it only spares work."""
    slot = F.pmod("code", F.lit(SIEVE_BITS)) + 1
    rows = codes.groupBy(F.call_function("bitmap_bucket_number", slot).alias("bucket")).agg(F.call_function("bitmap_construct_agg", F.call_function("bitmap_bit_position", slot)).alias("bits")).toArrow()
    out = np.zeros((SIEVE_BITS // 32768, 4096), np.uint8)
    for bucket, bits in zip(rows.column("bucket").to_pylist(), rows.column("bits")):
        out[bucket - 1] = np.frombuffer(bits.as_py(), np.uint8)
    return out.reshape(-1)


def passes(bits: np.ndarray, code: np.ndarray) -> np.ndarray:
    slot = code & (SIEVE_BITS - 1)
    return (bits[slot >> 3] >> (slot & 7).astype(np.uint8) & 1).astype(bool)


def kept_grams(train: DataFrame, words: np.ndarray, counts: np.ndarray, order: int, total: int, text: str = "text", pairs: np.ndarray | None = None) -> DataFrame:
    """code and n of the n-grams that occur LEAST times, and what belongs to their history.

    Bigrams: v, w (numbers of the words), share (the discounted share of v's occurrences) and left (the share of v's
    occurrences that is in no kept bigram; null for a frequent v, whose bigrams lie in several parts). A rare word's
    bigrams lie in one part, and as a word always has a next token their counts add up to the word's.
    Trigrams: uv and vw, the codes of their bigrams; pairs is a sieve of the bigrams that a kept trigram can have."""
    spark, parts = train.sparkSession, parts_for(total)
    shared, sifted = spark.sparkContext.broadcast((words, counts)), None if pairs is None else spark.sparkContext.broadcast(pairs)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, held, size = HashTable(shared.value[0]), [], 0

        def flushed() -> pa.RecordBatch:
            grams = np.concatenate(held)
            held.clear()
            code, first, n = np.unique(gram_codes(grams), return_index=True, return_counts=True)
            grams = grams[first]
            key = np.where(grams[:, 0] < 0, mix(grams[:, 0].view(U64)), code.view(U64)) if order == 2 else code
            n = n.astype(np.int32)
            return dealt(key, parts, tuple(grams.T[::-1]), [*grams.T, n])

        for batch in slices(batches):
            h, start = token_hashes(batch.column("text"))
            grams = grams_of(numbered(h, table), start, order)[0]
            if sifted is not None:
                grams = grams[passes(sifted.value, gram_codes(grams[:, :2]))]
                grams = grams[passes(sifted.value, gram_codes(grams[:, 1:]))]
            if len(grams):
                held.append(grams)
                size += len(grams)
            if size > 3_000_000:
                yield flushed()
                size = 0
        if size:
            yield flushed()

    def summed(table: pa.Table) -> pa.Table:
        grams = np.stack([joined_planes(table, k) for k in range(order)], 1)
        code, first, where = np.unique(gram_codes(grams), return_index=True, return_inverse=True)
        n = np.bincount(where, joined_planes(table, order, np.int32), len(code)).astype(np.int64)
        keep = n >= LEAST[order]
        grams, most = grams[first], n
        code, n = code[keep], n[keep]
        if order == 3:
            grams = grams[keep]
            return pa.table({"code": code, "n": n, "uv": gram_codes(grams[:, :2]), "vw": gram_codes(grams[:, 1:])})
        history, place = np.unique(grams[:, 0], return_inverse=True)
        c = np.where(history < 0, np.bincount(place, most, len(history)), np.append(shared.value[1], 0)[history.clip(-1)])
        grams, place = grams[keep], place[keep]
        share = (n - DISCOUNT) / c[place]
        left = (1 - np.bincount(place, share, len(history)))[place]
        return pa.table({"code": code, "n": n, "v": grams[:, 0], "w": grams[:, 1], "share": share, "left": pa.array(left, mask=grams[:, 0] >= 0)})

    more = "v long, w long, share double, left double" if order == 2 else "uv long, vw long"
    dealt_out = train.select(F.col(text).alias("text")).mapInArrow(task, "part long, " + ", ".join(f"c{k} binary" for k in range(order + 1)))
    return written(dealt_out.groupBy("part").applyInArrow(summed, f"code long, n long, {more}"), f"grams{order}", "zstd")


def fit_tables(train: DataFrame, counts: DataFrame, text: str = "text", share: float = Shares.word) -> Tables:
    """The model of all n-grams that occur LEAST times in the training texts; counts is count_tokens() of them."""
    spark = train.sparkSession
    row = counts.agg(F.sum("n"), F.count("n")).first()
    total, distinct = int(row[0] or 0), int(row[1] or 0)
    least = max(1.0, total * share)
    held = counts.where(F.col("n") >= least).toArrow()  # at most 1 / share rows
    words, n = held.column("h").to_numpy().view(U64), held.column("n").to_numpy()
    order = np.argsort(words)
    words, n = words[order], n[order]
    scale = total + ADD * (distinct + 1)
    negative = F.col("h").bitwiseOR(F.lit(-(1 << 63)))

    two = kept_grams(train, words, n, 2, total, text)
    seen = two.where("v >= 0").groupBy("v").agg(F.sum("share").alias("share")).toArrow()  # frequent words
    weights = np.zeros(len(words))
    weights[seen.column("v").to_numpy()] = np.maximum(1 - seen.column("share").to_numpy(), 1e-12)
    weights[weights == 0] = 1.0
    first = F.broadcast(spark.createDataFrame(pa.table({"v": np.arange(len(words)), "weight": weights})))
    second = F.broadcast(spark.createDataFrame(pa.table({"w": np.arange(len(words)), "p1": (n + ADD) / scale})))
    others = counts.where(F.col("n") < least).select(negative.alias("w"), ((F.col("n") + ADD) / scale).alias("p1"))
    # frequent words are few and are broadcast, so none is a hot key; others are joined
    rows = two.join(first, "v", "left").withColumn("weight", F.greatest(F.coalesce("left", "weight"), F.lit(1e-12)))
    rows = rows.where("w >= 0").join(second, "w").unionByName(rows.where("w < 0").join(others, "w"))
    rows = rows.select("code", "n", "share", (F.col("weight") * F.col("p1")).alias("lower"))

    grams = kept_grams(train, words, n, 3, total, text, sieve(two.where(F.col("n") >= LEAST[3]).select("code")))
    under = rows.where(F.col("n") >= LEAST[3])
    three = grams.join(under.select(F.col("code").alias("vw"), (F.col("share") + F.col("lower")).alias("lower")), "vw")
    three = three.join(two.where(F.col("n") >= LEAST[3]).select(F.col("code").alias("uv"), F.col("n").alias("c")), "uv")
    # the join has brought a state's trigrams together; its weight and one row that stands for it come from there
    three, state = three.withColumn("share", (F.col("n") - DISCOUNT) / F.col("c")), Window.partitionBy("uv")
    weight, gained = F.greatest(1 - F.sum("share").over(state), F.lit(1e-12)), F.log10(F.col("share") / (F.col("weight") * F.col("lower")) + 1)
    three = three.withColumns({"weight": weight, "one": F.col("code") == F.min("code").over(state)})
    three = written(three.select("code", "n", "uv", "c", "weight", "one", gained.alias("value")), "trigrams", "zstd")
    values = rows.select("code", "n", F.log10(F.col("share") / F.col("lower") + 1).alias("value"))
    values = values.unionByName(three.where("one").select(F.col("uv").alias("code"), F.col("c").alias("n"), F.log10("weight").alias("value")))
    values = values.unionByName(three.select("code", "n", "value"))
    values = written(values, "values", "zstd")

    rest = two.where("v < 0").groupBy("v").agg(F.max("left").alias("left"))
    rare = counts.where(F.col("n") < least).join(rest, negative == F.col("v"), "left")
    rare = written(rare.select("h", "n", F.log10(F.greatest(F.coalesce("left", F.lit(1.0)), F.lit(1e-12))).alias("weight")), "rare", "zstd")
    dropped(two, grams, three)
    return Tables(words, n, np.log10(weights), total, distinct, rare, values)


#: What is left to tell the codes of one part, which holds some PART of them, apart by: six bytes.
SHORT = np.dtype("V6")


def short(code: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(np.ascontiguousarray(code).view(np.uint8).reshape(-1, 8)[:, :6]).view(SHORT).reshape(-1)


def long_of(code: np.ndarray) -> np.ndarray:
    out = np.zeros((len(code), 8), np.uint8)
    out[:, :6] = np.ascontiguousarray(code).view(np.uint8).reshape(-1, 6)
    return mix(out.view(U64).reshape(-1))


def added(code: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sorted codes, the sum of each one's values)."""
    codes, where = np.unique(long_of(code) if code.dtype == SHORT else code.view(U64), return_inverse=True)
    return codes, np.bincount(where, value, len(codes))


def exact_sum(x: Column) -> Column:
    """A sum of logarithms that is the same in any order: they are added as whole numbers of 1e-10."""
    return F.sum(F.round(x * 1e10).cast("long")) / 1e10


def score_tables(docs: DataFrame, model: Tables, key: str = "doc_id", text: str = "text", most: int = HELD_GRAMS) -> DataFrame:
    """What score() returns, under the whole model: the n-grams of all texts meet the table's, part by part.

    Workers hold the most frequent n-grams, `most` at the very most, so that no key of the join is hot."""
    spark, total, scale, parts = docs.sparkSession, model.total, model.scale, parts_for(model.total)
    sizes = {r["k"]: r["count"] for r in model.values.groupBy(F.floor(F.log2("n")).cast("int").alias("k")).count().collect()}
    k = max(sizes, default=0) + 1
    while k > 0 and sum(c for j, c in sizes.items() if j >= k - 1) <= most:
        k -= 1
    often, others = model.values.where(F.col("n") >= 1 << k).toArrow(), model.values.where(F.col("n") < 1 << k)
    shared = spark.sparkContext.broadcast((model.words, np.log10((model.counts + ADD) / scale), model.weights, *added(often.column("code").to_numpy(), often.column("value").to_numpy()), sieve(others.select("code"))))
    source = docs.select(F.col(key).alias("key"), F.xxhash64(text).alias("th"), F.col(text).alias("text"))

    def tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        words = HashTable(shared.value[0])
        for batch in slices(batches):
            h, start = token_hashes(batch.column("text"))
            yield batch, h, start, words

    def per_text(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, logs, weights, codes, values, _ = shared.value
        table, row = HashTable(codes), TaskContext.get().partitionId() << 36
        for batch, h, start, words in tokens(batches):
            rows, at = len(start) - 1, words.find(h)
            known = at >= 0
            base, log = np.zeros(len(h)), np.zeros(len(h))
            base[known] = logs[at[known]]
            log[known] = base[known] + weights[at[known]]
            numbers = numbered(h, words)
            for size in (2, 3):
                grams, last = grams_of(numbers, start, size)
                spot = table.find(gram_codes(grams).view(U64))
                hit = spot >= 0
                log[last[hit]] += values[spot[hit]]
            cut = np.concatenate([[0], np.cumsum(np.add.reduceat(~known, start[:-1], dtype=np.int64))]).astype(np.int32)
            sums = [np.add.reduceat(x, start[:-1]) for x in (known.astype(np.int64), base, log)]
            yield pa.RecordBatch.from_arrays([pa.array(row + np.arange(rows)), batch.column("key"), batch.column("th"), pa.array(np.diff(start)), *map(pa.array, sums), pa.ListArray.from_arrays(pa.array(cut), pa.array(h[~known].view(np.int64)))], ["row", "key", "th", "n_tokens", "n_known", "base", "log", "rare"])
            row += rows

    def asked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, bits = shared.value[3], shared.value[5]
        table, held, size = HashTable(codes), [], 0

        def flushed() -> pa.RecordBatch:
            code, th = (np.concatenate(x) for x in zip(*held))
            held.clear()
            return dealt(code, parts, (code, th), [short(code), th])  # by text, whose hash then costs next to nothing

        for batch, h, start, words in tokens(batches):
            numbers, th = numbered(h, words), np.repeat(batch.column("th").to_numpy(zero_copy_only=False), np.diff(start))
            for n in (2, 3):
                grams, last = grams_of(numbers, start, n)
                code = gram_codes(grams)
                pick = np.flatnonzero(passes(bits, code))
                pick = pick[table.find(code[pick].view(U64)) < 0]
                held.append((code[pick], th[last[pick]]))
                size += len(pick)
            if size > 2_000_000:
                yield flushed()
                size = 0
        if size:
            yield flushed()

    def answered(left: pa.Table, right: pa.Table) -> pa.Table:
        """What the texts have gathered in this part, dealt by text: a row for each part that the texts fall into."""
        if not len(left) or not len(right):
            return pa.table({"part": pa.array([], pa.int64()), "c0": pa.array([], pa.binary()), "c1": pa.array([], pa.binary())})
        codes, value = added(joined_planes(right, 0, SHORT), joined_planes(right, 1, np.float64))
        spot = HashTable(codes).find(long_of(joined_planes(left, 0, SHORT)))
        th, where = np.unique(joined_planes(left, 1)[spot >= 0], return_inverse=True)
        more = np.rint(np.bincount(where, value[spot[spot >= 0]], len(th)) / UNIT).astype(np.int64)
        return pa.Table.from_batches([dealt(th, parts, (th,), [th, more])])

    def gathered(table: pa.Table) -> pa.Table:
        th, where = np.unique(joined_planes(table, 0), return_inverse=True)
        more = np.zeros(len(th), np.int64)
        np.add.at(more, where, joined_planes(table, 1))
        return pa.table({"th": th, "grams": more * UNIT})

    def stored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                code = batch.column("code").to_numpy()
                yield dealt(code, parts, (code,), [short(code), batch.column("value").to_numpy()])

    kind = source.schema["key"].dataType.simpleString()
    seen = written(source.mapInArrow(per_text, f"row long, key {kind}, th long, n_tokens long, n_known long, base double, log double, rare array<long>"), "scored")
    form = "part long, c0 binary, c1 binary"
    left = source.mapInArrow(asked, form).groupBy("part")
    right = others.select("code", "value").mapInArrow(stored, form).groupBy("part")
    grams = left.cogroup(right).applyInArrow(answered, form).groupBy("part").applyInArrow(gathered, "th long, grams double")
    grams = written(grams, "sums")  # the n-grams' shuffles, most of the disk, go before the next ones begin
    # equal texts have equal sums, so each one's is its share of what all of them gathered
    grams = seen.groupBy("th").agg(F.count("*").alias("copies")).join(grams, "th").select("th", (F.col("grams") / F.col("copies")).alias("grams"))
    rare = seen.select("row", F.explode("rare").alias("h")).join(model.rare, "h", "left")
    one = F.log10((F.coalesce("n", F.lit(0)) + F.lit(ADD)) / F.lit(scale))
    part = rare.groupBy("row").agg(F.count("n").alias("found"), exact_sum(one).alias("more"), exact_sum(F.coalesce("weight", F.lit(0.0))).alias("weight"))
    joined = seen.drop("rare").join(part, "row", "left").join(grams, "th", "left")
    zero = lambda c: F.coalesce(c, F.lit(0.0))
    score = F.round(F.col("log") + zero("more") + zero("weight") + zero("grams"), 6)
    return joined.select(F.col("key").alias(key), "n_tokens", (F.col("n_known") + F.coalesce("found", F.lit(0))).alias("n_known"), (F.col("base") + zero("more")).alias("base_score"), score.alias("score"))


def op10_backoff_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    train = docs.where(remainder("doc_id", 10) != 0)
    counts = written(count_tokens(train), "counts")
    model = fit_tables(train, counts)
    rows = score_tables(docs, model)
    return rows.select("doc_id", (remainder("doc_id", 10) == 0).alias("held_out"), "n_tokens", "n_known", F.lit(model.total).cast("long").alias("train_tokens"), "base_score", "score", (F.col("score") / F.col("n_tokens")).alias("mean_score"))
