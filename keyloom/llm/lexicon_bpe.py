"""BPE encoding and decoding through a minimal acyclic transducer of the corpus's frequent words.

The frequent words (by share of all words, so their number is bounded whatever the input) are compiled into an
automaton that shares prefixes and suffixes; the outputs on a path add up to the word's number, which leads to its
ids. The automaton is one file, mapped into memory by every worker. Words outside it are merged exactly.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import os
import re
import struct
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, HashTable, cached, documents, filesystem, mix, slices, workspace, written

#: A word is frequent if at least one of 2^18 words is this word; there can't be more than 2^18 such words.
FREQUENT = 1.0 / (1 << 18)
MAGIC = b"KLLEXIC1"
NEVER = 1 << 30


def byte_alphabet() -> list[str]:
    """The printable stand-in for each byte, as byte-level tokenisers have it."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, spare = [""] * 256, 256
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b], spare = chr(spare), spare + 1
    return out


STAND_IN = dict(enumerate(byte_alphabet()))


# ---- the automaton


class Lexicon:
    """Arrays of a minimal acyclic transducer over bytes; words have numbers 0, 1, ... in sorted order."""

    def __init__(self, arc_key: np.ndarray, arc_to: np.ndarray, arc_out: np.ndarray, final: np.ndarray, id_start: np.ndarray, ids: np.ndarray):
        self.arc_key, self.arc_to, self.arc_out, self.final, self.id_start, self.ids = arc_key, arc_to, arc_out, final, id_start, ids

    @classmethod
    def build(cls, words: dict[bytes, list[int]]) -> Lexicon:
        """Adds the words in sorted order; what can't change any more is replaced by an equal state seen before."""
        order = sorted(words)
        arcs: list[dict[int, int]] = [{}]  # by state: byte -> state
        ends = [False]
        known: dict[tuple, int] = {}
        free: list[int] = []
        path: list[int] = [0]
        before = b""

        def fold(depth: int) -> None:
            while len(path) > depth + 1:
                state = path.pop()
                shape = (ends[state], *arcs[state].items())
                twin = known.setdefault(shape, state)
                if twin != state:
                    arcs[path[-1]][before[len(path) - 1]] = twin
                    arcs[state] = {}
                    free.append(state)

        for word in order:
            same = len(os.path.commonprefix([before, word]))
            fold(same)
            for b in word[same:]:
                if free:
                    new = free.pop()
                    arcs[new], ends[new] = {}, False
                else:
                    new = len(arcs)
                    arcs.append({})
                    ends.append(False)
                arcs[path[-1]][b] = new
                path.append(new)
            ends[path[-1]] = True
            before = word
        fold(0)
        # number of words from each state on; the output of an arc is the number of words before it
        count: dict[int, int] = {}
        stack = [0]
        while stack:
            state = stack[-1]
            todo = [t for t in arcs[state].values() if t not in count]
            if todo:
                stack.extend(todo)
            else:
                count[state] = ends[state] + sum(count[t] for t in arcs[state].values())
                stack.pop()
        number = {s: i for i, s in enumerate(sorted(count))}
        keys, to, out = [], [], []
        for s in sorted(count):
            passed = int(ends[s])
            for b, t in sorted(arcs[s].items()):
                keys.append(number[s] << 8 | b)
                to.append(number[t])
                out.append(passed)
                passed += count[t]
        lengths = [len(words[w]) for w in order]
        return cls(np.array(keys, np.int64), np.array(to, np.int64), np.array(out, np.int64), np.array([ends[s] for s in sorted(count)], np.uint8), np.concatenate([[0], np.cumsum(lengths, dtype=np.int64)]).astype(np.int64), np.array([i for w in order for i in words[w]], np.uint32))

    def save(self, uri: str) -> None:
        parts = [np.ascontiguousarray(x) for x in (self.arc_key, self.arc_to, self.arc_out, self.id_start, self.ids, self.final)]
        head = MAGIC + np.array([len(p) for p in parts], np.int64).tobytes()
        fs, path = filesystem(uri)
        fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
        with fs.open_output_stream(path) as out:
            out.write(head + b"".join(p.tobytes() for p in parts))

    @classmethod
    def load(cls, uri: str) -> Lexicon:
        """Maps the file into memory; from a store without local paths its bytes are read (their number is bounded)."""
        fs, path = filesystem(uri)
        if fs.type_name == "local":
            raw = np.memmap(path, np.uint8, "r")
        else:
            with fs.open_input_stream(path) as source:
                raw = np.frombuffer(source.read(), np.uint8)
        if bytes(raw[:8]) != MAGIC:
            raise ValueError(f"not a lexicon: {uri}")
        sizes, at, parts = raw[8:56].view(np.int64), 56, []
        for n, kind in zip(sizes, (np.int64, np.int64, np.int64, np.int64, np.uint32, np.uint8)):
            size = int(n) * np.dtype(kind).itemsize
            parts.append(np.frombuffer(raw, kind, int(n), at))
            at += size
        key, to, out, start, ids, final = parts
        return cls(key, to, out, final, start, ids)

    def numbers(self, words: list[bytes]) -> np.ndarray:
        """The number of each word, -1 if absent; all words take their k-th step together."""
        length = np.array([len(w) for w in words], np.int64)
        raw = np.frombuffer(b"".join(words), np.uint8)
        at = np.cumsum(length) - length
        state, out = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        alive = np.arange(len(words)) if len(self.arc_key) else np.zeros(0, np.int64)
        if not len(self.arc_key):
            state[:] = -1
        step = 0
        while len(alive):
            more = length[alive] > step
            alive = alive[more]
            if not len(alive):
                break
            key = state[alive] << 8 | raw[at[alive] + step]
            arc = np.searchsorted(self.arc_key, key)
            arc[arc == len(self.arc_key)] = 0
            hit = self.arc_key[arc] == key
            state[alive[~hit]] = -1
            alive, arc = alive[hit], arc[hit]
            out[alive] += self.arc_out[arc]
            state[alive] = self.arc_to[arc]
            step += 1
        return np.where((state >= 0) & (self.final[state] == 1), out, -1)

    def ids_of(self, number: int) -> np.ndarray:
        return self.ids[self.id_start[number] : self.id_start[number + 1]]


# ---- exact merging


class Merger:
    """BPE with word ends: the pair of least rank, leftmost first, until none is left."""

    def __init__(self, vocabulary: str):
        about = json.loads(open(vocabulary, encoding="utf-8").read())
        model = about["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.end = model.get("end_of_word_suffix") or ""
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        self.rank = {(a, b): i for i, (a, b) in enumerate(pairs)}
        code = np.array([self.vocab[a] << 32 | self.vocab[b] for a, b in pairs], np.int64).view(U64)
        order = np.argsort(mix(code))
        self.pairs = HashTable(mix(code)[order])
        self.pair_rank = np.append(order, NEVER).astype(np.int32)  # the last is for pairs that never merge
        self.pair_to = np.append(np.array([self.vocab[a + b] for a, b in pairs], np.int64)[order], 0)
        self.inside = np.array([self.vocab[STAND_IN[b]] for b in range(256)])
        self.last = np.array([self.vocab[STAND_IN[b] + self.end] for b in range(256)])

    def symbols(self, word: bytes) -> list[str]:
        """word as UTF-8 bytes."""
        parts = [STAND_IN[b] for b in word]
        if parts:
            parts[-1] += self.end
        return self._long(parts) if len(parts) > 48 else self._short(parts)

    def ids(self, word: bytes) -> list[int]:
        return [self.vocab[s] for s in self.symbols(word)]

    def many(self, words: list[bytes]) -> list[list[int]]:
        """Ids of non-empty words. Words of about one length take each merge together, every one its own least pair."""
        out: list[list[int]] = [[]] * len(words)
        length = np.array([len(w) for w in words], np.int64)
        for low, high in ((0, 6), (6, 9), (9, 13), (13, 20), (20, 48)):
            rows = np.flatnonzero((length > low) & (length <= high))
            step = min(20_000, 260_000 // high)  # its tables have a bounded size
            for a in range(0, len(rows), step):
                some = rows[a : a + step]
                for r, ids in zip(some.tolist(), self._together([words[r] for r in some], length[some], high)):
                    out[r] = ids
        for r in np.flatnonzero(length > 48).tolist():
            out[r] = self.ids(words[r])
        return out

    def _together(self, words: list[bytes], length: np.ndarray, width: int) -> Iterator[list[int]]:
        n, place, row = len(words), np.arange(width), np.arange(len(words))
        raw = np.frombuffer(b"".join(w.ljust(width, b" ") for w in words), np.uint8).reshape(n, width)
        symbol = self.inside[raw]
        symbol[row, length - 1] = self.last[raw[row, length - 1]]
        length = length.copy()

        def find(left: np.ndarray, right: np.ndarray) -> np.ndarray:
            return self.pairs.find(mix((left << 32 | right).view(U64)))

        pair = np.full((n, width), -1, np.int64)  # of each place with the next one
        some = place[None, :-1] < length[:, None] - 1
        pair[:, :-1][some] = find(symbol[:, :-1][some], symbol[:, 1:][some])
        live = row
        while len(live):
            rank = self.pair_rank[pair[live]]
            at = rank.argmin(1)
            go = rank[np.arange(len(live)), at] < NEVER
            live, at = live[go], at[go]
            if not len(live):
                break
            to = self.pair_to[pair[live, at]]
            take = np.minimum(place[None, :] + (place[None, :] > at[:, None]), width - 1)
            symbol[live] = np.take_along_axis(symbol[live], take, 1)
            pair[live] = np.take_along_axis(pair[live], take, 1)
            symbol[live, at] = to
            length[live] -= 1
            pair[live, np.maximum(length[live] - 1, 0)] = -1
            more = at + 1 < length[live]
            r, c = live[more], at[more]
            pair[r, c] = find(symbol[r, c], symbol[r, c + 1])
            more = at > 0
            r, c = live[more], at[more]
            pair[r, c - 1] = find(symbol[r, c - 1], symbol[r, c])
        for r, n in zip(symbol.tolist(), length.tolist()):
            yield r[:n]

    def _short(self, parts: list[str]) -> list[str]:
        get, none = self.rank.get, 1 << 60
        while len(parts) > 1:
            ranks = [get(p, none) for p in zip(parts, parts[1:])]
            best = min(ranks)
            if best == none:
                break
            i = ranks.index(best)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return parts

    def _long(self, parts: list[str]) -> list[str]:
        n = len(parts)
        after, before, text = list(range(1, n + 1)), list(range(-1, n - 1)), list(parts)
        heap = [(r, i, text[i], text[i + 1]) for i in range(n - 1) if (r := self.rank.get((text[i], text[i + 1]))) is not None]
        heapq.heapify(heap)
        gone = [False] * n

        def push(i: int) -> None:
            j = after[i]
            if i >= 0 and j < n and (r := self.rank.get((text[i], text[j]))) is not None:
                heapq.heappush(heap, (r, i, text[i], text[j]))

        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if gone[i] or j >= n or text[i] != a or text[j] != b:
                continue
            text[i], gone[j] = a + b, True
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
            push(i)
            if before[i] >= 0:
                push(before[i])
        return [t for t, g in zip(text, gone) if not g]


# ---- words of a text


class Cutter:
    """Normalises and cuts as the vocabulary file says. Texts are first split at ASCII white space, which no word crosses."""

    def __init__(self, vocabulary: str):
        import regex
        from tokenizers import Tokenizer

        about = json.loads(open(vocabulary, encoding="utf-8").read())
        self.special = {t["content"]: t["id"] for t in about["added_tokens"]}
        # the library only normalises and cuts here, for which it needs neither the vocabulary nor the merges
        self.tokenizer = Tokenizer.from_str(json.dumps(about | {"added_tokens": [], "post_processor": None, "model": {"type": "BPE", "vocab": {}, "merges": []}}))
        self.is_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")")
        # fixed value: the word pattern of the vocabulary file
        self.find = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+").findall
        self.back = {ord(c): b for b, c in STAND_IN.items()}

    def words(self, chunk: bytes) -> list[bytes]:
        """Words of a piece without ASCII white space. Beyond the Latin blocks the library normalises and cuts."""
        text = chunk.decode()
        if text.isascii() or max(text) < "ɐ":
            return [w.encode() for w in self.find(text.lower())]
        text = self.tokenizer.normalizer.normalize_str(text)
        return [w.translate(self.back).encode("latin-1") for w, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(text)]


def frequent_words(docs: DataFrame, vocabulary: str, text: str = "text", share: float = FREQUENT) -> list[bytes]:
    """Words that make up at least this share of all words of all texts: at most 1 / share."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cutter, chunks = Cutter(vocabulary), Counter()

        def flushed() -> pa.RecordBatch:
            words: Counter = Counter()
            for chunk, n in chunks.items():
                for w in cutter.words(chunk):
                    words[w] += n
            chunks.clear()
            return pa.RecordBatch.from_arrays([pa.array(list(words.keys()), pa.binary()), pa.array(list(words.values()), pa.int64())], ["word", "n"])

        for batch in slices(batches):
            for t in batch.column("text").to_pylist():
                if t:
                    chunks.update(t.encode().split())
            if len(chunks) > 200_000:
                yield flushed()
        yield flushed()

    counts = written(docs.select(F.col(text).alias("text")).mapInArrow(task, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")), "words")
    total = counts.agg(F.sum("n")).first()[0] or 0
    return [bytes(r[0]) for r in counts.where(F.col("n") >= total * share).select("word").toLocalIterator()]


class LexiconBpe:
    """encode() and decode() in a worker, given the mapped lexicon."""

    def __init__(self, lexicon: Lexicon, vocabulary: str, kept: int = 300_000):
        self.lexicon, self.merger, self.cutter, self.kept = lexicon, Merger(vocabulary), Cutter(vocabulary), kept
        token = {i: b" " + t.encode() for known in (self.merger.vocab, self.cutter.special) for t, i in known.items()}
        self.token = pa.array([token.get(i, b"") for i in range(max(token) + 1)], pa.large_binary())  # a space before each
        self.ids: dict[bytes, bytes] = {}  # of pieces met before

    def _learn(self, chunks: list[bytes]) -> None:
        cut = [self.cutter.words(c) for c in chunks]
        distinct = list({w for ws in cut for w in ws})
        number = self.lexicon.numbers(distinct)
        new = [w for w, n in zip(distinct, number.tolist()) if n < 0]
        lists = dict(zip(new, self.merger.many(new)))
        lists.update((w, self.lexicon.ids_of(n).tolist()) for w, n in zip(distinct, number.tolist()) if n >= 0)
        packed = {w: struct.pack(f"<{len(ids)}I", *ids) for w, ids in lists.items()}
        for c, ws in zip(chunks, cut):
            self.ids[c] = packed[ws[0]] if len(ws) == 1 else b"".join([packed[w] for w in ws])

    def encode(self, texts: list[str]) -> list[tuple[bytes, bytes]]:
        """(ids as little-endian unsigned 32-bit integers, decoded text as UTF-8) of each text."""
        pieces = [self.cutter.is_special.split(t) if "<|" in t else [t] for t in texts]
        chunks = [[p.encode().split() for p in ps] for ps in pieces]
        used = set().union(*(c for cs in chunks for c in cs))
        if len(self.ids) > self.kept:  # what this call needs stays
            self.ids = {c: self.ids[c] for c in used.intersection(self.ids)}
        self._learn(list(used.difference(self.ids)))
        out = []
        for ps, cs in zip(pieces, chunks):
            ids = []
            for k, (p, c) in enumerate(zip(ps, cs)):
                if k % 2:  # a special token
                    ids.append(np.array([self.cutter.special[p]], "<u4").tobytes())
                else:
                    ids.extend(map(self.ids.__getitem__, c))
            out.append(b"".join(ids))
        return list(zip(out, self.decoded(out)))

    def decoded(self, texts: list[bytes]) -> list[bytes]:
        """The text of each one's ids: the tokens of all of them are laid out at once and cut between the texts."""
        ids = np.frombuffer(b"".join(texts), "<u4")
        _, offsets, data = self.token.take(pa.array(ids)).buffers()
        at = np.frombuffer(offsets, np.int64)[np.cumsum([0, *(len(t) // 4 for t in texts)])].tolist() if len(ids) else [0] * (len(texts) + 1)
        raw = memoryview(data or b"")
        return [bytes(raw[a + 1 : b]) for a, b in zip(at, at[1:])]

    def decode(self, ids: list[int]) -> str:
        return self.decoded([np.array(ids, "<u4").tobytes()])[0].decode()


def worker_of(lexicon: str, vocabulary: str) -> LexiconBpe:
    """One encoder a worker process for the lexicon in use, kept between tasks."""
    return cached(f"lexicon {lexicon} {vocabulary}", lambda: LexiconBpe(Lexicon.load(lexicon), vocabulary))


def compile_lexicon(docs: DataFrame, vocabulary: str, text: str = "text", share: float = FREQUENT) -> str:
    """Build the lexicon of docs; return the URI of its file in the shared folder."""
    merger = Merger(vocabulary)
    words = {w: merger.ids(w) for w in frequent_words(docs, vocabulary, text, share)}
    uri = workspace(docs.sparkSession, "lexicon") + "/lexicon.bin"
    Lexicon.build(words).save(uri)
    return uri


def encode_columns(docs: DataFrame, vocabulary: str, lexicon: str, text: str = "text", keep: list[str] | None = None, ids: bool = False, decoded: bool = False) -> DataFrame:
    """The kept columns and n_tokens, ids_sha256, decoded_sha256 of each row; with ids=True also token_ids, with decoded=True the text decoded.

    A null or empty text has no ids. The kept columns may have any names but those."""
    keep = ["doc_id"] if keep is None else keep
    source = docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("kept"), F.col(text).alias("text"))
    extra = ", token_ids array<int>" * ids + ", decoded string" * decoded
    names = ["kept", "n_tokens", "ids_sha256", "decoded_sha256", *["token_ids"] * ids, *["decoded"] * decoded]

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = worker_of(lexicon, vocabulary)
        for batch in slices(batches, caching=True):
            done = bpe.encode(["" if t is None else t for t in batch.column("text").to_pylist()])
            columns = [batch.column("kept"), pa.array([len(i) // 4 for i, _ in done], pa.int64()), pa.array([hashlib.sha256(i).hexdigest() for i, _ in done], pa.string()), pa.array([hashlib.sha256(d).hexdigest() for _, d in done], pa.string())]
            if ids:
                values = pa.array(np.frombuffer(b"".join(i for i, _ in done), "<u4").astype(np.int32))
                offsets = pa.array(np.cumsum([0, *(len(i) // 4 for i, _ in done)]).astype(np.int32))
                columns.append(pa.ListArray.from_arrays(offsets, values))
            if decoded:
                columns.append(pa.array([d.decode() for _, d in done], pa.string()))
            yield pa.RecordBatch.from_arrays(columns, names)

    kept = source.schema["kept"].dataType.simpleString()
    out = source.mapInArrow(task, f"kept {kept}, n_tokens long, ids_sha256 string, decoded_sha256 string{extra}")
    return out.select("kept.*", *out.columns[1:])


def op6_lexicon_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyloom import _tokenizer_assets

    vocabulary = _tokenizer_assets.path("word_bpe_49k.json")
    docs = documents(spark, sf_dir)
    return encode_columns(docs, vocabulary, compile_lexicon(docs, vocabulary))
