"""Language identification by a convolutional network over bytes.

Byte embedding -> filters of several widths -> max pooling over a window of fixed length -> softmax. The network is
trained here in numpy on a bounded sample of labelled texts and applied to every window of every whole text. At
prediction time a filter is a sum of table look-ups, since a byte's (or byte pair's) share in it can be tabled.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import column_bytes, documents, kept_and_text, remainder, slices

LENGTH = 256
WIDTHS = (2, 3, 4)
FILTERS, EMBED = 8, 8
#: About so many labelled texts of each language, those with the least hashes (2 * TRAIN_TEXTS on the average at the very most),
#: and so many windows of each are used for training.
TRAIN_TEXTS = 300
TRAIN_WINDOWS = 6
UNKNOWN = "und"
has_letter = re.compile(r"[^\W\d_]").search

FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
FOLD[48:58] = 48
FOLD[9:14] = 32


def folded(raw: np.ndarray) -> np.ndarray:
    """Lower case for ASCII and the Latin-1 letters, one digit, one white space."""
    out = FOLD[raw]
    if len(out) > 1:
        second = np.flatnonzero((raw[:-1] == 0xC3) & (raw[1:] >= 0x80) & (raw[1:] <= 0x9E)) + 1
        out[second] = raw[second] + 0x20
    return out


def windows_of(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(windows x LENGTH bytes, windows before each row): every byte of every row is in a window; ends are filled with spaces."""
    size = np.diff(offsets)
    count = -(-size // LENGTH)
    before = np.concatenate([[0], np.cumsum(count)])
    out = np.full(int(before[-1]) * LENGTH, 32, np.uint8)
    place = np.arange(len(raw)) + np.repeat(before[:-1] * LENGTH - offsets[:-1], size)
    out[place] = folded(raw)
    return out.reshape(-1, LENGTH), before


@dataclass
class ByteNet:
    labels: list[str]
    embed: np.ndarray
    filters: list[np.ndarray]  # of each width: (width x EMBED x FILTERS)
    bias: np.ndarray
    out: np.ndarray
    out_bias: np.ndarray

    @classmethod
    def fresh(cls, labels: list[str], seed: int = 5) -> ByteNet:
        rng = np.random.default_rng(seed)
        n = FILTERS * len(WIDTHS)
        return cls(labels, rng.normal(0, 0.5, (256, EMBED)).astype(np.float32), [rng.normal(0, (w * EMBED) ** -0.5, (w, EMBED, FILTERS)).astype(np.float32) for w in WIDTHS], np.zeros(n, np.float32), rng.normal(0, 0.1, (n, len(labels))).astype(np.float32), np.zeros(len(labels), np.float32))

    def tables(self) -> None:
        """Look-ups for prediction: of a filter's first and second pair of bytes, and of a single byte."""
        single = [np.einsum("be,wef->wbf", self.embed, f) for f in self.filters]
        pair = lambda t, k: (t[k][:, None, :] + t[k + 1][None, :, :]).reshape(65536, FILTERS)
        self.looked = [[(0, pair(t, 0)) if w > 1 else (0, t[0])] + ([(2, pair(t, 2))] if w == 4 else [(2, t[2])] if w == 3 else []) for w, t in zip(WIDTHS, single)]

    def pooled(self, x: np.ndarray) -> np.ndarray:
        codes = x[:, :-1].astype(np.int32) << 8 | x[:, 1:]
        out = []
        for w, looks in zip(WIDTHS, self.looked):
            n = x.shape[1] - w + 1
            total = None
            for at, table in looks:
                source = codes if len(table) == 65536 else x
                part = table[source[:, at : at + n]]
                total = part if total is None else np.add(total, part, out=total)
            out.append(total.max(1))
        return np.maximum(np.concatenate(out, 1) + self.bias, 0)

    def predict(self, x: np.ndarray) -> np.ndarray:
        """Probabilities of each window."""
        z = np.concatenate([self.pooled(x[a : a + 256]) for a in range(0, len(x), 256)]) @ self.out + self.out_bias
        z = np.exp(z - z.max(1, keepdims=True))
        return z / z.sum(1, keepdims=True)

    def train(self, x: np.ndarray, y: np.ndarray, epochs: int = 3, batch: int = 64, rate: float = 0.01, seed: int = 7) -> ByteNet:
        """Cross entropy, Adam steps; the gradient runs through the place that won each maximum."""
        rng = np.random.default_rng(seed)
        weights = [self.embed, *self.filters, self.bias, self.out, self.out_bias]
        first, second, step = [np.zeros_like(w) for w in weights], [np.zeros_like(w) for w in weights], 0
        for epoch in range(epochs):
            order = rng.permutation(len(x))
            rate_now = rate / (1 + 2 * epoch)
            for a in range(0, len(x), batch):
                rows = order[a : a + batch]
                own, truth = x[rows], y[rows]
                e = self.embed[own]
                best, where = [], []
                for w, f in zip(WIDTHS, self.filters):
                    n = own.shape[1] - w + 1
                    s = sum(e[:, k : k + n] @ f[k] for k in range(w))
                    at = s.argmax(1)
                    where.append(at)
                    best.append(np.take_along_axis(s, at[:, None, :], 1)[:, 0])
                h = np.concatenate(best, 1) + self.bias
                relu = np.maximum(h, 0)
                z = relu @ self.out + self.out_bias
                p = np.exp(z - z.max(1, keepdims=True))
                p /= p.sum(1, keepdims=True)
                p[np.arange(len(truth)), truth] -= 1
                p /= len(truth)
                back = (p @ self.out.T) * (h > 0)
                grads = [np.zeros_like(w) for w in weights]
                grads[-3], grads[-2], grads[-1] = back.sum(0), relu.T @ p, p.sum(0)
                row = np.arange(len(rows))[:, None]
                for i, (w, f) in enumerate(zip(WIDTHS, self.filters)):
                    g = back[:, i * FILTERS : (i + 1) * FILTERS]
                    for k in range(w):
                        byte = own[row, where[i] + k]
                        grads[1 + i][k] = np.einsum("nf,nfe->ef", g, self.embed[byte])
                        np.add.at(grads[0], byte, g[:, :, None] * f[k].T[None])
                step += 1
                for w, g, m, v in zip(weights, grads, first, second):
                    m += 0.1 * (g - m)
                    v += 0.001 * (g * g - v)
                    w -= rate_now * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        return self


def fit(labelled: DataFrame, key: str = "doc_id", text: str = "text", label: str = "lang", per_label: int = TRAIN_TEXTS) -> ByteNet | None:
    """A network trained on about per_label texts of each label; None if there is nothing to learn from.

    Which texts is told by a hash of the text alone, and equal ones count once, so that copies crowd nothing out."""
    rows = labelled.where(F.col(label).isNotNull() & F.col(text).isNotNull())
    share = F.shiftrightunsigned(F.xxhash64(F.col(text)), 11).cast("double") / F.lit(float(1 << 53))
    size = rows.groupBy(F.col(label).alias("label")).count().collect()  # a row a language
    if not size:
        return None
    # at most about per_label distinct texts of each label fall below this share of the hash range
    below = F.create_map(*[F.lit(x) for r in size for x in (r["label"], per_label / r["count"])])
    picked = rows.where(share < below[F.col(label)]).groupBy(F.col(label).alias("label"), F.col(text).alias("text")).agg(F.min(F.col(key)).alias("key"))
    gap = F.greatest(F.length("text") - LENGTH, F.lit(0)) / (TRAIN_WINDOWS - 1)  # windows are spread evenly over the whole text
    spread = F.array_distinct(F.transform(F.sequence(F.lit(0), F.lit(TRAIN_WINDOWS - 1)), lambda i: (1 + i * gap).cast("int")))
    sample = picked.select("label", "key", F.explode(F.transform(spread, lambda at: F.col("text").substr(at, F.lit(LENGTH)))).alias("text")).toArrow().sort_by([("label", "ascending"), ("key", "ascending"), ("text", "ascending")])
    labels = sorted(set(sample.column("label").to_pylist()))
    if not labels:
        return None
    raw, offsets = column_bytes(sample.column("text"))
    x, before = windows_of(raw, offsets)
    y = np.repeat([labels.index(v) for v in sample.column("label").to_pylist()], np.diff(before))
    return ByteNet.fresh(labels).train(x, y) if len(x) else None


def predicted(docs: DataFrame, net: ByteNet | None, text: str = "text", keep: tuple[str, ...] = ("doc_id",), flat: bool = True) -> DataFrame:
    """The kept columns (flat=False: as one struct, kept), lang_pred and score: the label with the highest mean probability
    over all windows, and that mean.

    A text that is null or has no letter, and any text where nothing was learned, is `und` with score 0."""
    source, kept, inside = kept_and_text(docs, keep, text)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if net is not None:
            net.tables()
        for batch in slices(batches, inside=inside):
            column = batch.column("text")
            letters = np.array([bool(t and has_letter(t)) for t in column.to_pylist()])
            best, score = np.full(len(letters), -1), np.zeros(len(letters))
            if net is not None and letters.any():
                x, before = windows_of(*column_bytes(column))
                p = net.predict(x)
                full = np.flatnonzero(letters)
                mean = np.add.reduceat(p, before[:-1][full]) if len(full) == len(letters) else np.array([p[before[i] : before[i + 1]].sum(0) for i in full])
                mean = mean / np.diff(before)[full][:, None]
                best[full], score[full] = mean.argmax(1), mean.max(1)
            yield pa.RecordBatch.from_arrays([batch.column("kept"), pa.array([UNKNOWN if b < 0 else net.labels[b] for b in best], pa.string()), pa.array(np.clip(score, 0, 1).astype(np.float64))], ["kept", "lang_pred", "score"])

    return source.mapInArrow(task, f"kept {kept}, lang_pred string, score double").select("kept.*" if flat else "kept", "lang_pred", "score")


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text", "lang")
    net = fit(docs.where(remainder("doc_id", 4) != 2))
    return predicted(docs, net).select("doc_id", (remainder("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")
