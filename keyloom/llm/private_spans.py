"""Personal data: exact base patterns, and a semi-Markov conditional random field that adds spans.

The field scores whole candidate segments of up to MAX_TOKENS tokens, so features can look at a span as one thing
(its digits, its shape, its checksum, what stands before it); dynamic programming over positions, segment lengths and
types chooses boundaries and types jointly. It is trained here, by the gradient of the exact likelihood, on made-up
sentences that hold the kinds in many written forms beside numbers that are not private.
"""

from __future__ import annotations

import bisect
import hashlib
import re
from collections.abc import Iterator
from functools import cache
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, kept_and_text, slices

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "secret")
LABELS = ("none", *KINDS)
MAX_TOKENS = 6

# ---- base patterns

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
domain = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+").match
address = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}").finditer
digits = re.compile(r"[0-9](?:[ -]?[0-9])++").finditer
dialled = re.compile(r"\+[0-9][ ().0-9-]+[0-9]").finditer
not_digit = re.compile(r"[^0-9]")


def luhn(number: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(number)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Only what stands around an @ can match, so a text costs no more than its length."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := domain(text, at + 1)):
            out.append((start, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by kind as listed, then start."""
    out = [("email", *s) for s in emails(text)] if "@" in text else []
    if not has_digit(text):
        return out
    out += [("ip", *m.span()) for m in address(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    out += [("card", *m.span()) for m in digits(text) if 16 <= len(d := not_digit.sub("", m[0])) <= 19 and luhn(d)]
    if "+" in text:
        out += [("phone", *m.span()) for m in dialled(text) if 8 <= len(not_digit.sub("", m[0])) <= 15]
    return out


has_digit = re.compile("[0-9]").search

# ---- segment features

EMAIL = re.compile(r"[\w.%+-]+@[\w-]+(?:\.[\w-]+)+").fullmatch
HIDDEN_EMAIL = re.compile(r"[\w.%+-]+\s*[\[({<]\s*at\s*[\])}>]\s*[\w-]+(?:\s*(?:\.|[\[({<]\s*dot\s*[\])}>])\s*[\w-]+)+", re.I).fullmatch
QUAD = re.compile(r"\d{1,3}(?:\.\d{1,3}){3}").fullmatch
PHONE = re.compile(r"(?:\+\d{1,3}[\s.-]?)?(?:\(\d{2,4}\)|\d{2,4})[\s.-]\d{3,4}[\s.-]\d{3,4}").fullmatch
HEX = re.compile(r"[0-9a-fA-F]{24,}").fullmatch
ACCESS = re.compile(r"[A-Z0-9]{16,40}").fullmatch
MIXED = re.compile(r"(?=.*[0-9])(?=.*[A-Za-z])[A-Za-z0-9_+/=-]{20,}").fullmatch
DATE = re.compile(r"\d{1,4}[-/.]\d{1,2}[-/.]\d{1,4}").fullmatch
NUMBER = re.compile(r"[$€]?\d+(?:[.,]\d+)*%?").fullmatch
AFTER_SECRET = re.compile(r"(?:token|password|passwd|pwd|secret|key|apikey|api_key)\W*$", re.I).search
AFTER_PHONE = re.compile(r"(?:phone|tel|call|fax|mobile)\W*$", re.I).search
AFTER_CARD = re.compile(r"(?:card|visa|mastercard)\W*$", re.I).search
EDGE = "\"'.,;:!?"
FEATURES = 22


def features(span: str, tokens: int, before: str) -> list[int]:
    """Numbers of the features that hold for a whole segment; before: the text just before it."""
    n = sum(c.isdigit() for c in span)
    letters = sum(c.isalpha() for c in span)
    found = (
        True, tokens > 1, tokens > 3, EMAIL(span), HIDDEN_EMAIL(span), QUAD(span), PHONE(span), HEX(span),
        ACCESS(span) and n and letters, MIXED(span), DATE(span), NUMBER(span), AFTER_SECRET(before), AFTER_PHONE(before),
        AFTER_CARD(before), letters > 0, n <= 6, 7 <= n <= 15, 16 <= n <= 19, n > 19, 16 <= n <= 19 and not letters and luhn("".join(c for c in span if c.isdigit())), "=" in span,
    )
    return [i for i, x in enumerate(found) if x]


def trimmed(text: str, a: int, b: int) -> tuple[int, int]:
    """The span without punctuation at its ends; of nothing else, its first place."""
    while a < b and text[a] in EDGE:
        a += 1
    while b > a and text[b - 1] in EDGE:
        b -= 1
    return a, b


class Field:
    """Weights of a semi-Markov field: (features x labels) and (label before x label)."""

    def __init__(self, weight: np.ndarray | None = None, step: np.ndarray | None = None):
        k = len(LABELS)
        self.weight = np.zeros((FEATURES, k)) if weight is None else weight
        self.step = np.zeros((k, k)) if step is None else step

    @staticmethod
    def row(text: str, tokens: list[tuple[int, int]], j: int) -> list[tuple[list[int], int, int]]:
        """Of the segments that end with token j, by length 1..MAX_TOKENS: features, start and end of the span, trimmed of punctuation."""
        out = []
        for length in range(1, min(MAX_TOKENS, j + 1) + 1):
            a, b = trimmed(text, tokens[j - length + 1][0], tokens[j][1])
            out.append((features(text[a:b], length, text[max(0, a - 16) : a]), a, b))
        return out

    @classmethod
    def segments(cls, text: str, tokens: list[tuple[int, int]]) -> list[list[tuple[list[int], int, int]]]:
        return [cls.row(text, tokens, j) for j in range(len(tokens))]

    def scores(self, segments: list) -> list[np.ndarray]:
        """(lengths x labels) for each end. Only single tokens can be of no kind."""
        out = []
        for row in segments:
            s = np.array([self.weight[f].sum(0) for f, _, _ in row])
            s[1:, 0] = -np.inf
            out.append(s)
        return out

    def best(self, text: str, tokens: list[tuple[int, int]]) -> list[tuple[int, int, int]]:
        """(label, start, end) of the segments with a kind on the best path over all tokens; a token keeps 12 bytes of the way back."""
        k, n = len(LABELS), len(tokens)
        alpha = [np.full(k, -np.inf)]  # of the last MAX_TOKENS places
        alpha[0][0] = 0.0
        long, came = np.zeros((n, k), np.int8), np.zeros((n, k), np.int8)
        for j in range(n):
            s = self.scores([self.row(text, tokens, j)])[0]
            steps = [alpha[-1 - m][:, None] + self.step for m in range(len(s))]
            reach = np.array([x.max(0) for x in steps]) + s
            long[j] = reach.argmax(0)
            came[j] = [steps[m][:, y].argmax() for y, m in enumerate(long[j])]
            alpha = [*alpha[-MAX_TOKENS + 1 :], reach.max(0)]
        out, j, y = [], n, int(alpha[-1].argmax())
        while j > 0:
            m = int(long[j - 1, y])
            if y:
                out.append((y, *trimmed(text, tokens[j - 1 - m][0], tokens[j - 1][1])))
            j, y = j - m - 1, int(came[j - 1, y])
        return out[::-1]

    def gradient(self, segments: list, gold: list[tuple[int, int, int]]) -> tuple[float, np.ndarray, np.ndarray]:
        """Log likelihood and its gradient; gold: (end token, length, label) of all segments in order."""
        scores, k, n = self.scores(segments), len(LABELS), len(segments)
        lse = lambda x, axis: np.logaddexp.reduce(x, axis=axis)
        alpha = np.full((n + 1, k), -np.inf)
        alpha[0, 0] = 0.0
        into = [[lse(alpha[0][:, None] + self.step, 0)]]
        arrive = np.full((n + 1, k), -np.inf)
        arrive[0] = into[0][0]
        for j, s in enumerate(scores):
            alpha[j + 1] = lse(np.array([arrive[j - m] + s[m] for m in range(len(s))]), 0)
            arrive[j + 1] = lse(alpha[j + 1][:, None] + self.step, 0)
        total = lse(alpha[n], 0)
        beta = np.full((n + 1, k), -np.inf)
        beta[n] = 0.0
        leave = np.full((n + 1, k), -np.inf)  # by label of the segment that starts here
        for i in range(n - 1, -1, -1):
            ways = [scores[i + m][m] + beta[i + m + 1] for m in range(MAX_TOKENS) if i + m < n and m < len(scores[i + m])]
            leave[i] = lse(np.array(ways), 0)
            beta[i] = lse(self.step + leave[i][None, :], 1)
        w, t = np.zeros_like(self.weight), np.zeros_like(self.step)
        for i in range(n):
            t -= np.exp(alpha[i][:, None] + self.step + leave[i][None, :] - total)
        for j, s in enumerate(scores):
            for m in range(len(s)):
                p = np.exp(arrive[j - m] + s[m] + beta[j + 1] - total)
                w[segments[j][m][0]] -= p
        value, before = -total, 0
        for end, length, label in gold:
            w[segments[end][length - 1][0], label] += 1
            t[before, label] += 1
            value += self.weight[segments[end][length - 1][0], label].sum() + self.step[before, label]
            before = label
        return float(value), w, t


# ---- training


def _sentences(n: int, seed: int) -> Iterator[list[tuple[str, int]]]:
    """Made-up sentences as (piece, label); a piece may have several tokens."""
    rng = np.random.default_rng(seed)
    pick = lambda *x: x[rng.integers(len(x))]
    word = lambda: "".join(rng.choice(list("aeinorstlhdu"), rng.integers(2, 9)))
    num = lambda k: "".join(str(d) for d in rng.integers(0, 10, k))
    alnum = lambda k, s: "".join(rng.choice(list(s), k))

    def card() -> str:
        d = num(15)
        d += next(c for c in "0123456789" if luhn(d + c))
        return pick(d, " ".join(d[i : i + 4] for i in range(0, 16, 4)), "-".join(d[i : i + 4] for i in range(0, 16, 4)))

    kinds = {
        1: lambda: pick(f"{word()}.{num(2)}@{word()}.com", f"{word()}@{word()}.{word()}.org", f"{word()} [at] {word()} [dot] com", f"{word()}(at){word()}(dot)org"),
        2: lambda: ".".join(str(x) for x in rng.integers(0, 256, 4)),
        3: card,
        4: lambda: pick(f"+1 ({num(3)}) {num(3)}-{num(4)}", f"+{num(2)} {num(3)} {num(3)} {num(4)}", f"({num(3)}) {num(3)}-{num(4)}", f"{num(3)}-{num(3)}-{num(4)}", f"{num(3)}.{num(3)}.{num(4)}"),
        5: lambda: pick(alnum(40, "0123456789abcdef"), alnum(32, "0123456789abcdef"), "AKIA" + alnum(16, "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"), alnum(36, "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOP0123456789")),
    }
    plain = lambda: pick(num(rng.integers(1, 9)), f"{num(1)}.{num(1)}.{num(1)}", f"{num(4)}-{num(2)}-{num(2)}", f"${num(3)}.{num(2)}", num(5), f"{num(2)}%", f"{num(1)},{num(3)}", num(11), f"{num(3)} {num(5)}", f"{num(2)}:{num(2)}", word() + num(1), f"{word()}@{word()}", word().upper() * 3)
    for _ in range(n):
        out: list[tuple[str, int]] = [(word(), 0) for _ in range(rng.integers(1, 5))]
        kind = int(rng.integers(0, 9))
        if kind in kinds:
            if kind == 5 and rng.random() < 0.5:
                out += [(pick("token", "password", "secret", "key"), 0), ("=", 0)]
            if kind == 4 and rng.random() < 0.3:
                out.append((pick("call", "tel", "phone:"), 0))
            out.append((kinds[kind](), kind))
        else:
            out.append((plain(), 0))
        out += [(word() + pick("", "", ".", ","), 0) for _ in range(rng.integers(1, 4))]
        yield out


@cache
def trained(sentences: int = 260, epochs: int = 14, seed: int = 11) -> Field:
    """The field after gradient ascent (per-weight step sizes) on the made-up sentences; the same on every call."""
    data = []
    for pieces in _sentences(sentences, seed):
        text, tokens, gold = "", [], []
        for piece, label in pieces:
            at = len(text)
            own = [(at + m.start(), at + m.end()) for m in re.finditer(r"\S+", piece)]
            tokens += own
            if label:
                gold.append((len(tokens) - 1, len(own), label))
            else:
                gold += [(len(tokens) - len(own) + i, 1, 0) for i in range(len(own))]
            text += piece + " "
        data.append((Field.segments(text, tokens), gold))
    field = Field()
    square_w, square_t = np.full_like(field.weight, 1e-6), np.full_like(field.step, 1e-6)
    for _ in range(epochs):
        for segments, gold in data:
            _, w, t = field.gradient(segments, gold)
            w -= 1e-4 * field.weight
            square_w += w * w
            square_t += t * t
            field.weight += 0.5 * w / np.sqrt(square_w)
            field.step += 0.5 * t / np.sqrt(square_t)
    return field


# ---- finding

TRIGGER = re.compile(r"[0-9@]+|[\[({<]\s*at\s*[\])}>]", re.I)
word = re.compile(r"\S+").finditer


def field_spans(text: str, field: Field) -> list[tuple[str, int, int]]:
    """Spans of the best path. Every kind holds a digit, an @ or a bracketed "at", so only the tokens around those are looked
    at, as far as a segment can reach; tokens and texts may be of any length."""
    if not TRIGGER.search(text):
        return []
    tokens = [m.span() for m in word(text)]
    begin = [a for a, _ in tokens]
    windows: list[list[int]] = []
    for m in TRIGGER.finditer(text):
        a = max(0, bisect.bisect_right(begin, m.start()) - MAX_TOKENS)
        b = min(len(tokens), bisect.bisect_right(begin, m.end() - 1) + MAX_TOKENS - 1)
        if windows and a <= windows[-1][1]:
            windows[-1][1] = b
        else:
            windows.append([a, b])
    return [(LABELS[y], s, e) for a, b in windows for y, s, e in field.best(text, tokens[a:b]) if s < e]


def find_spans(text: str | None, field: Field) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """(base spans, all spans): what the field finds is added where it meets no base span. Null has none."""
    if not text:
        return [], []
    base = base_spans(text)
    taken = sorted((a, b) for _, a, b in base)
    starts = [a for a, _ in taken]
    ends = [*accumulate((b for _, b in taken), max)]
    free = lambda a, b: not (i := bisect.bisect_left(starts, b)) or ends[i - 1] <= a
    more = [x for x in field_spans(text, field) if free(x[1], x[2])]
    return base, sorted([*base, *more], key=lambda x: (KINDS.index(x[0]), x[1])) if more else base


def redacted(text: str, spans: list[tuple[str, int, int]]) -> str:
    """text with each span replaced by its kind in angle brackets; spans that touch the same place become one."""
    out, free = [], 0
    for kind, a, b in sorted(spans, key=lambda x: (x[1], -x[2])):
        if a < free:
            if b > free:
                free = b
            continue
        out += [text[free:a], f"<{kind.upper()}>"]
        free = b
    return "".join([*out, text[free:]])


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def private_columns(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), flat: bool = True) -> DataFrame:
    """The kept columns (flat=False: as one struct, kept) and n_email, n_ip, n_card, n_phone (base spans), base_sha256, spans, n_spans
    (of all spans), redacted of each row. A null or empty text has no spans and stays as it is; equal texts have equal spans."""
    field = trained()
    source, kept, inside = kept_and_text(docs, keep, text)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, inside=inside):
            rows: list[list] = [[] for _ in range(8)]
            for t in batch.column("text").to_pylist():
                base, spans = find_spans(t, field)
                counts = [sum(k == kind for k, _, _ in base) for kind in BASE]
                for column, value in zip(rows, [*counts, hashlib.sha256(joined(base).encode()).hexdigest(), joined(spans), len(spans), redacted(t, spans) if spans else t]):
                    column.append(value)
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.int64(), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column("kept"), *(pa.array(r, k) for r, k in zip(rows, kinds))], ["kept", *names])

    names = ["n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_spans", "redacted"]
    out = source.mapInArrow(task, f"kept {kept}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long, redacted string")
    return out.select("kept.*" if flat else "kept", *names)


def op8_private_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return private_columns(documents(spark, sf_dir)).drop("redacted")
