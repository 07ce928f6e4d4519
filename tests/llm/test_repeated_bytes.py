import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from keyloom.llm.common import documents
from keyloom.llm.repeated_bytes import without_repeats
from keyloom.llm.suffix_array import common_prefixes, suffix_array

from .conftest import made


def brute(rows, length):
    raw = [(t or "").encode() for _, t in rows]
    seen = Counter(r[k : k + length] for r in raw for k in range(len(r) - length + 1))
    out = []
    for (i, _), r in zip(rows, raw):
        gone = bytearray(len(r))
        for k in range(len(r) - length + 1):
            if seen[r[k : k + length]] > 1:
                gone[k : k + length] = b"\1" * length
        left = bytes(x for x, g in zip(r, gone) if not g)
        spans = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        out.append((str(i), len(r), len(r) - len(left), spans, hashlib.sha256(left).hexdigest()))
    return sorted(out)


def got(df, **o):
    return sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in without_repeats(df, **o).collect())


def test_suffix_arrays():
    rng = random.Random(4)
    for _ in range(300):
        n, k = rng.randint(1, 150), rng.choice([2, 3, 26])
        text = np.array([rng.randint(1, k) for _ in range(n)] + [0], np.uint8)
        if rng.random() < 0.3:
            text[:-1] = np.resize(text[: max(1, n // 5)], n)
        raw = text.tobytes()
        order = suffix_array(text, 10**6)
        assert order.tolist() == sorted(range(n + 1), key=lambda i: raw[i:])
        for i, shared in enumerate(common_prefixes(text, order, 12).tolist()):
            a, b = (raw[order[i] :], raw[order[i - 1] :]) if i else (b"", b"")
            assert shared == next((k for k, (x, y) in enumerate(zip(a, b)) if x != y or k == 12), min(len(a), len(b), 12))


@pytest.mark.parametrize("length, large", [(40, 20_000), (40, 3), (24, 20_000)])
def test_removal(spark, length, large):
    rng = random.Random(length + large)
    base = ["".join(rng.choice("abcdé \n") for _ in range(300)) for _ in range(6)]
    rows = [(0, None), (1, ""), (2, base[0]), (3, base[0])]
    for i in range(4, 100):
        s = rng.choice(base)
        for _ in range(rng.randint(0, 4)):
            k = rng.randrange(len(s))
            s = s[:k] + rng.choice(["x", "", "yy", rng.choice(base)[: rng.randint(0, 60)]]) + s[k + 1 :]
        rows.append((i, rng.choice([s, s, s, "ab" * rng.randint(1, 100), "z" * rng.randint(1, 100)])))
    assert got(made(spark, rows), length=length, large=large) == brute(rows, length)


def passages(rows, size):
    words = [(t or "").encode().split() for _, t in rows]
    seen = {}
    for r, w in enumerate(words):
        for k in range(len(w) - size + 1):
            seen.setdefault(tuple(w[k : k + size]), set()).add(r)
    out = []
    for (i, _), w in zip(rows, words):
        on = bytearray(len(w))
        for k in range(len(w) - size + 1):
            if len(seen[tuple(w[k : k + size])]) > 1:
                on[k : k + size] = b"\1" * size
        out.append((str(i), sum(g and not (k and on[k - 1]) for k, g in enumerate(on)), sum(on)))
    return sorted(out)


@pytest.mark.parametrize("size, large", [(20, 20_000), (20, 3)])
def test_passages(spark, size, large):
    """Only what two rows share counts, not what one row repeats."""
    rng = random.Random(size + large)
    base = [[rng.choice("abcdé") * rng.randint(1, 3) for _ in range(120)] for _ in range(6)]
    rows = [(0, None), (1, ""), (2, " ".join(base[0])), (3, " ".join(base[0])), (4, " ".join([*map(str, range(50))] * 2))]
    for i in range(5, 100):
        w = list(rng.choice(base))
        for _ in range(rng.randint(0, 4)):
            k = rng.randrange(len(w))
            w[k : k + 1] = rng.choice([["x"], [], ["y", "y"], rng.choice(base)[: rng.randint(0, 40)]])
        rows.append((i, rng.choice([" ", "  ", "\n"]).join(rng.choice([w, w, w, ["ab"] * rng.randint(1, 80)]))))
    found = without_repeats(made(spark, rows), length=40, large=large, passage=size)
    assert sorted((str(r["doc_id"]), r["n_passages"], r["passage_words"]) for r in found.collect()) == passages(rows, size)


def test_edge_cases(docs, nasty, none):
    assert got(docs) == brute(nasty, 400)
    assert got(none) == []


def test_whole_table(spark, small):
    df = documents(spark, small)
    rows = [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]
    assert got(df) == brute(rows, 400)
    assert sorted((str(r["doc_id"]), r["n_passages"], r["passage_words"]) for r in without_repeats(df).collect()) == passages(rows, 51)
