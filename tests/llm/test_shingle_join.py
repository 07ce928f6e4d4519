import random
from collections import defaultdict

import numpy as np
import pytest

from keyloom.llm import shingle_join
from keyloom.llm.common import U64, documents
from keyloom.llm.components import components
from keyloom.llm.shingle_join import join_components, one_of_each

from .conftest import made

LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def sets_of(rows, size):
    out = []
    for _, t in rows:
        w = (t or "").encode().translate(LOWER).split()
        out.append(frozenset(tuple(w[k : k + size]) for k in range(len(w) - size + 1)) if len(w) >= size else frozenset([tuple(w)] if w else []))
    return out


def brute(rows, size=4, num=85, den=100):
    """(shingles, least id of the component) of each row."""
    sets = sets_of(rows, size)
    up = list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    where = defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            where[x].append(i)
    for i, s in enumerate(sets):
        shared = defaultdict(int)
        for x in s:
            for j in where[x]:
                if j < i:
                    shared[j] += 1
        for j, n in shared.items():
            if den * n >= num * (len(s) + len(sets[j]) - n):
                up[find(i)] = find(j)
    least = {}
    for i, (doc, _) in enumerate(rows):
        r = find(i)
        if doc is not None:
            least[r] = min(least.get(r, doc), doc)
    return sorted(((d, len(s), least.get(find(i)) if s else d) for i, ((d, _), s) in enumerate(zip(rows, sets))), key=str)


def got(df, **o):
    return sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in join_components(df, **o).collect()), key=str)


def test_edge_cases(docs, nasty):
    assert got(docs) == brute(nasty)


def test_empty(none):
    assert got(none) == []


@pytest.mark.parametrize("size, ratio", [(4, (85, 100)), (5, (80, 100)), (2, (60, 100))])
def test_near_copies(spark, size, ratio):
    """Chains of edits, a large group of near copies, and a passage that many share."""
    rng = random.Random(size)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8)))
    passage = [word() for _ in range(30)]
    rows, base = [], [word() for _ in range(100)]
    for i in range(260):
        kind = rng.random()
        w = list(base) if kind < 0.5 else [word() for _ in range(rng.randint(1, 90))]
        if kind < 0.5:
            for _ in range(rng.randint(0, 5)):
                w[rng.randrange(len(w))] = word()
        elif kind < 0.8:
            w = w[:40] + passage + w[40:]
        elif rows and kind < 0.9:
            w = (rng.choice(rows)[1] or "x").split()
            w[rng.randrange(len(w))] = word()
        rows.append((i, " ".join(w)))
    assert got(made(spark, rows), size=size, ratio=ratio) == brute(rows, size, *ratio)


def test_whole_table(spark, small):
    df = documents(spark, small)
    rows = [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]
    assert got(df) == brute(rows)


@pytest.mark.parametrize("rows_at_once", [1024, 8])
def test_every_link_is_counted(spark, nasty, monkeypatch, rows_at_once):
    """Also links between rows that other links already connect, in one tile or several; copies count as often as they occur."""
    monkeypatch.setattr(shingle_join, "LINK_ROWS", rows_at_once)
    rng = random.Random(5)
    rows, base = list(nasty), [f"w{i}" for i in range(100)]
    for i in range(60):
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(len(w))] = f"x{rng.randrange(30)}"
        rows += [(100 + i, " ".join(w))] * rng.choice((1, 1, 2))
    sets = sets_of(rows, 4)
    links = [sum(i != j and bool(a) and 100 * len(a & b) >= 85 * len(a | b) for j, b in enumerate(sets)) for i, a in enumerate(sets)]
    found = join_components(made(spark, rows)).select("doc_id", "n_links").collect()
    assert sorted(((r["doc_id"], r["n_links"]) for r in found), key=str) == sorted(((d, n) for (d, _), n in zip(rows, links)), key=str)


def test_unlike_long_rows_stay_apart():
    """Of rows of any size, blocks tell like from unlike ones; blocks of larger rows add up to those of smaller ones."""
    rng = np.random.default_rng(1)
    for n in (300, 3_000, 30_000):
        a, b = (np.frombuffer(shingle_join.block_sums(rng.integers(0, 1 << 64, n, dtype=U64)), "<u2").astype(int) for _ in "ab")
        most = np.minimum(a, b).sum()
        assert a.sum() == b.sum() == n and 100 * most < 80 * (2 * n - most)
    x = rng.integers(0, 1 << 64, 5_000, dtype=U64)
    fine, plain = np.frombuffer(shingle_join.block_sums(x), "<u2"), np.bincount((x >> U64(56)).astype(int), minlength=256)
    assert (fine.reshape(256, -1).sum(1) == plain).all()


def test_one_of_each(docs, nasty):
    kept = one_of_each(docs)
    assert kept.columns == docs.columns
    rows = [(r["doc_id"], r["text"]) for r in kept.collect()]
    sets = [s for s in sets_of(rows, 4) if s]
    assert len(sets) == len(set(sets))
    assert (3, nasty[3][1]) in rows and 4 not in [d for d, _ in rows] and 10 not in [d for d, _ in rows]
    assert sorted(t for d, t in rows if d == 9) == ["another text under one id", "one"]
    assert sum(d is None for d, _ in rows) == 2 and {0, 1, 2} <= {d for d, _ in rows}


def test_components_of_chains(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 101), (101, 100), (7, 7)]
    rows = components(spark.createDataFrame(edges, "u long, v long")).distinct().collect()
    assert {r["node"]: r["root"] for r in rows} == {**{i: 0 for i in range(41)}, 100: 100, 101: 100}
