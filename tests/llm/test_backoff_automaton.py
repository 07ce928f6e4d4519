import math
import zlib
from collections import Counter

import numpy as np

from keyloom.llm import backoff_automaton as b
from keyloom.llm.common import documents, remainder

LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def tokens(text):
    return [*(text or "").encode().translate(LOWER).split(), None]


def base_of(rows, train):
    count = Counter(w for (i, t), use in zip(rows, train) if use for w in tokens(t))
    n, v = sum(count.values()), len(count)
    out = []
    for i, t in rows:
        ws = tokens(t)
        out.append((str(i), len(ws), sum(count[w] > 0 for w in ws), round(sum(math.log10((count[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws), 6)))
    return sorted(out), n


def scored(docs, train):
    counts = b.count_tokens(train)
    model = b.fit(train, counts)
    return b.score(docs, model, counts), model


def test_edge_cases(docs, none, nasty):
    rows, model = scored(docs, docs)
    want, n = base_of(nasty, [True] * len(nasty))
    assert sorted((str(r["doc_id"]), r["n_tokens"], r["n_known"], round(r["base_score"], 6)) for r in rows.collect()) == want
    assert model.total == n
    assert scored(none, docs)[0].count() == 0
    rows, model = scored(docs, none)
    assert model.total == 0 and {r["n_known"] for r in rows.collect()} == {0}
    assert all(abs(r["score"]) < 1e-9 for r in rows.collect())


def walk(model, words):
    """One state after the other, along arcs and failure arcs."""
    state, total = 0, 0.0
    m = len(model.inner)
    for w in words:
        weight, inner = 0.0, model.inner_of[w]
        while True:
            at = np.searchsorted(model.arc_key, state * m + inner) if inner >= 0 and state else len(model.arc_key)
            if at < len(model.arc_key) and model.arc_key[at] == state * m + inner:
                total += model.arc_log[at]
                state = int(model.arc_to[at])
                break
            if state == 0:
                total += model.word_log[w] if w >= 0 else 0.0
                state = 1 + int(inner) if inner >= 0 else 0
                break
            weight += model.backoff[state]
            state = int(model.failure[state])
        total += weight
    return total


def test_traversal_and_sums(spark, middle):
    docs = documents(spark, middle)
    train = docs.where(remainder("doc_id", 10) != 0)
    counts = b.count_tokens(train)
    model = b.fit(train, counts, shares=b.Shares(2.0**-15, 2.0**-10, 2.0**-9, 2.0**-15))
    model.tables()
    assert len(model.arc_key) and (model.failure > 0).any()
    rng = np.random.default_rng(0)
    inner = np.searchsorted(model.words, model.inner)
    texts = [np.where(rng.random(30) < 0.8, rng.choice(inner, 30), rng.integers(-1, len(model.words), 30)) for _ in range(40)]
    first = np.zeros(1200, bool)
    first[::30] = True
    got = model.traverse(np.concatenate(texts), first).reshape(40, 30).sum(1)
    assert np.allclose(got, [walk(model, t) for t in texts])
    # probabilities of all words and an unknown one add up to 1 in every state
    m, every = len(model.inner), np.arange(len(model.words))
    unseen = 1 - (10 ** model.word_log).sum()
    for state in rng.choice(len(model.backoff), 12):
        total, weight, s = 0.0, 1.0, int(state)
        left = np.ones(len(every), bool)
        while True:
            arcs = (model.arc_key // m == s) if s else np.zeros(len(model.arc_key), bool)
            words = inner[model.arc_key[arcs] % m]
            fresh = left[words]
            total += weight * (10 ** model.arc_log[arcs][fresh]).sum()
            left[words] = False
            if s == 0:
                break
            weight *= 10 ** model.backoff[s]
            s = int(model.failure[s])
        total += weight * ((10 ** model.word_log[left]).sum() + unseen)
        assert abs(total - 1) < 1e-6


def test_query(spark, small):
    from keyloom.llm.queries import QUERIES

    rows = QUERIES["op10_backoff_automaton"](spark, small).collect()
    source = [(r["doc_id"], r["text"]) for r in documents(spark, small).select("doc_id", "text").collect()]
    train = [zlib.crc32(str(i).encode()) % 10 != 0 for i, _ in source]
    want, n = base_of(source, train)
    assert sorted((str(r["doc_id"]), r["n_tokens"], r["n_known"], round(r["base_score"], 6)) for r in rows) == want
    assert {r["train_tokens"] for r in rows} == {n}
    assert {r["doc_id"] for r in rows if r["held_out"]} == {i for (i, _), use in zip(source, train) if not use}
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows)


def close(rows, want):
    key = lambda r: (str(r["doc_id"]), r["n_tokens"], round(r["base_score"], 6))
    a, b = ([(*key(r), r["n_known"], r["score"]) for r in sorted(x.collect(), key=key)] for x in (rows, want))
    assert [x[:4] for x in a] == [x[:4] for x in b]
    assert np.allclose([x[4] for x in a], [x[4] for x in b], atol=1e-6)


def test_every_ngram_counts(spark, small):
    """The query's scores are those of the automaton of all n-grams that occur twice, none dropped by its share."""
    from keyloom.llm.queries import QUERIES

    docs = documents(spark, small)
    train = docs.where(remainder("doc_id", 10) != 0)
    counts = b.count_tokens(train)
    whole = b.score(docs, b.fit(train, counts, shares=b.Shares(0, 0, 0, 0)), counts)
    close(QUERIES["op10_backoff_automaton"](spark, small), whole)


def test_tables_without_what_workers_hold(spark, docs, none, monkeypatch):
    """Rare words, many parts, repeated texts; nothing but the join has the n-grams."""
    monkeypatch.setattr(b, "PART", 20_000)
    counts = b.count_tokens(docs)
    whole = b.score(docs, b.fit(docs, counts, shares=b.Shares(0, 0, 0, 0)), counts)
    close(b.score_tables(docs, b.fit_tables(docs, counts, share=2.0**-8), most=0), whole)
    empty = b.fit_tables(none, b.count_tokens(none))
    assert all(abs(r["score"]) < 1e-9 for r in b.score_tables(docs, empty).collect())
    assert b.score_tables(none, b.fit_tables(docs, counts)).count() == 0


def test_answers_leave_the_parts_packed(spark, docs, monkeypatch):
    """A part answers with a row for each part of the texts, not one for each text."""
    monkeypatch.setattr(b, "PART", 20_000)
    kept = []
    monkeypatch.setattr(b, "written", lambda df, name, *more, f=b.written: (kept.append(df) if name == "sums" else None, f(df, name, *more))[1])
    counts = b.count_tokens(docs)
    b.score_tables(docs, b.fit_tables(docs, counts, share=2.0**-8), most=0).collect()
    (plan,) = [df._jdf.queryExecution().optimizedPlan().toString() for df in kept]
    assert "part#" in next(line for line in plan.splitlines() if "FlatMapCoGroupsInArrow" in line).rpartition("[")[2]
    assert "FlatMapGroupsInArrow" in plan
