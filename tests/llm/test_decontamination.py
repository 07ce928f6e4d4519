import random

import pytest

from keyloom.llm import decontamination as d

from .conftest import made


def distance(pattern, text):
    row = [0] * (len(text) + 1)
    for c in pattern:
        new = [row[0] + 1]
        for j, x in enumerate(text, 1):
            new.append(min(row[j - 1] + (c != x), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def test_alignment():
    rng = random.Random(2)
    for _ in range(200):
        a = ["".join(rng.choice("abc") for _ in range(rng.randint(1, 12))) for _ in range(3)]
        b = ["".join(rng.choice("abc") for _ in range(rng.randint(1, 20))) for _ in range(3)]
        cost, start, end = d.aligned(a, b)
        for p, t, c, s, e in zip(a, b, cost, start, end):
            assert c == distance(p, t) == distance(p, t[s:e]) and 0 <= s <= e <= len(t)


def test_filter_loses_nothing():
    """Every window that is within its budget of a piece of the text is found, and nothing else is."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("aeinorstlh") for _ in range(rng.randint(2, 8)))
    items = [" ".join(word() for _ in range(rng.randint(5, 12))) for _ in range(12)]
    patterns = d.Patterns(list(range(12)), items)
    for _ in range(60):
        at = rng.randrange(12)
        piece = list(items[at])
        for _ in range(rng.randint(0, 7)):
            piece[rng.randrange(len(piece))] = rng.choice(["", "x", "qq"])
        text = " ".join(word() for _ in range(rng.randint(0, 30))) + " " + "".join(piece) + " " + " ".join(word() for _ in range(rng.randint(0, 30)))
        want = {i for w, (i, p) in enumerate(patterns.window) if distance(p, text) <= patterns.budget[w]}
        assert {h[0] for h in d.leaks_in([text], patterns)[0]} == want


@pytest.fixture
def benchmark(spark):
    return spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog again and again"), (2, None), (3, "short"), (4, "")], "item_id long, text string")


def test_edge_cases(spark, docs, none, benchmark):
    hit = "zz " + "The Quick brown fox jumps over the lazy dog again and agaim" + " yy"
    more = docs.unionByName(made(spark, [(50, hit), (51, "the quick brown fox"), (50, hit)]))
    rows = d.find_leaks(more, benchmark).collect()
    assert [(r["doc_id"], r["item_id"], r["distance"]) for r in rows] == [(50, 1, 1)] * 2
    assert hit[rows[0]["start"] : rows[0]["end"]].startswith("The Quick")
    marked = d.mark_leaks(more, benchmark, keep=("doc_id", "kept"))
    assert marked.count() == more.count() and marked.where("n_leaks > 0").count() == 2
    assert d.find_leaks(none, benchmark).count() == 0
    assert d.find_leaks(docs, benchmark.limit(0)).count() == 0


def test_case_that_changes_lengths_and_short_items():
    item = "the quick brown fox jumps over the lazy dog again and again"
    patterns = d.Patterns([1, 2, 3, 4], [item, "ab cd", "forty-two is the answer", "x"])
    text = "\u0130stanbul " + item.upper() + " end"
    assert [h[0] for h in d.leaks_in([text], patterns)[0]] == [0]
    assert [h[:3] for h in d.leaks_in(["so AB cd, and"], patterns)[0]] == [(1, 3, 8)]
    assert d.leaks_in(["grab cd", "ab cdx", "ab  cd", "exit", ""], patterns) == [[]] * 5
    assert [h[0] for h in d.leaks_in(["Forty-two is the answer!"], patterns)[0]] == [2]


def test_excerpts_at_any_place():
    rng = random.Random(8)
    item = "".join(rng.choice("abcdefgh ") for _ in range(400))
    patterns = d.Patterns([1], [item])
    size = d.WINDOW + d.STRIDE - 1
    for at in range(0, 400 - size, 7):
        assert d.leaks_in(["zzz " + item[at : at + size] + " yyy"], patterns)[0]


def test_grams_that_many_items_share(monkeypatch):
    monkeypatch.setattr(d, "HITS", 50)
    same = "all items begin with these words and then go on "
    rng = random.Random(5)
    items = [same + "".join(rng.choice("abcdefgh ") for _ in range(80)) for _ in range(30)]
    patterns = d.Patterns(list(range(30)), items)
    assert [h[0] for h in d.leaks_in(["x " + items[7] + " y"], patterns)[0] if h[4] == 0] == [7]


def test_several_passes(monkeypatch, spark, benchmark):
    docs = made(spark, [(1, "x the quick brown fox jumps over the lazy dog again and again y")])
    two = benchmark.unionByName(spark.createDataFrame([(9, "over the lazy dog again and again")], "item_id long, text string"))
    monkeypatch.setattr(d, "PART_CHARS", 10)
    assert sorted(r["item_id"] for r in d.find_leaks(docs, two).collect()) == [1, 9]
    assert d.mark_leaks(docs, two, keep=("doc_id",)).first()["n_leaks"] == 2


def test_whole_table(spark, small):
    docs, bench = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/benchmark.parquet")
    items = {r["item_id"]: r["text"] for r in bench.collect()}
    want = {(r["doc_id"], i) for r in docs.collect() for i, t in items.items() if t in r["text"]}
    got = {(r["doc_id"], r["item_id"]) for r in d.find_leaks(docs, bench).collect()}
    assert want <= got
