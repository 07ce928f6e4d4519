"""Every way to narrow tables down gives the rows of plain conditions, over nulls, empty texts, ties and odd files."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from keyloom.api import Store
from keyloom.plans.assemble import Word
from keyloom.plans.search import find_boolean, find_rows, first_rows, join_trees, widened
from keyloom.sources import catalog


@pytest.fixture(scope="module")
def small_data(spark, tmp_path_factory):
    """Two linked tables with nulls, blanks, repeated rows, several files, and columns that are named like ours."""
    rng, path = random.Random(5), tmp_path_factory.mktemp("ways")
    text = lambda: rng.choice([None, "", " ", "ab", "AB ", "ab cd", "cd  ef g", "ef g", "abc", "ab-cd", "7", "x" * 60 + " ab", "a_b%"])
    parents = [(k, text(), text()) for k in [*range(30), 7, 7, None]]
    children = [(rng.choice([None, *range(35)]), text(), rng.choice([None, 7]), text()) for _ in range(150)]
    children += children[:5]
    spark.createDataFrame(parents, "k long, name string, value string").repartition(2).write.parquet(f"{path}/parent.parquet")
    spark.createDataFrame(children, "pk long, note string, n int, h string").repartition(2).write.partitionBy("n").parquet(f"{path}/child.parquet")
    spark.createDataFrame([], "e string").write.parquet(f"{path}/empty.parquet")
    return f"file://{path}"


@pytest.fixture(scope="module", params=["value", "token"])
def pub(request, spark, small_data):
    return catalog.publish(spark, small_data, "ways", {"parent": None, "child": None, "empty": None}, [catalog.ForeignKey("child", "pk", "parent", "k")], unit=request.param)


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_row_ids_of_partitioned_tables(spark, small_data, monkeypatch):
    pub = catalog.publish(spark, small_data, "ways", {"child": None})
    monkeypatch.setattr(catalog, "FILES_IN_PLAN", 500)
    few = pub.with_row_ids("child")
    assert few.select("_rid").distinct().count() == few.count() == pub.frame("child").count()
    monkeypatch.setattr(catalog, "FILES_IN_PLAN", 1)
    assert rows(pub.with_row_ids("child").select(*few.columns)) == rows(few)


def test_ways_agree(pub, tmp_path):
    columns = [c.name for c in pub.columns if c.kind == "string"]
    store = Store.publish(pub, f"file://{tmp_path}/a", ordered=columns[:2], cells=columns[2:4], prefix={columns[-1]: 3} if pub.columns[-1].unit == "token" else {})
    posted = Store.publish(pub, f"file://{tmp_path}/b", fulltext=columns)
    for words in (("ab", "cd"), ("ef g", "7")):
        want = rows(find_rows(pub, list(words)))
        assert rows(find_rows(pub, list(words), by="cell")) == want, words
        assert rows(store.find_rows(list(words))) == want, words
        assert rows(posted.find_rows(list(words), by="fulltext")) == want, words


def test_built_ways_agree(pub):
    for by, words in itertools.product(("hybrid", "prefix"), (["ab", "cd"],)):
        assert rows(find_rows(pub, words, by=by, p=2, with_path={"child.note"})) == rows(find_rows(pub, words)), (by, words)


def test_forms_and_terms(pub):
    either = [Word("ab", ["cd"]), "7"]
    want = {r["row"] for w in ("ab", "cd") for r in find_rows(pub, [w, "7"], max_joins=0).collect()}
    assert {r["row"] for r in find_rows(pub, either, max_joins=0).collect()} == want
    assert rows(find_rows(pub, either, by="cell")) == rows(find_rows(pub, either))
    both = [r["row"] for w in ("ab", "cd") for r in find_rows(pub, [w], max_joins=0).collect()]
    found = [r["row"] for r in find_boolean(pub, ("or", "ab", "cd"), max_joins=0).collect()]
    assert set(found) == set(both) and len(found) <= len(both)
    if pub.columns[-1].unit == "value":  # no cell holds both, but rows may; repeated base rows stay
        assert len(found) == len([r for r in find_rows(pub, [Word("ab", ["cd"])], max_joins=0).collect()])
    assert [str(w) for w in widened(pub, "ab", distance=1)] == ["ab"] and "abc" in widened(pub, "ab", distance=1)[0].forms or pub.columns[-1].unit == "value"


def test_first_rows_are_the_ranked_ones(pub):
    assert rows(first_rows(pub, "ab 7", 25)) == rows(find_rows(pub, "ab 7", limit=25))
    assert first_rows(pub, "nowhere", 5).count() == find_rows(pub, "", limit=5).count() == 0


def test_numbers_are_spelled_one_way(spark, small):
    pub = catalog.star(spark, small)
    for word in ("007", "7.0", "+7", " 7"):
        if word.strip() != "7":
            assert find_rows(pub, [word], max_joins=0, places={word: [c for c in pub.columns if c.name == "part.p_partkey"]}).count() == 0


def test_filters_reach_the_ordered_scan(spark, small, tmp_path, capsys):
    pub = catalog.publish(spark, small, "part", {"part": ["p_name"]})
    store = Store.publish(pub, f"file://{tmp_path}/s", ordered=["part.p_name"])
    how = store.restriction()
    how.ways["part.p_name"].seek(pub.columns[0], "small ring").explain("formatted")
    plan = capsys.readouterr().out
    assert "EqualTo(value,small ring)" in plan or "In(value, [small ring])" in plan
    assert store.find_rows(["small ring"]).count() == pub.frame("part").where(F.lower("p_name") == "small ring").count()
    tree = next(join_trees(pub, store.find_columns(["small ring"])))
    assert tree.nodes == {"part"}


def test_changed_files_are_noticed(spark, tmp_path):
    make = lambda words: spark.createDataFrame([(w,) for w in words], "c string").coalesce(1).write.mode("overwrite").parquet(f"file://{tmp_path}/t.parquet")
    make(["one", "two"])
    store = Store.publish(catalog.publish(spark, f"file://{tmp_path}", "t", {"t": None}), f"file://{tmp_path}/s", cells=["t.c"])
    assert store.way_of(store.pub.columns[0]) == "cell"
    make(["zero", "one", "two"])
    again = Store.open(spark, f"file://{tmp_path}/s")
    assert again.way_of(again.pub.columns[0]) == "column" and again.find_rows("two").count() == 1
    again.refresh("t")
    assert again.way_of(again.pub.columns[0]) == "cell" and again.find_rows("two").count() == 1
