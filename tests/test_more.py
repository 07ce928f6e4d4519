"""Boolean terms, key ranges, key refolds, the clique heuristic against an exhaustive one, Python functions."""

import itertools

from pyspark.sql import functions as F

from keyloom.functions.python import register, stemmer
from keyloom.operators import compress, locate, maintain
from keyloom.plans.search import find_boolean, find_columns, find_rows, shared_inputs, join_trees, terms
from keyloom.sources import catalog, storage
from keyloom.sources.catalog import ForeignKey

from .test_index import pairs, publication


def test_terms():
    assert terms(("and", "a", ("or", "b", ("not", "c")))) == [(["a", "b"], []), (["a"], ["c"])]
    assert terms(("not", ("and", "a", ("not", "b")))) == [([], ["a"]), (["b"], [])]


def test_boolean_search(spark):
    pub = publication(spark, {"t": ("rid int, c string, d string", [(1, "red", "x"), (2, "blue", None), (3, "red", "y"), (4, None, "y")])}).without("t.rid")
    got = find_boolean(pub, ("or", ("and", "red", ("not", "x")), "blue"), keys={"t": ["rid"]})
    assert {r["row"] for r in got.collect()} == {"t=2", "t=3"}


def test_key_ranges(spark, small):
    pub = catalog.star(spark, small)
    index = locate.column_index(pub)
    full = find_columns(pub, ["7", "asia", "-1"], index)
    ranged = find_columns(pub, ["7", "asia", "-1"], locate.sparse_part(pub, index), ranges=locate.key_ranges(pub))
    assert {c.name for c in full["7"]} <= {c.name for c in ranged["7"]}
    assert full["asia"] == ranged["asia"] and not ranged["-1"]
    assert locate.sparse_part(pub, index).count() < index.count()


def test_key_refold(spark):
    """When the child's last occurrence goes, the parent's own entry comes back."""
    keys = [ForeignKey("child", "k", "top", "k")]
    before = publication(spark, {"child": ("k int", [(1,), (2,)]), "top": ("k int", [(1,), (2,), (3,)])}, keys)
    after = publication(spark, {"child": ("k int", [(1,)]), "top": ("k int", [(1,), (2,), (3,)])}, keys)
    folded = compress.key_fold(locate.column_index(before), before)
    truth = locate.column_index(after)
    touched = maintain.pairs_of(before, "child", before.frame("child").where("k = 2")).select("h")
    got = maintain.refold_keys(folded, after, touched, lambda rows: truth.join(touched, "h", "left_semi"))
    assert pairs(got) == pairs(compress.key_fold(truth, after))


def best_cover(rows):
    """Least rows and map rows over all ways to give each column set at most one synthetic column."""
    sets = {}
    for h, c in rows:
        sets.setdefault(h, set()).add(c)
    groups = {}
    for h, cs in sets.items():
        groups.setdefault(frozenset(cs), []).append(h)
    best = None
    for chosen in itertools.product((False, True), repeat=len(groups)):
        size = sum(len(hs) + len(cs) if use else len(hs) * len(cs) for use, (cs, hs) in zip(chosen, groups.items()))
        best = size if best is None else min(best, size)
    return best


def test_group_fold_is_best_among_whole_classes(spark):
    import random

    rng = random.Random(1)
    for _ in range(4):
        rows = sorted({(rng.randrange(6), rng.randrange(4)) for _ in range(16)})
        folded, groups = compress.group_fold(spark.createDataFrame(rows, "h long, col_id int"))
        assert folded.count() + groups.count() == best_cover(rows)


def test_python_functions(spark):
    register(spark)
    assert [tuple(r) for r in spark.sql("select * from tokens('Red, blue_sky')").collect()] == [("red", 0), ("blue", 1), ("sky", 2)]
    rows = spark.createDataFrame([("walking",), ("is",), (None,)], "w string").select(stemmer("en")(F.col("w")).alias("s")).collect()
    assert [r["s"] for r in rows] == ["walk", "is", None]


def test_shared_inputs_change_nothing(spark, small):
    pub = catalog.star(spark, small)
    places = find_columns(pub, ["f", "1-urgent"])
    trees = list(join_trees(pub, places, max_joins=1))
    shared = shared_inputs(pub, trees, places)
    assert set(shared.frames) == {"orders"}
    assert find_rows(shared, "f 1-urgent", max_joins=1).count() == find_rows(pub, "f 1-urgent", max_joins=1).count()
    shared.frames["orders"].unpersist()


def test_access_paths(spark, small, tmp_path):
    pub = catalog.publish(spark, small, "part", {"part": ["p_name"]}, unit="token")
    c = pub.columns[0]
    assert storage.choose_path(pub, c) == "cell"
    assert storage.choose_path(pub, c, has_order={"part.p_name"}) == "prefix"
    assert storage.choose_path(pub, c, has_fulltext={"part.p_name"}) == "fulltext"
    storage.sorted_projection(pub, c).write.parquet(f"file://{tmp_path}/sorted")
    assert storage.overlap_of_files(spark.read.parquet(f"file://{tmp_path}/sorted"), "value").first()["share"] == 0
    storage.rowid_copy(pub, "part", f"file://{tmp_path}/copy")
    assert spark.read.parquet(f"file://{tmp_path}/copy").select("_rid").distinct().count() == pub.frame("part").count()


def test_row_ids_of_many_files(spark, small, monkeypatch):
    pub = catalog.star(spark, small, "star_str")
    few = pairs(pub.with_row_ids("nation").select("n_nationkey", "_rid"))
    monkeypatch.setattr(catalog, "FILES_IN_PLAN", 0)
    assert pairs(pub.with_row_ids("nation").select("n_nationkey", "_rid")) == few
    assert len({r for _, r in few}) == 25
