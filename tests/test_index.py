"""Indexes, folds and their inverses on worked examples and on the star."""

import pytest
from pyspark.sql import functions as F

from keyloom.functions.normalize import hashed, tokens
from keyloom.operators import compress, locate, maintain
from keyloom.plans.search import find_columns, find_rows, parse, stem_prefix_rows, stream_rows
from keyloom.sources import catalog
from keyloom.sources.catalog import ForeignKey, Publication, Published


def publication(spark, tables, keys=(), unit="value"):
    """Publication over frames that are given: {table: (schema, rows)}."""
    frames = {t: spark.createDataFrame(rows, schema) for t, (schema, rows) in tables.items()}
    columns = [Published(t, f.name, f.dataType.simpleString(), unit if f.dataType.simpleString() == "string" else "value") for t in sorted(frames) for f in frames[t].schema]
    return Publication("made", spark, "", columns, list(keys), frames=frames)


def pairs(df):
    return sorted(tuple(r) for r in df.collect())


def test_group_fold_example(spark):
    rows = [(1, 0), (2, 0), (3, 0), (4, 0), (2, 1), (3, 1), (4, 1), (5, 1)]
    index = spark.createDataFrame(rows, "h long, col_id int")
    folded, groups = compress.group_fold(index)
    assert folded.count() == 5
    assert groups.count() == 2
    assert pairs(compress.expand_groups(folded, groups).select("h", "col_id")) == sorted(rows)


@pytest.mark.parametrize("n, m, smaller", [(2, 2, False), (2, 3, True), (1, 5, False), (7, 1, False), (3, 2, True)])
def test_group_fold_threshold(spark, n, m, smaller):
    index = spark.createDataFrame([(h, c) for h in range(n) for c in range(m)], "h long, col_id int")
    folded, groups = compress.group_fold(index)
    assert (groups.count() > 0) == smaller
    assert folded.count() == (n if smaller else n * m)


def test_many_columns_need_several_masks(spark):
    rows = [(h, c) for h in range(5) for c in (0, 61, 62, 130)]
    index = spark.createDataFrame(rows, "h long, col_id int")
    folded, groups = compress.group_fold(index, columns=131)
    assert folded.count() == 5 and groups.count() == 4
    assert pairs(compress.expand_groups(folded, groups).select("h", "col_id")) == sorted(rows)


def test_key_fold_chain(spark):
    tables = {"child": ("k int", [(1,), (2,)]), "child2": ("k int", [(2,)]), "mid": ("k int", [(1,), (2,), (3,)]), "top": ("k int", [(1,), (2,), (3,), (4,)])}
    keys = [ForeignKey("child", "k", "mid", "k"), ForeignKey("mid", "k", "top", "k"), ForeignKey("child2", "k", "top", "k")]
    pub = publication(spark, tables, keys)
    index = locate.column_index(pub)
    folded = compress.key_fold(index, pub)
    assert folded.count() == 2 + 1 + 1 + 1
    assert pairs(compress.expand_keys(folded, pub)) == pairs(index)
    assert {r["orphans"] for r in pub.check_keys().collect()} == {0}


def test_star_counts(spark, middle):
    pub = catalog.star(spark, middle)
    index = locate.column_index(pub).persist()
    folded, groups = compress.group_fold(index, columns=len(pub.columns))
    assert (index.count(), folded.count(), groups.count(), compress.key_fold(index, pub).count()) == (43_726, 19_268, 79, 25_353)
    kept = compress.significant_columns(index, pub)
    assert {pub.columns[i].column for i in kept} == {"o_orderkey", "l_orderkey", "l_partkey", "p_partkey", "c_custkey"}
    cut, cut_groups = compress.group_fold(index, columns=len(pub.columns), kept=kept)
    assert (cut.count(), cut_groups.count()) == (23_483, 18)
    assert pairs(compress.expand_groups(cut, cut_groups).select("h", "col_id")) == pairs(index.select("h", "col_id"))
    index.unpersist()


def test_cells_cannot_be_folded():
    with pytest.raises(ValueError):
        compress.fold_cells()


def test_broken_key_is_found(spark, middle):
    pub = catalog.star(spark, middle)
    pub.keys = [ForeignKey("lineitem", "l_shipdate", "orders", "o_orderdate")]
    assert pub.check_keys().first()["orphans"] > 0


def test_binary_columns_are_refused(spark):
    pub = publication(spark, {"t": ("b binary", [(b"x",)])})
    with pytest.raises(ValueError):
        locate.column_index(pub)


TEXTS = [(1, "this string"), (2, "no string"), (3, "this is a ball"), (4, "any word"), (5, "any round ball")]


def test_prefix_example(spark):
    pub = publication(spark, {"t": ("rid int, c string", TEXTS)}, unit="token").without("t.rid")
    pub.stop_words = ("this", "is", "a", "no", "any")
    got = {(r["kw"], r["prefix"]) for r in locate.prefix_index(pub, 2, None).collect()}
    assert got == {("string", "th"), ("string", "no"), ("ball", "th"), ("ball", "an"), ("round", "an"), ("word", "an")}
    rows = find_rows(pub, "ball", by="prefix", p=2, keys={"t": ["rid"]})
    assert {r["row"] for r in rows.collect()} == {"t=3", "t=5"}
    assert {r["row"] for r in find_rows(pub, "round ball", by="prefix", p=2, keys={"t": ["rid"]}).collect()} == {"t=5"}


EDGES = [(1, "ring first"), (2, "earrings only"), (3, "a ring"), (4, "100% ring_x"), (5, None), (6, ""), (7, "ring ring"), (8, "RING up"), (9, "l'été ring"), (10, "100 percent")]


@pytest.mark.parametrize("by", ["column", "prefix"])
def test_token_edge_cases(spark, by):
    pub = publication(spark, {"t": ("rid int, c string", EDGES)}, unit="token").without("t.rid")
    found = lambda w, **o: {int(r["row"][2:]) for r in find_rows(pub, w, by=by, p=2, keys={"t": ["rid"]}, **o).collect()}
    assert found("ring") == {1, 3, 4, 7, 8, 9}
    assert found("Ring ring") == {1, 3, 4, 7, 8, 9}
    assert found("été") == {9}
    assert found("100") == {4, 10}
    assert found("absent") == set()
    assert found("ring absent") == set()


def test_substring_is_literal(spark):
    pub = publication(spark, {"t": ("rid int, c string", EDGES)}, unit="token").without("t.rid")
    found = lambda w: {int(r["row"][2:]) for r in find_rows(pub, [w], match="substring", keys={"t": ["rid"]}).collect()}
    assert found("rings") == {2}
    assert found("0% r") == {4}
    assert found("g_x") == {4}


def test_stems(spark):
    pub = publication(spark, {"t": ("rid int, c string", [(1, "walked home"), (2, "walking"), (3, "walnut"), (4, "walk")])}, unit="token").without("t.rid")
    assert {r["rid"] for r in stem_prefix_rows(pub, "t", "c", "walks").collect()} == {1, 2, 4}


def test_prefix_limits(spark, middle):
    pub = catalog.publish(spark, middle, "p", {"part": ["p_name"]}, unit="token")
    assert locate.prefix_index(pub, 0, None).count() == locate.column_index(pub, None).count() == 16
    assert locate.prefix_index(pub, 1000, None).count() == locate.prefix_index(pub, 60, None).count() == 128
    assert {r["p"]: r["pairs"] for r in locate.tune_prefix(pub, (2, 6, 8)).collect()} == {2: 72, 6: 110, 8: 128}


def test_forced_collisions_change_no_rows(spark, small):
    pub = catalog.star(spark, small, "star_str")
    index = locate.column_index(pub, bits=4)
    places = find_columns(pub, ["asia"], index, bits=4)
    assert len(places["asia"]) > 1
    from keyloom.plans.search import join_trees
    from keyloom.plans.assemble import tree_frame

    n = 0
    for tree in join_trees(pub, places, max_joins=0):
        n += tree_frame(pub, tree, places).count()
    assert n == 1


def test_parse():
    assert parse('Asia "Small Ring" asia') == ["asia", "small ring"]
    assert parse("") == []


def test_early_stop(spark, middle):
    pub = catalog.star(spark, middle)
    got = list(stream_rows(pub, "f 1-urgent", 500))
    assert [(t.joins, n) for t, _, n in got] == [(0, 500)]


def test_maintenance_equals_rebuild(spark, small):
    pub = catalog.publish(spark, small, "o", {"orders": ["o_custkey", "o_orderpriority", "o_orderdate"]})
    df = pub.frame("orders")
    old, new = df.where("o_orderkey % 3 = 0"), df.where("o_orderkey % 3 <> 0")
    index = maintain.pairs_of(pub, "orders", old)
    index = index.unionByName(maintain.insert(index, pub, "orders", new))
    assert pairs(index) == pairs(locate.column_index(pub))
    index = index.join(maintain.delete(index, pub, "orders", new, old), ["h", "col_id"], "left_anti")
    assert pairs(index) == pairs(maintain.pairs_of(pub, "orders", old))


def test_refold(spark, small):
    pub = catalog.star(spark, small)
    index = locate.column_index(pub)
    folded, groups = compress.group_fold(index, columns=len(pub.columns))
    touched = index.where("h % 5 = 0").select("h").distinct()
    changed = lambda rows: rows.where("col_id <> 3")
    after, groups = maintain.refold(folded, groups, touched, changed, len(pub.columns))
    want = index.join(touched, "h", "left_anti").unionByName(index.join(touched, "h", "left_semi").where("col_id <> 3"))
    assert pairs(compress.expand_groups(after, groups).select("h", "col_id")) == pairs(want.select("h", "col_id"))


def test_bitmaps_and_merging(spark, small):
    pub = catalog.star(spark, small, "star_str")
    cells = locate.cell_pairs(pub)
    halves = [locate.cell_bitmaps(cells.where(F.col("rid") % 2 == i)) for i in (0, 1)]
    merged = maintain.merge_bitmaps(*halves).groupBy("h", "col_id").agg(F.sum(F.expr("bitmap_count(bitmap)")).alias("n"))
    assert pairs(merged) == pairs(cells.groupBy("h", "col_id").agg(F.count("*").alias("n")))
    rows = cells.join(locate.cell_bitmaps(cells), ["h", "col_id"]).where("bucket = bitmap_bucket_number(rid)")
    assert rows.where(~locate.holds_bit(F.col("bitmap"), F.col("rid"))).count() == 0


def test_tokens_and_hash(spark):
    row = spark.createDataFrame([("A b, b  (c) _d",)], "t string").select(tokens(F.col("t"), ("c",)).alias("w"), hashed(F.lit("x"), "md5").alias("h")).first()
    assert row["w"] == ["a", "b", "d"]
    assert row["h"] == int("9dd4e461268c803", 16)


def test_empty_table(spark):
    pub = publication(spark, {"t": ("rid int, c string", [])}, unit="token")
    assert locate.column_index(pub).count() == 0
    assert find_rows(pub, "word").count() == 0
