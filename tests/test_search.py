"""All ways of searching give the same rows as brute force; plans push what they should."""

import duckdb
import pytest
from pyspark.sql import functions as F

from keyloom.baselines import scan_all
from keyloom.plans.assemble import tree_frame, tree_sql
from keyloom.plans.search import find_columns, find_rows, join_trees
from keyloom.queries import ROW_KEYS
from keyloom.sources import catalog


def rows(df):
    return sorted((r["n_joins"], r["row"]) for r in df.select("n_joins", "row").collect())


@pytest.mark.parametrize("by", ["column", "cell", "hybrid"])
@pytest.mark.parametrize("words", ["building 1-urgent", "asia building"])
def test_granularities_agree(spark, small, by, words):
    pub = catalog.star(spark, small, "star_str")
    got = find_rows(pub, words, by=by, max_joins=2, keys=ROW_KEYS, with_path={"customer.c_mktsegment", "region.r_name"})
    assert rows(got) == rows(scan_all(pub, words, ROW_KEYS, max_joins=2))


def test_sql_path_is_frame_path(spark, small):
    pub = catalog.star(spark, small)
    for t in pub.tables:
        pub.frame(t).createOrReplaceTempView(t)
    places = find_columns(pub, ["f", "1-urgent"])
    for tree in join_trees(pub, places, max_joins=1):
        text, args = tree_sql(pub, tree, places)
        a, b = spark.sql(text, args), tree_frame(pub, tree, places)
        assert sorted(map(str, a.select(*sorted(a.columns)).collect())) == sorted(map(str, b.select(*sorted(b.columns)).collect()))


def test_reduction_changes_nothing(spark, small):
    pub = catalog.star(spark, small)
    places = find_columns(pub, ["asia", "building"])
    tree = next(iter(join_trees(pub, places)))
    assert tree_frame(pub, tree, places).count() == tree_frame(pub, tree, places, reduce_first=True).count() == 8


def plan(df):
    return df._jdf.queryExecution().toString()


def test_filters_reach_the_scans(spark, small):
    pub = catalog.star(spark, small)
    places = find_columns(pub, ["7", "building"])
    text = plan(tree_frame(pub, next(t for t in join_trees(pub, places) if t.joins == 0), places).select("customer__c_custkey"))
    assert "PushedFilters: [Or(EqualTo(c_custkey,7),EqualTo(c_nationkey,7))]" in text
    assert "CartesianProduct" not in text


def test_prefix_filter_is_pushed(spark, small):
    pub = catalog.publish(spark, small, "part", {"part": ["p_name"]}, unit="token")
    text = plan(find_rows(pub, "ring", by="prefix", p=2, keys={"part": ["p_partkey"]}))
    assert "StartsWith" in text and "Contains" in text


def test_index_probe_is_pushed(spark, small, tmp_path):
    from keyloom.operators.locate import column_index
    from keyloom.sources.storage import write_index

    write_index(column_index(catalog.star(spark, small)), f"file://{tmp_path}/index")
    text = plan(spark.read.parquet(f"file://{tmp_path}/index").where("h in (1, 2, 3)"))
    assert "PushedFilters: [In(h" in text


def test_oracles_cover_queries():
    from keyloom.queries import ORACLES, QUERIES

    assert set(ORACLES) <= set(QUERIES)
    assert len(ORACLES) >= 50


@pytest.mark.parametrize("name", ["column_index_md5", "key_fold_rows", "group_fold_rows", "hybrid_index", "search_cell", "tree_asia_ring_supplier"])
def test_oracle(spark, small, name):
    from keyloom.queries import ORACLES, QUERIES

    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    got = QUERIES[name](spark, small)
    columns = sorted(got.columns)
    want = con.execute(f"select {', '.join(chr(34) + c + chr(34) for c in columns)} from ({ORACLES[name]})").fetchall()
    assert sorted(map(str, (tuple(r) for r in got.select(*columns).collect()))) == sorted(map(str, want))


def test_no_limit_keeps_every_tree(spark, small, monkeypatch):
    """A keyword of all seven tables has more than 64 trees; each stands for its rows here, as running all takes long."""
    for module in ("keyloom.plans.search", "keyloom.baselines"):
        monkeypatch.setattr(f"{module}.tree_frame", lambda pub, tree, *rest: spark.range(1, numPartitions=1).select(F.lit(tree.signature).alias("region__r_regionkey")))
    pub = catalog.star(spark, small)
    want = rows(scan_all(pub, "1", ROW_KEYS))
    assert len(want) > 64
    assert rows(find_rows(pub, "1", keys=ROW_KEYS)) == want
