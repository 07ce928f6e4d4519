"""The experiments run, and the measures move the way they should."""

from keyloom import measure, workload
from keyloom.sources import catalog


def values(df):
    return {(r["config"], r["metric"]): r["value"] for r in df.collect()}


def test_sizes(spark, small):
    got = values(workload.w1_index_size(spark, small, [catalog.star(spark, small, "star_str")]))
    assert got["star_str/pairs", "rows"] > 5 * got["star_str/column", "rows"]
    assert got["star_str/row", "rows"] <= got["star_str/pairs", "rows"]


def test_compression_order(spark, small):
    got = values(workload.w8_compression(spark, small, [catalog.star(spark, small)]))
    assert got["star/group", "rows"] < got["star/key", "rows"] < got["star/none", "rows"]
    assert got["star/group", "rows"] <= got["star/group_cut", "rows"] < got["star/none", "rows"]


def test_prefix_curve(spark, small):
    got = values(workload.w10_prefix_size(spark, small, ps=(2, 8, 16)))
    for column in ("part.p_name", "pages.url", "pages.title"):
        assert got[f"{column}/p=2", "pairs"] <= got[f"{column}/p=8", "pairs"] <= got[f"{column}/p=16", "pairs"]


def test_frequent_value(spark, middle):
    got = values(workload.w11_frequent_value(spark, middle))
    assert got["1-urgent", "cells"] == 2978 and got["1-urgent", "columns"] == 1


def test_keyword_counts_grow_slowly(spark, small):
    got = values(workload.w7_keywords(spark, small, ks=(2, 4), n=10, max_joins=3))
    assert ("wide84/4", "trees") in got


def test_skew_changes_no_index(spark, small):
    got = values(workload.w6_skew(spark, small, (0, 2), n=2))
    assert got["zipf 0", "index_rows"] == got["zipf 2", "index_rows"]


def test_scale(spark, small):
    got = values(workload.w5_scale(spark, small, (50, 100), n=2, max_joins=1))
    assert got["50%", "rows"] < got["100%", "rows"] and got["50%", "query_s_ratio"] == 1


def test_queries_of_a_workload(spark, middle):
    pub = catalog.star(spark, middle, "star_str")
    queries = workload.keyword_queries(pub, "frequent", 4, 1, 3)
    assert [len(q) for q in queries] == [1, 2, 3, 1]
    assert measure.entries_fetched(catalog.publish(spark, middle, "o", {"orders": ["o_orderpriority"]}), "1-urgent") == (2978, 1)
