"""Stored publications."""

import pytest

from keyloom.api import Store, find_databases, find_rows_in
from keyloom.operators import locate
from keyloom.plans.search import find_columns, find_rows
from keyloom.queries import ROW_KEYS
from keyloom.sources import catalog


def pairs(df):
    return sorted((r["h"], r["col_id"]) for r in df.collect())


def named(df, pub):
    return sorted((r["h"], pub.columns[r["col_id"]].name) for r in df.collect())


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("fold", ["none", "key", "group", "both"])
def test_round_trip(spark, small, tmp_path, fold):
    pub = catalog.star(spark, small)
    Store.publish(pub, f"file://{tmp_path}/s", fold)
    store = Store.open(spark, f"file://{tmp_path}/s")
    assert pairs(store.index()) == pairs(locate.column_index(pub))
    words = ["asia", "building", "7"]
    assert store.find_columns(words) == find_columns(pub, words)
    assert rows(store.find_rows("asia building", max_joins=2, keys=ROW_KEYS)) == rows(find_rows(pub, "asia building", max_joins=2, keys=ROW_KEYS))


def test_changes(spark, small, tmp_path):
    pub = catalog.publish(spark, small, "o", {"orders": ["o_custkey", "o_orderpriority", "o_orderstatus"]})
    df = pub.frame("orders")
    old, new = df.where("o_orderkey % 3 = 0"), df.where("o_orderkey % 3 <> 0")
    part = catalog.Publication("o", spark, small, pub.columns, frames={"orders": old})
    store = Store.publish(part, f"file://{tmp_path}/s")
    store.insert("orders", new)
    assert pairs(store.index()) == pairs(locate.column_index(pub))
    store.delete("orders", new, old)
    assert pairs(store.index()) == pairs(locate.column_index(part))
    store.unpublish("orders.o_custkey")
    again = Store.open(spark, f"file://{tmp_path}/s")
    assert [c.column for c in again.pub.columns] == ["o_orderpriority", "o_orderstatus"]
    left = part.without("orders.o_custkey")
    assert named(again.index(), again.whole) == named(locate.column_index(left), left)
    again.compact()
    assert named(Store.open(spark, f"file://{tmp_path}/s").index(), again.whole) == named(locate.column_index(left), left)
    with pytest.raises(StopIteration):
        store.unpublish("orders.nothing")


def test_many_databases(spark, small, tmp_path):
    stores = [Store.publish(p, f"file://{tmp_path}/{p.name}") for p in (catalog.star(spark, small), catalog.people(spark, small), catalog.activity(spark, small))]
    assert find_databases(stores, "asia building") == ["star", "people"]
    found = find_rows_in(stores, "building", max_joins=0, keys=ROW_KEYS | {"events": ["event_id"]})
    assert {r["db"] for r in found.collect()} == {"star", "people"}
    with pytest.raises(ValueError):
        Store.publish(stores[0].pub, str(tmp_path), fold="odd")
