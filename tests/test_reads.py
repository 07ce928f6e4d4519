"""Queries on the schema graph take their places from the given tables."""

from keyloom import queries, workload


def test_example_follows_the_data(spark, middle, tmp_path):
    rows = lambda path: sorted((r["tables"], r["n_joins"]) for r in queries.join_trees_example(spark, path).collect())
    assert rows(middle) == [("lineitem+orders+part", 2), ("lineitem+orders+part+supplier", 3), ("lineitem+orders+supplier", 2), ("orders", 0)]
    for t in queries.EXAMPLE:
        df = spark.read.parquet(f"{middle}/{t}.parquet")
        (df.where("p_size <> 40") if t == "part" else df).write.parquet(f"{tmp_path}/{t}.parquet")
    assert rows(tmp_path) == [("lineitem+orders+supplier", 2), ("orders", 0)]


def test_wide_places(spark, small):
    found = {r["kw"]: {r["first"], r["last"]} for r in workload.wide_places(spark, small).collect()}
    nodes = workload.wide_graph().nodes
    assert len(found) > 1000 and all(p <= nodes for p in found.values())
    names = [r[0].lower() for r in spark.read.parquet(f"{small}/customer.parquet").select("c_name").collect()]
    assert all(len(found[c]) == 1 and next(iter(found[c])).startswith("customer") for c in names)
    assert {len(p) for p in found.values()} == {1, 2}
