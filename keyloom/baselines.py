"""What the indexes are measured against: no index at all, and brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .plans.assemble import tree_frame
from .plans.graph import Counters, JoinTree, SchemaGraph, colours, enumerate_trees
from .plans.search import matched_tables, parse, row_text
from .sources.catalog import Publication


def every_tree(graph: SchemaGraph) -> list[JoinTree]:
    """All connected subgraphs without a cycle, by size; exponential."""
    masks = {n: 1 for n in graph.nodes}
    return list(enumerate_trees(graph, masks, 1, pruned=False, all_seeds=True))


def scan_places(pub: Publication, keywords: list[str]) -> dict[str, list]:
    """Look-up without an index: every published cell is tested."""
    rows = pub.long_form().where(F.col("kw").isin(keywords)).distinct().collect()  # at most keywords x columns
    return {k: [pub.columns[i] for i in sorted(r["col_id"] for r in rows if r["kw"] == k)] for k in keywords}


def scan_all(pub: Publication, words, keys: dict[str, list[str]] | None = None, max_joins: int | None = None) -> DataFrame:
    """Brute force: (tree, n_joins, row) of every tree of the schema, all of whose leaves are matched."""
    keywords = parse(words)
    places = scan_places(pub, keywords)
    masks, full = colours(matched_tables(places), keywords), (1 << len(keywords)) - 1
    out = None
    for tree in every_tree(SchemaGraph.of(pub)):
        got = 0
        for n in tree.nodes:
            got |= masks.get(n, 0)
        if got != full or any(not masks.get(n) for n in tree.leaves) or (max_joins is not None and tree.joins > max_joins):
            continue
        rows = tree_frame(pub, tree, places)
        rows = rows.select(F.lit(tree.signature).alias("tree"), F.lit(tree.joins).alias("n_joins"), row_text(rows, keys).alias("row"))
        out = rows if out is None else out.unionByName(rows)
    return out if out is not None else pub.spark.createDataFrame([], "tree string, n_joins int, row string")


def unpruned(graph: SchemaGraph, masks: dict[str, int], n_keywords: int) -> Counters:
    """States and trees of the enumeration without pruning and without the seed rule."""
    counters = Counters()
    seen = {t.signature for t in enumerate_trees(graph, masks, n_keywords, pruned=False, all_seeds=True, counters=counters)}
    counters.trees = len(seen)
    return counters


def facets(pub: Publication, table: str, columns: list[str]) -> DataFrame:
    """Browsing instead of searching: counts along a hierarchy of columns."""
    return pub.frame(table).rollup(*columns).agg(F.count("*").alias("n"))
