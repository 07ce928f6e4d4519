"""Keeping indexes up to date: inserts, deletes, updates, change capture; batch here, streams in keyloom.streaming."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.normalize import hashed
from ..sources.catalog import Publication
from . import compress


def _of(pub: Publication, table: str, df: DataFrame) -> Publication:
    return Publication(pub.name, pub.spark, pub.path, pub.columns, pub.keys, pub.derived, pub.frames | {table: df}, pub.stop_words)


def pairs_of(pub: Publication, table: str, df: DataFrame, how: str = "xx64") -> DataFrame:
    """Distinct (h, col_id) of some rows of a table."""
    return _of(pub, table, df).long_form(tables=[table]).select(hashed(F.col("kw"), how).alias("h"), "col_id").distinct()


def insert(index: DataFrame, pub: Publication, table: str, new: DataFrame, how: str = "xx64") -> DataFrame:
    """Entries to append: only values that are new to their column touch the index."""
    return pairs_of(pub, table, new, how).join(index, ["h", "col_id"], "left_anti")


def delete(index: DataFrame, pub: Publication, table: str, gone: DataFrame, left: DataFrame, how: str = "xx64") -> DataFrame:
    """Entries to drop: values of deleted rows that no remaining row has. Only the touched values of the base are looked at."""
    touched = pairs_of(pub, table, gone, how)
    still = _of(pub, table, left).long_form(tables=[table]).select(hashed(F.col("kw"), how).alias("h"), "col_id").join(touched, ["h", "col_id"], "left_semi").distinct()
    return touched.join(still, ["h", "col_id"], "left_anti")


def update(index: DataFrame, pub: Publication, table: str, old: DataFrame, new: DataFrame, left: DataFrame, how: str = "xx64") -> DataFrame:
    """The index after rows old became rows new; left: the table without old."""
    kept = index.join(delete(index, pub, table, old, left.unionByName(new), how), ["h", "col_id"], "left_anti")
    return kept.unionByName(insert(kept, pub, table, new, how))


def insert_cells(pub: Publication, table: str, new: DataFrame, how: str = "xx64") -> DataFrame:
    """Cell granularity: every new row brings cells. new has _rid."""
    return _of(pub, table, new).long_form(lambda t: [F.col("_rid").alias("rid")], [table]).select(hashed(F.col("kw"), how).alias("h"), "col_id", "rid")


def merge_bitmaps(old: DataFrame, new: DataFrame) -> DataFrame:
    """Compaction of appended posting buckets."""
    return old.unionByName(new).groupBy("h", "col_id", "bucket").agg(F.expr("bitmap_or_agg(bitmap)").alias("bitmap"))


def since(df: DataFrame, column: str, mark) -> DataFrame:
    """Rows after a mark, by a filter that reaches the scan."""
    return df.where(F.col(column) > F.lit(mark))


def unpublish(index: DataFrame, pub: Publication, name: str) -> DataFrame:
    """The index without a column."""
    return index.where(F.col("col_id") != pub.id_of(name))


def refold(folded: DataFrame, group_map: DataFrame, touched: DataFrame, change, columns: int = compress.WORD) -> tuple[DataFrame, DataFrame]:
    """Maintenance of a group-folded index: the touched hashes are expanded, changed (a function of their entries), and
    placed again; all others keep their entries and groups. A group whose keywords all left stays in the map, harmless."""
    inside = compress.expand_groups(folded.join(touched, "h", "left_semi"), group_map)
    sets = compress.column_sets(change(inside), columns=columns)
    masks = [c for c in sets.columns if c.startswith("mask")]
    known = group_map.select(F.col("group")).distinct()
    marked = sets.withColumn("group", compress.group_id(masks)).join(known.withColumn("known", F.lit(True)), "group", "left")
    place = F.when(F.col("known"), F.array("group")).otherwise(compress.members(masks).cast("array<bigint>"))
    placed = marked.select("h", F.explode(place).alias("col_id"))
    return folded.join(touched, "h", "left_anti").unionByName(placed), group_map


def refold_keys(folded: DataFrame, pub: Publication, touched: DataFrame, change) -> DataFrame:
    """Maintenance of a key-folded index: entries of touched hashes are expanded, changed and folded again. change gives the
    true entries of those hashes, so a parent's own entry comes back when its child's last occurrence went."""
    inside = compress.expand_keys(folded.join(touched, "h", "left_semi"), pub)
    return folded.join(touched, "h", "left_anti").unionByName(compress.key_fold(change(inside), pub).select("h", F.col("col_id").cast(folded.schema["col_id"].dataType)))
