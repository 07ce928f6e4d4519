"""Location indexes: where a keyword occurs, by column, cell, row, prefix, or a mixture by column."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.normalize import canonical, hashed
from ..sources.catalog import Publication
from ..sources.storage import settled

BUCKET = 32_768


def column_index(pub: Publication, how: str | None = "xx64", counts: bool = False, bits: int | None = None) -> DataFrame:
    """(h, col_id[, n_occ]), or (kw, col_id) with how=None. A hot keyword costs one row a task before the shuffle."""
    rows = pub.long_form()
    key = "kw"
    if how:
        rows, key = rows.select(hashed(F.col("kw"), how, bits).alias("h"), "col_id"), "h"
    return rows.groupBy(key, "col_id").agg(F.count("*").alias("n_occ")) if counts else rows.select(key, "col_id").distinct()


def key_ranges(pub: Publication) -> DataFrame:
    """(col_id, low, high) of integer columns: what stands for a dense key instead of one entry a value.

    A number inside is a possible place; the rows decide. Publish the other columns with column_index()."""
    out = None
    for c in pub.columns:
        if c.kind in ("int", "bigint", "smallint", "tinyint"):
            row = pub.frame(c.table).agg(F.min(c.column).cast("long").alias("low"), F.max(c.column).cast("long").alias("high")).select(F.lit(pub.id_of(c.name)).alias("col_id"), "low", "high")
            out = row if out is None else out.unionByName(row)
    return out


def sparse_part(pub: Publication, index: DataFrame) -> DataFrame:
    """An index without the columns that key_ranges() covers."""
    ids = [i for i, c in enumerate(pub.columns) if c.kind in ("int", "bigint", "smallint", "tinyint")]
    return index.where(~F.col("col_id").isin(ids))


def cell_pairs(pub: Publication, how: str = "xx64", tables: list[str] | None = None) -> DataFrame:
    """(h, col_id, rid): a row a cell."""
    out = None
    for table in tables or pub.tables:
        one = Publication(pub.name, pub.spark, pub.path, pub.columns, pub.keys, pub.derived, {table: pub.with_row_ids(table)}, pub.stop_words)
        rows = one.long_form(lambda t: [F.col("_rid").alias("rid")], [table]).select(hashed(F.col("kw"), how).alias("h"), "col_id", "rid")
        out = rows if out is None else out.unionByName(rows)
    return out


def cell_lists(pairs: DataFrame) -> DataFrame:
    """(h, cells): one list a keyword. For keywords of bounded frequency; bitmaps are for the rest."""
    return pairs.groupBy("h").agg(F.sort_array(F.collect_list(F.struct("col_id", "rid"))).alias("cells"))


def cell_deltas(pairs: DataFrame) -> DataFrame:
    """(h, col_id, first, gaps): ascending row ids as differences."""
    lists = pairs.groupBy("h", "col_id").agg(F.sort_array(F.collect_list("rid")).alias("rids"))
    gaps = F.transform(F.col("rids"), lambda x, i: F.when(i == 0, F.lit(0).cast("long")).otherwise(x - F.element_at("rids", i.cast("int"))))
    return lists.select("h", "col_id", F.element_at("rids", 1).alias("first"), gaps.alias("gaps"))


def cell_bitmaps(pairs: DataFrame) -> DataFrame:
    """(h, col_id, bucket, bitmap): rows of at most 4 KB whatever the keyword's frequency; the bucket also spreads a hot keyword."""
    return pairs.groupBy("h", "col_id", F.expr("bitmap_bucket_number(rid)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(rid))").alias("bitmap"))


def row_index(pub: Publication, tables: list[str] | None = None) -> DataFrame:
    """(h, table_id, rid): rows that hold a keyword in any column. A column can't be taken back from it."""
    names = F.array(*[F.lit(pub.tables.index(c.table)) for c in pub.columns])
    return cell_pairs(pub, tables=tables).select("h", F.element_at(names, F.col("col_id") + 1).alias("table_id"), "rid").distinct()


def hybrid_index(pub: Publication, with_path: set[str]) -> tuple[DataFrame, DataFrame]:
    """(column part, cell part): columns with an access path are indexed by column, the others by cell."""
    ids = [i for i, c in enumerate(pub.columns) if c.name in with_path]
    return column_index(pub).where(F.col("col_id").isin(ids)), cell_bitmaps(cell_pairs(pub).where(~F.col("col_id").isin(ids)))


def prefix_rows(pub: Publication, p: int | tuple[int, ...], columns: list | None = None) -> DataFrame:
    """(kw, col_id, prefix): the first p characters of each cell that holds the token. p = 0 is the column index.

    Several lengths come from one scan, with a column p."""
    out = None
    for c in columns or pub.columns:
        text = F.lower(F.col(f"`{c.column}`")) if c.unit == "token" else canonical(F.col(f"`{c.column}`"), c.kind)
        rows = pub.frame(c.table).select(F.explode(pub.keywords(c)).alias("kw"), F.lit(pub.id_of(c.name)).alias("col_id"), text.alias("text"))
        if isinstance(p, int):
            rows = rows.select("kw", "col_id", F.substring("text", 1, p).alias("prefix"))
        else:  # the longest first: its distinct rows stand for all shorter ones
            rows = rows.select("kw", "col_id", F.substring("text", 1, max(p)).alias("text")).distinct()
            rows = rows.select("kw", "col_id", F.explode(F.array(*map(F.lit, p))).alias("p"), "text").select("kw", "col_id", "p", F.expr("substring(text, 1, p)").alias("prefix"))
        out = rows if out is None else out.unionByName(rows)
    return out


def prefix_index(pub: Publication, p: int | tuple[int, ...], how: str | None = "xx64", columns: list | None = None) -> DataFrame:
    rows = prefix_rows(pub, p, columns).distinct()
    return rows.withColumn("kw", hashed(F.col("kw"), how)).withColumnRenamed("kw", "h") if how else rows


def adaptive_prefix_index(pub: Publication, lengths: tuple[int, ...] = (2, 4, 8, 16), fan_out: int = 32) -> DataFrame:
    """(kw, col_id, p, prefix): each token has the longest prefixes of which it needs at most fan_out (else the shortest)."""
    every = settled(prefix_index(pub, tuple(lengths), None), "prefixes")
    pick = every.groupBy("kw", "col_id", "p").agg(F.count("*").alias("n")).groupBy("kw", "col_id").agg(F.coalesce(F.max(F.when(F.col("n") <= fan_out, F.col("p"))), F.min("p")).alias("p"))
    return every.join(pick, ["kw", "col_id", "p"]).select("kw", "col_id", "p", "prefix")


def tune_prefix(pub: Publication, lengths: tuple[int, ...] = tuple(range(2, 17, 2))) -> DataFrame:
    """(col_id, p, pairs, candidates): size of each index, and rows that one look-up of a token must fetch on the average."""
    cells = None
    for c in pub.columns:
        text = F.lower(F.col(f"`{c.column}`").cast("string"))
        own = pub.frame(c.table).select(F.lit(pub.id_of(c.name)).alias("col_id"), F.substring(text, 1, max(lengths)).alias("text")).groupBy("col_id", "text").agg(F.count("*").alias("rows"))
        cells = own if cells is None else cells.unionByName(own)
    cells = cells.select("col_id", F.explode(F.array(*map(F.lit, lengths))).alias("p"), "text", "rows").groupBy("col_id", "p", F.expr("substring(text, 1, p)").alias("prefix")).agg(F.sum("rows").alias("rows"))
    pairs = prefix_index(pub, tuple(lengths), None).join(cells, ["col_id", "p", "prefix"]).groupBy("col_id", "p", "kw").agg(F.count("*").alias("pairs"), F.sum("rows").alias("rows"))
    return pairs.groupBy("col_id", "p").agg(F.sum("pairs").alias("pairs"), F.avg("rows").alias("candidates"))


def best_prefix(pub: Publication, lengths: tuple[int, ...] = tuple(range(2, 17, 2)), seek: float = 20.0) -> DataFrame:
    """(col_id, p): for each column the length of least cost, a seek (a prefix to look up) costing as much as `seek` rows."""
    words = column_index(pub, None).groupBy("col_id").agg(F.count("*").alias("words"))
    cost = tune_prefix(pub, lengths).join(words, "col_id").withColumn("cost", F.col("candidates") + seek * F.col("pairs") / F.col("words"))
    return cost.groupBy("col_id").agg(F.min(F.struct("cost", "p")).alias("best")).select("col_id", F.col("best.p").alias("p"))


def fulltext_index(pub: Publication) -> DataFrame:
    """(h, col_id, bucket, bitmap) of tokens: the inverted index that full-text search needs beside a column index."""
    return cell_bitmaps(cell_pairs(pub))


def holds_bit(bitmap: Column, rid: Column) -> Column:
    """Whether the row's bit is set; the bitmap is tested in place, never decoded."""
    at = F.call_function("bitmap_bit_position", rid)
    byte = F.conv(F.hex(F.substring(bitmap, (at / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return F.call_function("shiftright", byte, (at % 8).cast("int")).bitwiseAND(F.lit(1)) == 1


def database_index(pubs: list[Publication]) -> DataFrame:
    """(h, db): one index over several databases."""
    out = None
    for pub in pubs:
        rows = column_index(pub).select("h", F.lit(pub.name).alias("db")).distinct()
        out = rows if out is None else out.unionByName(rows)
    return out
