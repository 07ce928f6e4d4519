"""Published databases on disk: publish once, search many times, keep the indexes up to date.

    store = Store.publish(catalog.star(spark, data), path, fold="group", ordered=["part.p_name"], cells=["lineitem.l_shipdate"])
    store.find_rows('asia "small ring"', limit=20)
    Store.open(spark, path).unpublish("part.p_name")

A store holds the catalog (JSON), the folded column index sorted by hash, the group map, and what was asked for beside
them: cell postings, prefixes, columns in order of value, and the tables in order of row id. A search reads a few row
groups of them; nothing is built again. Changes append to the column index; compact() merges them.
"""

from __future__ import annotations

import json
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import compress, locate, maintain
from .plans.assemble import Places, Restrict
from .plans.search import ByColumn, Cells, Plain, Prefixes, Seeks, find_columns, find_rows, parse
from .sources.catalog import TITLE, ForeignKey, Published, Publication
from .sources.storage import remove, sorted_projection, write_index

FOLDS = ("none", "key", "group", "both")
INDEX = "h long, col_id long, version int"


class Store:
    """pub: what can be searched now. Stored column numbers are those of `whole`, the publication as it was published, so
    taking a column back renumbers nothing."""

    def __init__(self, whole: Publication, path: str, about: dict):
        self.whole, self.path, self.about = whole, path.rstrip("/"), about

    @property
    def pub(self) -> Publication:
        return replace(self.whole, columns=[c for c in self.whole.columns if c.name not in self.about["gone"]])

    @property
    def fold(self) -> str:
        return self.about["fold"]

    @property
    def version(self) -> int:
        return self.about["version"]

    # ---- publishing

    @classmethod
    def publish(cls, pub: Publication, path: str, fold: str = "group", cells: list[str] = (), fulltext: list[str] = (), prefix: dict[str, int] | None = None, ordered: list[str] = ()) -> Store:
        """Build and store the indexes. By column name: cells and fulltext get postings, prefix the prefixes of so many
        characters, ordered the values in order (the ordered access path; prefix columns get it, too)."""
        if fold not in FOLDS:
            raise ValueError(f"no such fold: {fold}")
        about = {"fold": fold, "version": 0, "deltas": [], "gone": [], "cells": list(cells), "fulltext": list(fulltext), "prefix": dict(prefix or {}), "ordered": sorted({*ordered, *(prefix or {})}), "fresh": {}}
        store = cls(pub, path, about)
        store._write(locate.column_index(pub))
        for table in pub.tables:
            store._rows_of(table)
        store._save()
        return store

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> Store:
        row = json.loads(spark.read.text(f"{path.rstrip('/')}/catalog").first()[0])
        columns = [Published(*c) for c in row["columns"]]
        derived = TITLE if any(c.table == "pages" and c.column == "title" for c in columns) else {}
        pub = Publication(row["name"], spark, row["data"], columns, [ForeignKey(*k) for k in row["keys"]], derived, stop_words=tuple(row["stop_words"]))
        return cls(pub, path, row["about"])

    def _save(self) -> None:
        """The catalog, written last, makes everything written before it the state in use."""
        pub = self.whole
        row = {"name": pub.name, "data": pub.path, "stop_words": list(pub.stop_words), "columns": [[c.table, c.column, c.kind, c.unit] for c in pub.columns], "keys": [[k.child, k.child_column, k.parent, k.parent_column] for k in pub.keys], "about": self.about}
        pub.spark.createDataFrame([(json.dumps(row),)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/catalog")

    def _write(self, index: DataFrame) -> None:
        """Store a whole column index as the next version."""
        index, groups, n = index.select("h", "col_id"), None, len(self.whole.columns)
        at = f"{self.path}/v{self.version + 1}"
        if self.fold in ("key", "both") and compress.ancestors(self.whole):
            index = compress.key_fold(index, self.whole)
        if self.fold in ("group", "both"):
            index, groups = compress.group_fold(index, columns=n)
        write_index(index.select("h", F.col("col_id").cast("long").alias("col_id"), F.lit(0).alias("version")), f"{at}/columns")
        if groups is None:
            groups = self.whole.spark.createDataFrame([], "group long, col_id int")
        groups.select(F.col("group").cast("long").alias("group"), F.col("col_id").cast("int").alias("col_id")).coalesce(1).write.mode("overwrite").parquet(f"{at}/groups")
        self.about |= {"version": self.version + 1, "deltas": []}

    def _rows_of(self, table: str) -> None:
        """Store what depends on a table's row ids: postings, prefixes, ordered values, and the table in order of them."""
        pub, of = self.whole, [c for c in self.whole.of(table)]
        posted = [pub.id_of(c.name) for c in of if c.name in (*self.about["cells"], *self.about["fulltext"])]
        inverted = [c for c in of if c.name in self.about["prefix"]]
        ordered = [c for c in of if c.name in self.about["ordered"]]
        if posted:
            write_index(locate.cell_bitmaps(locate.cell_pairs(replace(pub, columns=pub.columns), tables=[table]).where(F.col("col_id").isin(posted))), f"{self.path}/cells/{table}")
        for c in inverted:
            own = locate.prefix_index(pub, self.about["prefix"][c.name], columns=[c])
            write_index(own, f"{self.path}/prefix/{c.name}")
        for c in ordered:
            sorted_projection(pub, c).write.mode("overwrite").parquet(f"{self.path}/ordered/{c.name}")
        if posted or ordered:
            pub.with_row_ids(table).repartitionByRange("_rid").sortWithinPartitions("_rid").write.mode("overwrite").parquet(f"{self.path}/rows/{table}")
            self.about["fresh"][table] = pub.fingerprint(table)

    def refresh(self, table: str) -> None:
        """Build what depends on a table's row ids again, after its files changed."""
        self._rows_of(table)
        self._save()

    # ---- reading

    def stored(self) -> DataFrame:
        """(h, col_id, version) as stored; negative numbers are groups."""
        paths = [f"{self.path}/v{self.version}/columns", *(f"{self.path}/v{self.version}/{d}" for d in self.about["deltas"])]
        return self.whole.spark.read.schema(INDEX).parquet(*paths)

    def groups(self) -> DataFrame:
        """As large as the number of distinct column sets; small beside the index, so joins broadcast it when it is."""
        return self.whole.spark.read.parquet(f"{self.path}/v{self.version}/groups")

    def entries(self, rows: DataFrame) -> DataFrame:
        """(h, col_id) in numbers of `whole` that stored rows stand for: of each hash those since it was last placed anew
        (which a row with an empty column says), unfolded."""
        placed = rows.where("col_id is null").groupBy("h").agg(F.max("version").alias("since"))
        now = rows.where("col_id is not null").join(placed, "h", "left").where("since is null or version >= since").select("h", "col_id")
        out = compress.expand_groups(now, self.groups()).select("h", "col_id")
        return compress.expand_keys(out, self.whole) if self.fold in ("key", "both") and compress.ancestors(self.whole) else out.distinct()

    def index(self) -> DataFrame:
        """The whole column index (h, col_id) in numbers of `whole`, without the columns taken back."""
        gone = [self.whole.id_of(n) for n in self.about["gone"]]
        return self.entries(self.stored()).where(~F.col("col_id").isin(gone)) if gone else self.entries(self.stored())

    def find_columns(self, words: str | list[str]) -> Places:
        found = find_columns(self.whole, parse(words), self.stored(), entries=self.entries)
        return {kw: [c for c in cs if c.name not in self.about["gone"]] for kw, cs in found.items()}

    def way_of(self, c: Published) -> str:
        """How a column is searched: whole values by their order, else by cell; tokens by full-text postings, else by prefix
        where the column is ordered, else by cell; without any of those by its conditions."""
        has = lambda what: c.name in self.about[what]
        if self.about["fresh"].get(c.table) != self.whole.fingerprint(c.table):  # none, or of files that are no more
            return "column"
        if c.unit == "token":
            return "fulltext" if has("fulltext") else "prefix" if has("prefix") else "cell" if has("cells") else "column"
        return "ordered" if has("ordered") else "cell" if has("cells") or has("fulltext") else "column"

    def restriction(self, by: str | None = None) -> Restrict:
        """by: one way for all columns that have it; None: for each column the way of way_of()."""
        pub, read = self.whole, self.whole.spark.read.parquet
        ways = {c.name: self.way_of(c) for c in self.pub.columns}
        if by is not None:
            need = {"cell": ("cells", "fulltext"), "fulltext": ("fulltext",), "prefix": ("prefix",), "ordered": ("ordered",), "column": ()}[by]
            ways = {n: by if w != "column" and any(n in self.about[x] for x in need) else "column" for n, w in ways.items()}
        used = {c.table for c in self.pub.columns if ways[c.name] != "column"}
        copies = {t: read(f"{self.path}/rows/{t}") for t in used}
        ordered = {c.name: read(f"{self.path}/ordered/{c.name}") for c in self.pub.columns if ways[c.name] in ("ordered", "prefix")}
        posted = {c.table for c in self.pub.columns if ways[c.name] in ("cell", "fulltext")}
        made: dict[str, Restrict] = {"column": Plain(self.pub)}
        if posted:
            made["cell"] = made["fulltext"] = Cells(pub, read(*[f"{self.path}/cells/{t}" for t in sorted(posted)]), copies=copies)
        if ordered:
            made["ordered"] = Seeks(pub, ordered, copies)
        lengths = {self.about["prefix"][n] for n, w in ways.items() if w == "prefix"}
        inverted = {p: Prefixes(pub, read(*[f"{self.path}/prefix/{n}" for n, w in ways.items() if w == "prefix" and self.about["prefix"][n] == p]), p, ordered=ordered) for p in lengths}
        by_column = {n: inverted[self.about["prefix"][n]] if w == "prefix" else made[w] for n, w in ways.items()}
        return ByColumn(self.pub, by_column, made["column"], copies)

    def find_rows(self, words: str | list[str], by: str | None = None, **options) -> DataFrame:
        """find_rows() that reads stored indexes only."""
        return find_rows(self.pub, words, places=self.find_columns(words), restrict=self.restriction(by), **options)

    # ---- change

    def unpublish(self, name: str) -> None:
        """Take a column back: only the catalog changes."""
        self.whole.id_of(name)
        self.about["gone"] = sorted({*self.about["gone"], name})
        self._save()

    def insert(self, table: str, new: DataFrame) -> None:
        """Add the values of new rows: only those that are new to their column are written. What depends on the table's row
        ids is out of use until refresh()."""
        fresh = maintain.pairs_of(self.whole, table, new)
        known = self.entries(self.stored().join(fresh.select("h").distinct(), "h", "left_semi"))
        self._append(fresh.join(known, ["h", "col_id"], "left_anti"), table)

    def delete(self, table: str, gone: DataFrame, left: DataFrame) -> None:
        """Drop the values of deleted rows that no row that is left has: their hashes are placed anew, all others stay."""
        touched = maintain.pairs_of(self.whole, table, gone)
        known = self.entries(self.stored().join(touched.select("h").distinct(), "h", "left_semi"))
        lost = maintain.delete(known, self.whole, table, gone, left)
        again = known.join(lost.select("h").distinct(), "h", "left_semi").join(lost, ["h", "col_id"], "left_anti")
        self._append(again.unionByName(lost.select("h", F.lit(None).cast("int").alias("col_id")).distinct()), table)

    def _append(self, rows: DataFrame, table: str) -> None:
        number = len(self.about["deltas"]) + 1
        write_index(rows.select("h", F.col("col_id").cast("long").alias("col_id"), F.lit(number).alias("version")), f"{self.path}/v{self.version}/delta{number}")
        self.about["deltas"].append(f"delta{number}")
        self.about["fresh"].pop(table, None)
        self._save()

    def compact(self) -> None:
        """Merge what was appended, fold anew, and remove the version before."""
        old, rows = self.version, self.entries(self.stored())
        self._write(rows)
        self._save()
        remove(self.whole.spark, f"{self.path}/v{old}")


def find_databases(stores: list[Store], words: str | list[str]) -> list[str]:
    """Names of the databases that hold every word; at most words x columns rows of each index are read."""
    return [s.pub.name for s in stores if (places := s.find_columns(words)) and all(places.values())]


def find_rows_in(stores: list[Store], words: str | list[str], **options) -> DataFrame:
    """Rows of all databases that hold every word."""
    out = None
    for s in stores:
        rows = s.find_rows(words, **options)
        out = rows if out is None else out.unionByName(rows)
    return out
