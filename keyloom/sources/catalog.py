"""Publications: which tables and columns of which database can be searched, and how tables are linked."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field, replace
from urllib.parse import unquote

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.normalize import canonical, title_of, tokens

#: Row ids: number of the file in the pinned list, then the row's place in it, from 1 on (so bitmap buckets stay full).
ROWS_PER_FILE = 1 << 40
#: The numbers of so many files are written into the plan; those of more are joined.
FILES_IN_PLAN = 500
#: Scheme and leading slashes of a file's URI.
SCHEME = "^[A-Za-z][A-Za-z0-9+.-]*:/+"


def local(uri: str) -> str:
    return re.sub(SCHEME, "/", uri)


@dataclass(frozen=True)
class ForeignKey:
    child: str
    child_column: str
    parent: str
    parent_column: str

    def __str__(self) -> str:
        return f"{self.child}.{self.child_column}={self.parent}.{self.parent_column}"


@dataclass(frozen=True)
class Published:
    """A published column: its type, and whether its keywords are whole values or tokens."""

    table: str
    column: str
    kind: str
    unit: str = "value"

    @property
    def name(self) -> str:
        return f"{self.table}.{self.column}"


@dataclass
class Publication:
    name: str
    spark: SparkSession
    path: str
    columns: list[Published]
    keys: list[ForeignKey] = field(default_factory=list)
    derived: dict[str, dict[str, Callable[[], Column]]] = field(default_factory=dict)
    frames: dict[str, DataFrame] = field(default_factory=dict)
    stop_words: tuple[str, ...] = ()

    def frame(self, table: str) -> DataFrame:
        if table in self.frames:
            return self.frames[table]
        df = self.spark.read.parquet(f"{self.path}/{table}.parquet")
        return df.withColumns({c: make() for c, make in self.derived.get(table, {}).items()})

    @property
    def tables(self) -> list[str]:
        return sorted({c.table for c in self.columns})

    def of(self, table: str) -> list[Published]:
        return [c for c in self.columns if c.table == table]

    def id_of(self, name: str) -> int:
        return next(i for i, c in enumerate(self.columns) if c.name == name)

    def column_name(self, col_id: Column) -> Column:
        """The name of a column number."""
        return F.element_at(F.array(*[F.lit(c.name) for c in self.columns]), col_id + 1)

    def without(self, name: str) -> Publication:
        return replace(self, columns=[c for c in self.columns if c.name != name])

    def keywords(self, c: Published, case: str = "fold") -> Column:
        """Array of the keywords in one cell."""
        if c.unit == "token":
            return tokens(F.col(c.column), self.stop_words, case)
        text = canonical(F.col(c.column), c.kind, case)
        return F.when(text.isNotNull(), F.array(text))

    def long_form(self, extra: Callable[[str], list[Column]] | None = None, tables: list[str] | None = None, case: str = "fold") -> DataFrame:
        """(col_id, kw, extra...): a row for each keyword of each cell. Each column is a scan of its own that reads nothing else,
        so whole values cost no exploded array; the scans of a table together read it once."""
        out = None
        for table in tables or self.tables:
            for c in self.of(table):
                more, kws = extra(table) if extra else [], self.keywords(c, case)
                if c.unit == "token":
                    rows = self.frame(table).select(*more, F.lit(self.id_of(c.name)).alias("col_id"), F.explode(kws).alias("kw"))
                else:
                    rows = self.frame(table).select(*more, F.lit(self.id_of(c.name)).alias("col_id"), canonical(F.col(f"`{c.column}`"), c.kind, case).alias("kw")).where("kw is not null")
                out = rows if out is None else out.unionByName(rows)
        return out

    def with_row_ids(self, table: str) -> DataFrame:
        """The table with _rid: stable as long as its files are; see fingerprint(). Files are told apart by their whole path."""
        df = self.frame(table)
        if "_rid" in df.columns:
            return df
        spelled = lambda f: {local(f), local(unquote(f))}  # noqa: E731  names with odd characters come encoded or not
        files = [(i, name) for i, f in enumerate(sorted(df.inputFiles())) for name in sorted(spelled(f))]
        path = F.regexp_replace(F.col("_metadata.file_path"), SCHEME, "/")
        if len(files) > FILES_IN_PLAN:
            names = df.columns
            known = self.spark.createDataFrame(files, "_number long, _file string")
            rows = df.select("*", path.alias("_file"), F.col("_metadata.row_index").alias("_row")).join(known, "_file")
            return rows.select(*[f"`{c}`" for c in names], (F.col("_number") * ROWS_PER_FILE + F.col("_row") + 1).alias("_rid"))
        number = F.create_map(*[x for i, f in files for x in (F.lit(f), F.lit(i).cast("long"))])
        return df.withColumn("_rid", number[path] * ROWS_PER_FILE + F.col("_metadata.row_index") + 1)

    def fingerprint(self, table: str) -> str:
        """Names of a table's files; cells stored under another fingerprint are stale."""
        return ",".join(sorted(self.frame(table).inputFiles()))

    def check_keys(self) -> DataFrame:
        """Orphans of each foreign key; a key that is no containment can't be folded on."""
        out = None
        for k in self.keys:
            child = self.frame(k.child).select(F.col(k.child_column).alias("v")).where("v is not null").distinct()
            parent = self.frame(k.parent).select(F.col(k.parent_column).alias("v")).distinct()
            row = child.join(parent, "v", "left_anti").agg(F.count("*").alias("orphans")).select(F.lit(str(k)).alias("fk"), "orphans")
            out = row if out is None else out.unionByName(row)
        return out


STAR_KEYS = [ForeignKey(*x) for x in (("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"), ("lineitem", "l_suppkey", "supplier", "s_suppkey"), ("orders", "o_custkey", "customer", "c_custkey"), ("customer", "c_nationkey", "nation", "n_nationkey"), ("supplier", "s_nationkey", "nation", "n_nationkey"), ("nation", "n_regionkey", "region", "r_regionkey"))]
STAR_TABLES = ("customer", "lineitem", "nation", "orders", "part", "region", "supplier")
TITLE = {"pages": {"title": lambda: title_of(F.col("html"))}}


def publish(spark: SparkSession, path: str, name: str, tables: dict[str, list[str] | None], keys: list[ForeignKey] = (), unit: str = "value", kinds: Callable[[str], bool] = lambda kind: kind not in ("double", "float", "binary"), derived=None, stop_words: tuple[str, ...] = ()) -> Publication:
    """A publication of the tables (None: all columns whose type is wanted); types come from the Parquet footers.

    unit: "value", "token", or {column: unit}."""
    pub = Publication(name, spark, path, [], [k for k in keys if k.child in tables and k.parent in tables], derived or {}, stop_words=stop_words)
    for table, wanted in sorted(tables.items()):
        types = {f.name: f.dataType.simpleString() for f in pub.frame(table).schema}
        for column in sorted(wanted or [c for c, kind in types.items() if kinds(kind)]):
            own = unit if isinstance(unit, str) else unit.get(column, "value")
            pub.columns.append(Published(table, column, types[column], own if types[column] == "string" else "value"))
    return pub


def star(spark: SparkSession, path: str, which: str = "star") -> Publication:
    """star: 29 columns that are no doubles; star_str: 12 string columns; star_all: all 37."""
    kinds = {"star": lambda k: k != "double", "star_str": lambda k: k == "string", "star_all": lambda k: True}[which]
    return publish(spark, path, which, dict.fromkeys(STAR_TABLES), STAR_KEYS, kinds=kinds)


def people(spark: SparkSession, path: str) -> Publication:
    return publish(spark, path, "people", dict.fromkeys(("customer", "nation", "region", "supplier")), STAR_KEYS)


def articles(spark: SparkSession, path: str) -> Publication:
    return publish(spark, path, "articles", {"documents": ["text", "lang", "source"], "benchmark": ["text"], "pages": ["url", "title", "html"]}, unit="token", derived=TITLE)


def forum(spark: SparkSession, path: str) -> Publication:
    return publish(spark, path, "forum", {"conversations": ["text", "role"], "pages": ["url", "title", "html"]}, unit="token", derived=TITLE)


def activity(spark: SparkSession, path: str) -> Publication:
    derived = {"events": {"props_k": lambda: F.get_json_object("props", "$.k")}}
    return publish(spark, path, "activity", {"events": ["event_type", "user_id", "props_k"], "customer": ["c_custkey", "c_name"]}, [ForeignKey("events", "user_id", "customer", "c_custkey")], derived=derived)


def proposed_keys(pub: Publication, child: str, parent: str, parent_column: str) -> list[ForeignKey]:
    """Columns of child, of the parent column's type, all of whose values occur in it."""
    types = {f.name: f.dataType for f in pub.frame(parent).schema}
    values = pub.frame(parent).select(F.col(parent_column).alias("v")).distinct()
    out = []
    for f in pub.frame(child).schema:
        if f.dataType == types[parent_column] and not pub.frame(child).select(F.col(f.name).alias("v")).where("v is not null").join(values, "v", "left_anti").limit(1).count():
            out.append(ForeignKey(child, f.name, parent, parent_column))
    return out
