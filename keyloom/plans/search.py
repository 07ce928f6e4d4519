"""Search: words in, joined rows out."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.normalize import canonical, hashed, stem, tokens
from ..operators import locate
from ..operators.compress import expand_groups
from ..sources.catalog import Published, Publication
from .assemble import Places, Restrict, Word, forms, holds_any, spells_integer, tree_frame
from .graph import Counters, JoinTree, SchemaGraph, colours, enumerate_trees

#: With more prefixes than this, a join with the prefixes beats one test for each.
PREFIX_CAP = 32


def parse(words: str | list[str]) -> list[str]:
    """Keywords in lower case, each once; a quoted phrase is one keyword."""
    if not isinstance(words, str):
        parts = words
    else:
        parts = [p if i % 2 else w for i, p in enumerate(words.split('"')) for w in ([p] if i % 2 else p.split())]
    return list(dict.fromkeys(p if isinstance(p, Word) else p.strip().lower() for p in parts if p.strip()))


def find_columns(pub: Publication, keywords: list[str], index: DataFrame | None = None, group_map: DataFrame | None = None, how: str = "xx64", bits: int | None = None, expand=None, ranges: DataFrame | None = None, entries=None) -> Places:
    """Where each keyword may occur: at most one row for each keyword and column reaches the driver.

    The hashes are pushed to the index's scan. A collision only adds a place, which the rows then don't confirm. ranges
    (see key_ranges()) adds the integer columns whose interval holds a numeric keyword; entries makes (h, col_id) of stored rows."""
    if not keywords:
        return {}
    index = locate.column_index(pub, how, bits=bits) if index is None else index
    owners: dict[str, list[str]] = {}
    for kw in keywords:
        for w in forms(kw):
            owners.setdefault(str(w), []).append(kw)
    h_of: dict[int, list[str]] = {}
    for w, h in hashes(pub.spark, list(owners), how, bits).items():
        h_of.setdefault(h, []).extend(owners[w])
    rows = index.where(F.col("h").isin(list(h_of)))
    rows = entries(rows) if entries is not None else rows.select("h", "col_id")
    if group_map is not None:
        rows = expand_groups(rows, group_map)
    if expand is not None:
        rows = expand(rows)
    found: dict[str, set[int]] = {k: set() for k in keywords}
    for r in rows.distinct().collect():
        for kw in h_of[r["h"]]:
            found[kw].add(r["col_id"])
    if ranges is not None:
        for r in ranges.collect():  # a row a column
            for kw in keywords:
                if r["low"] is not None and any(spells_integer(w) and r["low"] <= int(w) <= r["high"] for w in forms(kw)):
                    found[kw].add(r["col_id"])
    return {kw: [pub.columns[i] for i in sorted(ids)] for kw, ids in found.items()}


def matched_tables(places: Places) -> dict[str, set[str]]:
    return {kw: {c.table for c in cs} for kw, cs in places.items()}


def join_trees(pub: Publication, places: Places, cover: str = "nodes", minimal: bool = False, max_joins: int | None = None, max_trees: int | None = None, counters: Counters | None = None) -> Iterator[JoinTree]:
    keywords = list(places)
    found = enumerate_trees(SchemaGraph.of(pub), colours(matched_tables(places), keywords), len(keywords), cover, minimal, max_joins, counters=counters)
    for n, tree in enumerate(found):
        if max_trees is not None and n >= max_trees:
            return
        yield tree


def hashes(spark, words: list[str], how: str = "xx64", bits: int | None = None) -> dict[str, int]:
    """Hashes of a query's own words."""
    rows = spark.range(1).select(F.explode(F.array(*map(F.lit, words))).alias("w")).select("w", hashed(F.col("w"), how, bits).alias("h"))
    return {r["w"]: r["h"] for r in rows.collect()}


class Plain(Restrict):
    """Conditions on the columns alone."""

    def __init__(self, pub: Publication, match: str = "token"):
        self.pub, self.match = pub, match

    def start(self, table: str) -> DataFrame:
        return self.pub.frame(table)

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        return df.where(holds_any(self.pub, columns, kw, self.match))


class Cells(Restrict):
    """Restricts a table to rows named by cell postings; the value is checked again, as hashes may collide.

    copies: stored tables sorted by row id. Of those only the row groups between the least and the greatest bucket of a
    keyword's postings are read."""

    def __init__(self, pub: Publication, bitmaps: DataFrame, how: str = "xx64", match: str = "token", copies: dict[str, DataFrame] | None = None):
        self.pub, self.bitmaps, self.how, self.match, self.copies = pub, bitmaps, how, match, copies or {}

    def start(self, table: str) -> DataFrame:
        return self.copies[table] if table in self.copies else self.pub.with_row_ids(table)

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        ids = [self.pub.id_of(c.name) for c in columns]
        own = self.bitmaps.where(F.col("h").isin(list(hashes(self.pub.spark, [str(w) for w in forms(kw)], self.how).values())) & F.col("col_id").isin(ids))
        if table in self.copies:
            low, high = own.agg(F.min("bucket"), F.max("bucket")).first()
            df = df.where(F.col("_rid").between((low - 1) * locate.BUCKET + 1, high * locate.BUCKET)) if low is not None else df.where(F.lit(False))
        own = own.groupBy(F.col("bucket").alias("_own")).agg(F.expr("bitmap_or_agg(bitmap)").alias("_bitmap"))
        rows = df.withColumn("_bucket", F.call_function("bitmap_bucket_number", F.col("_rid"))).join(own, F.col("_bucket") == F.col("_own"))
        rows = rows.where(locate.holds_bit(F.col("_bitmap"), F.col("_rid"))).drop("_bucket", "_own", "_bitmap")
        return rows.where(holds_any(self.pub, columns, kw, self.match))


class Hybrid(Restrict):
    """Columns with an access path by their conditions, the others by cell; rows of either count."""

    def __init__(self, cells: Cells, with_path: set[str]):
        self.cells, self.with_path = cells, with_path

    def start(self, table: str) -> DataFrame:
        return self.cells.start(table)

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        if any(c.name in self.with_path for c in columns):
            return df.where(holds_any(self.cells.pub, columns, kw, self.cells.match))
        return self.cells(df, table, kw, columns)


class Prefixes(Restrict):
    """Restricts a table by the prefixes at which a keyword's cells begin: one seek a prefix on an ordered column.

    ordered: by column name, the stored (value, rid) in order of value. A column with one is searched there, and its rows
    are fetched by id; the conditions on the value are ranges that reach the scan. Beyond `cap` prefixes they are joined."""

    def __init__(self, pub: Publication, index: DataFrame, p: int, how: str = "xx64", cap: int = PREFIX_CAP, ordered: dict[str, DataFrame] | None = None):
        self.pub, self.index, self.p, self.how, self.cap, self.ordered = pub, index, p, how, cap, ordered or {}

    def start(self, table: str) -> DataFrame:
        return self.pub.with_row_ids(table) if any(c.name in self.ordered for c in self.pub.of(table)) else self.pub.frame(table)

    def own(self, kw: str, c: Published) -> DataFrame:
        h = list(hashes(self.pub.spark, [str(w) for w in forms(kw)], self.how).values())
        return self.index.where(F.col("h").isin(h) & (F.col("col_id") == self.pub.id_of(c.name))).select("prefix").distinct()

    def _near(self, df: DataFrame, value: Column, own: DataFrame) -> DataFrame:
        """Rows of df whose value begins with one of the prefixes; values shorter than p are prefixes themselves."""
        some = [r[0] for r in own.limit(self.cap + 1).collect()]
        if len(some) > self.cap:
            return df.withColumn("_head", F.substring(value, 1, self.p)).join(own.withColumnRenamed("prefix", "_prefix"), F.col("_head") == F.col("_prefix"), "left_semi").drop("_head")
        return df.where(reduce(lambda a, b: a | b, [F.startswith(value, F.lit(s)) for s in some], F.lit(False)))

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        text = lambda c: F.lower(F.col(f"`{c.column}`")) if c.unit == "token" else canonical(F.col(f"`{c.column}`"), c.kind)
        if len(columns) == 1 and columns[0].name not in self.ordered:
            return self._near(df, text(columns[0]), self.own(kw, columns[0])).where(holds_any(self.pub, columns, kw))
        if "_rid" not in df.columns:  # several columns, none of them in order: one scan tests them all
            return df.where(holds_any(self.pub, columns, kw))
        found = []
        for c in columns:
            rows, value, rid = (self.ordered[c.name], F.col("value"), "rid") if c.name in self.ordered else (df.where(holds_any(self.pub, [c], kw)), text(c), "_rid")
            found.append(self._near(rows, value, self.own(kw, c)).select(F.col(rid).alias("_found")))
        return df.join(reduce(DataFrame.unionByName, found), F.col("_rid") == F.col("_found"), "left_semi").where(holds_any(self.pub, columns, kw))


class Seeks(Restrict):
    """Whole values by the stored (value, rid) of their column in order of value: equality reaches that scan, and the rows
    are fetched by id. Columns without one are tested in place."""

    def __init__(self, pub: Publication, ordered: dict[str, DataFrame], copies: dict[str, DataFrame] | None = None):
        self.pub, self.ordered, self.copies = pub, ordered, copies or {}

    def start(self, table: str) -> DataFrame:
        return self.copies[table] if table in self.copies else self.pub.with_row_ids(table)

    def seek(self, c: Published, kw: str) -> DataFrame:
        return self.ordered[c.name].where(F.col("value").isin([str(w) for w in forms(kw)])).select(F.col("rid").alias("_found"))

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        if not all(c.name in self.ordered and c.unit == "value" for c in columns):
            return df.where(holds_any(self.pub, columns, kw))
        found = reduce(DataFrame.unionByName, [self.seek(c, kw) for c in columns])
        if table in self.copies:
            low, high = found.agg(F.min("_found"), F.max("_found")).first()
            df = df.where(F.col("_rid").between(low, high)) if low is not None else df.where(F.lit(False))
        return df.join(found, F.col("_rid") == F.col("_found"), "left_semi")


class ByColumn(Restrict):
    """Each column by its own way; the ways of one keyword's columns in a table are united by row id."""

    def __init__(self, pub: Publication, ways: dict[str, Restrict], otherwise: Restrict, copies: dict[str, DataFrame] | None = None):
        self.pub, self.ways, self.otherwise, self.copies = pub, ways, otherwise, copies or {}

    def start(self, table: str) -> DataFrame:
        return self.copies[table] if table in self.copies else self.pub.frame(table)

    def __call__(self, df: DataFrame, table: str, kw: str, columns: list[Published]) -> DataFrame:
        groups: dict[int, list[Published]] = {}
        for c in columns:
            groups.setdefault(id(self.ways.get(c.name, self.otherwise)), []).append(c)
        parts = [(self.ways.get(cs[0].name, self.otherwise), cs) for cs in groups.values()]
        if len(parts) == 1:
            return parts[0][0](df, table, kw, parts[0][1])
        found = reduce(DataFrame.unionByName, [how(df, table, kw, cs).select(F.col("_rid").alias("_found")) for how, cs in parts])
        return df.join(found, F.col("_rid") == F.col("_found"), "left_semi")


def restriction(pub: Publication, by: str, p: int = 8, with_path: set[str] = frozenset(), match: str = "token") -> Restrict | None:
    """How rows are narrowed down: None for plain conditions on columns. Indexes are built for this search alone; a Store
    has them ready."""
    if by == "column":
        return None
    if by in ("cell", "fulltext"):
        return Cells(pub, locate.cell_bitmaps(locate.cell_pairs(pub)), match=match)
    if by == "hybrid":
        return Hybrid(Cells(pub, locate.hybrid_index(pub, with_path)[1], match=match), set(with_path))
    if by == "prefix":
        return Prefixes(pub, locate.prefix_index(pub, p), p)
    raise ValueError(f"no such way: {by}")


def row_text(df: DataFrame, keys: dict[str, list[str]] | None = None):
    """One text for a joined row: its tables' key columns, or all columns as JSON."""
    if keys is None:
        return F.to_json(F.struct(*sorted(df.columns)))
    tables = sorted({c.split("__")[0] for c in df.columns})
    return F.concat_ws(" ", *[F.concat(F.lit(t + "="), F.concat_ws(":", *[F.col(f"{t}__{c}").cast("string") for c in keys[t]])) for t in tables])


RESULT = "db string, tree string, n_joins int, row string"


def find_rows(pubs: Publication | list[Publication], words: str | list[str], by: str = "column", match: str = "token", cover: str = "nodes", minimal: bool = False, max_joins: int | None = None, max_trees: int | None = None, limit: int | None = None, keys: dict[str, list[str]] | None = None, p: int = 8, with_path: set[str] = frozenset(), index: DataFrame | None = None, without: list[str] = (), count_only: bool = False, places: Places | None = None, restrict: Restrict | None = None) -> DataFrame:
    """(db, tree, n_joins, row) for every join tree of every database whose rows hold all words; fewest joins first when limited.

    A word that occurs nowhere gives no rows. Ties are broken by tree and row. Rows that hold a word of `without` in any
    published column of their tables are left out; places spares the look-up, restrict (a Store's) the building of indexes.
    count_only gives (db, tree, n_joins, n) instead of the rows. A word may be a Word, any of whose forms counts."""
    keywords = parse(words)
    out = None
    for pub in [pubs] if isinstance(pubs, Publication) else pubs:
        if match == "substring":
            found = substring_places(pub, keywords)
        else:
            found = find_columns(pub, keywords, index) if places is None else places
        if not keywords or not all(found.values()):
            continue
        how = restrict or restriction(pub, by, p, with_path, match)
        for tree in join_trees(pub, found, cover, minimal, max_joins, max_trees):
            rows = tree_frame(pub, tree, found, match, how)
            for word in without:
                for t in sorted(tree.nodes):
                    rows = rows.where(~F.coalesce(holds_any(pub, pub.of(t), word, match, f"{t}__"), F.lit(False)))
            if count_only:
                rows = rows.agg(F.count("*").alias("n")).select(F.lit(pub.name).alias("db"), F.lit(tree.signature).alias("tree"), F.lit(tree.joins).alias("n_joins"), "n")
                out = rows if out is None else out.unionByName(rows)
                continue
            rows = rows.select(F.lit(pub.name).alias("db"), F.lit(tree.signature).alias("tree"), F.lit(tree.joins).alias("n_joins"), row_text(rows, keys).alias("row"))
            out = rows if out is None else out.unionByName(rows)
    if out is None:
        spark = (pubs if isinstance(pubs, Publication) else pubs[0]).spark
        return spark.createDataFrame([], RESULT.replace("row string", "n long") if count_only else RESULT)
    return by_joins(out, limit) if limit is not None else out


def first_rows(pub: Publication, words: str | list[str], limit: int, keys: dict[str, list[str]] | None = None, restrict: Restrict | None = None, places: Places | None = None, **options) -> DataFrame:
    """The first rows by number of joins, as find_rows(limit=) gives them, without running what is not needed: trees run size by
    size, smallest first, and once there are enough rows no larger tree is planned. Tables that several trees of one size
    read are kept while they run."""
    from itertools import groupby

    keywords = parse(words)
    places = find_columns(pub, keywords) if places is None else places
    out, left = [], limit
    if keywords and all(places.values()):
        for _, trees in groupby(join_trees(pub, places, **options), key=lambda t: t.joins):
            trees = list(trees)
            shared = pub if restrict else shared_inputs(pub, trees, places)
            rows = None
            for tree in trees:
                own = tree_frame(shared, tree, places, restrict=restrict)
                own = own.select(F.lit(pub.name).alias("db"), F.lit(tree.signature).alias("tree"), F.lit(tree.joins).alias("n_joins"), row_text(own, keys).alias("row"))
                rows = own if rows is None else rows.unionByName(own)
            got = by_joins(rows, left).collect()  # at most limit rows
            for t, df in shared.frames.items():
                if t not in pub.frames:
                    df.unpersist()
            out += got
            left -= len(got)
            if left <= 0:
                break
    return pub.spark.createDataFrame([tuple(r) for r in out], RESULT)


def by_joins(rows: DataFrame, limit: int) -> DataFrame:
    """The first rows by number of joins."""
    return rows.orderBy("n_joins", "tree", "row").limit(limit)


def stream_rows(pub: Publication, words: str | list[str], limit: int, **options) -> Iterator[tuple[JoinTree, DataFrame, int]]:
    """(tree, its first rows, their number), smallest trees first; larger trees never run once there are enough rows."""
    places = find_columns(pub, parse(words))
    if not places or not all(places.values()):
        return
    left = limit
    for tree in join_trees(pub, places, **options):
        rows = tree_frame(pub, tree, places).limit(left).persist()
        n = rows.count()
        if n:
            yield tree, rows, n
        rows.unpersist()
        left -= n
        if left <= 0:
            return


def shared_inputs(pub: Publication, trees: list[JoinTree], places: Places) -> Publication:
    """The publication with tables that several statements read kept in memory and on disk; unpersist its frames after use."""
    often = {t for tree in trees for t in tree.nodes if sum(t in x.nodes for x in trees) > 1}
    return Publication(pub.name, pub.spark, pub.path, pub.columns, pub.keys, pub.derived, pub.frames | {t: pub.frame(t).persist() for t in often}, pub.stop_words)


def substring_places(pub: Publication, keywords: list[str]) -> Places:
    """Substring matches have no index: every string column is a place."""
    return {kw: [c for c in pub.columns if c.kind == "string"] for kw in keywords}


def find_databases(pubs: list[Publication], keywords: list[str]) -> DataFrame:
    """(db, n): databases that hold all keywords."""
    wanted = F.array(*[hashed(F.lit(k)) for k in keywords])
    rows = locate.database_index(pubs).where(F.array_contains(wanted, F.col("h")))
    return rows.groupBy("db").agg(F.count_distinct("h").alias("n")).where(F.col("n") == len(keywords))


# ---- wider matches


def variants(pub: Publication, words: list[str]) -> DataFrame:
    """(stem, kw): published tokens with the same stem as one of the words."""
    stems = F.array(*[stem(F.lit(w)) for w in words])
    return pub.long_form().select("kw").distinct().withColumn("stem", stem(F.col("kw"))).where(F.array_contains(stems, F.col("stem"))).select("stem", "kw")


def fuzzy(pub: Publication, word: str, distance: int = 1, vocabulary: DataFrame | None = None) -> DataFrame:
    """(kw, d): published tokens within an edit distance; only those of nearly the word's length are compared."""
    near = (pub.long_form().select("kw").distinct() if vocabulary is None else vocabulary).where(F.length("kw").between(len(word) - distance, len(word) + distance))
    return near.withColumn("d", F.levenshtein("kw", F.lit(word), distance)).where(F.col("d").between(0, distance))


def widened(pub: Publication, words: str | list[str], stems: bool = False, distance: int = 0, synonyms: DataFrame | None = None, vocabulary: DataFrame | None = None) -> list[Word]:
    """The words of a search, each with the published words that may stand for it: those of its stem, those within an edit
    distance, its synonyms (word, other). Pass them to find_rows() of any granularity.

    vocabulary: (kw) that is at hand; else the published words are gathered. Only a query's own variants reach the driver."""
    keywords = parse(words)
    more: dict[str, list[str]] = {w: [] for w in keywords}
    known = vocabulary if vocabulary is not None else pub.long_form().select("kw").distinct()
    if stems:
        for w in keywords:
            more[w] += [r[0] for r in known.where(stem(F.col("kw")) == stem(F.lit(str(w)))).orderBy("kw").collect()]
    if distance:
        for w in keywords:
            more[w] += [r[0] for r in fuzzy(pub, w, distance, known).orderBy("kw").select("kw").collect()]
    if synonyms is not None:
        for r in synonyms.where(F.col("word").isin([str(w) for w in keywords])).orderBy("word", "other").collect():
            more[r["word"]].append(r["other"])
    return [Word(w, more[w]) for w in keywords]


def synonym_rows(pub: Publication, table: str, words: list[str], synonyms: DataFrame) -> DataFrame:
    """Rows of one table that hold, for every word, the word or a synonym; synonyms: (word, other)."""
    df = pub.frame(table)
    for w in widened(pub, words, synonyms=synonyms, vocabulary=synonyms.select(F.col("word").alias("kw"))):
        df = df.where(holds_any(pub, pub.of(table), w))
    return df


def boolean_rows(pub: Publication, table: str, expression) -> DataFrame:
    """Rows of one table for a nested ("and" | "or" | "not", ...) expression of words."""

    def test(x):
        if isinstance(x, str):
            return F.coalesce(holds_any(pub, pub.of(table), x), F.lit(False))
        op, *rest = x
        parts = [test(r) for r in rest]
        if op == "not":
            return ~parts[0]
        out = parts[0]
        for q in parts[1:]:
            out = out & q if op == "and" else out | q
        return out

    return pub.frame(table).where(test(expression))


def terms(expression) -> list[tuple[list[str], list[str]]]:
    """Disjunctive normal form of a nested expression: (words that must, words that must not occur) of each term."""
    if isinstance(expression, str):
        return [([expression], [])]
    op, *rest = expression
    if op == "not":
        inner = rest[0]
        if isinstance(inner, str):
            return [([], [inner])]
        if inner[0] == "not":
            return terms(inner[1])
        return terms(("or" if inner[0] == "and" else "and", *[("not", x) for x in inner[1:]]))
    if op == "or":
        return [t for x in rest for t in terms(x)]
    out: list[tuple[list[str], list[str]]] = [([], [])]
    for x in rest:
        out = [(a + c, b + d) for a, b in out for c, d in terms(x)]
    return out


def find_boolean(pub: Publication, expression, keys: dict[str, list[str]] | None = None, index: DataFrame | None = None, restrict: Restrict | None = None, **options) -> DataFrame:
    """find_rows() for a nested ("and" | "or" | "not", ...) expression: one search a term of its disjunctive normal form (which can
    be exponentially longer). A joined row comes once, from the first term that it fulfils; repeated base rows stay
    repeated. Every term needs a word that must occur. options: those of join_trees()."""
    out, earlier = None, []
    for must, must_not in terms(expression):
        must, must_not = parse(must), parse(must_not)
        if not must:
            raise ValueError("a term of negations only would return everything else")
        places = find_columns(pub, must, index)
        trees = list(join_trees(pub, places, **options)) if all(places.values()) else []
        for tree in trees:
            anywhere = lambda w, tree=tree: F.coalesce(reduce(lambda a, b: a | b, [holds_any(pub, pub.of(t), w, prefix=f"{t}__") for t in sorted(tree.nodes) if pub.of(t)]), F.lit(False))
            rows = tree_frame(pub, tree, places, restrict=restrict)
            for w in must_not:
                rows = rows.where(~anywhere(w))
            for old_must, old_not, signatures in earlier:
                if tree.signature in signatures:
                    rows = rows.where(~reduce(lambda a, b: a & b, [*(anywhere(w) for w in old_must), *(~anywhere(w) for w in old_not)]))
            rows = rows.select(F.lit(pub.name).alias("db"), F.lit(tree.signature).alias("tree"), F.lit(tree.joins).alias("n_joins"), row_text(rows, keys).alias("row"))
            out = rows if out is None else out.unionByName(rows)
        earlier.append((must, must_not, {t.signature for t in trees}))
    return out if out is not None else pub.spark.createDataFrame([], RESULT)


def stem_prefix_rows(pub: Publication, table: str, column: str, word: str, check: bool = True) -> DataFrame:
    """Rows with a token that begins with the word's stem; check keeps only tokens of that very stem."""
    own = stem(F.lit(word))
    words = tokens(F.col(column))
    near = F.exists(words, lambda w: F.startswith(w, own))
    return pub.frame(table).where(near & F.exists(words, lambda w: stem(w) == own) if check else near)


