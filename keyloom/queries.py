"""Registered queries of the row finder, with their SQL oracles."""

from __future__ import annotations

from dataclasses import replace
from functools import cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import workload
from .baselines import facets, scan_all
from .functions.normalize import hashed
from .operators import compress, locate, maintain
from .plans.assemble import tree_frame
from .plans.search import boolean_rows, find_boolean, find_columns, find_databases, find_rows, first_rows, fuzzy, join_trees, matched_tables, row_text, synonym_rows, variants, widened
from .sources import catalog
from .sources.storage import scratch, settled

QUERIES: dict = {}
ORACLES: dict = {}

ROW_KEYS = {"region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"], "orders": ["o_orderkey"], "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]}

# ---- SQL building blocks

STAR_COLUMNS = {
    "customer": {"c_custkey": "i", "c_mktsegment": "s", "c_name": "s", "c_nationkey": "i", "c_acctbal": "d"},
    "lineitem": {"l_linenumber": "i", "l_linestatus": "s", "l_orderkey": "i", "l_partkey": "i", "l_returnflag": "s", "l_shipdate": "t", "l_suppkey": "i", "l_quantity": "d", "l_extendedprice": "d", "l_discount": "d", "l_tax": "d"},
    "nation": {"n_name": "s", "n_nationkey": "i", "n_regionkey": "i"},
    "orders": {"o_custkey": "i", "o_orderdate": "t", "o_orderkey": "i", "o_orderpriority": "s", "o_orderstatus": "s", "o_totalprice": "d"},
    "part": {"p_brand": "s", "p_name": "s", "p_partkey": "i", "p_size": "i", "p_type": "s", "p_retailprice": "d"},
    "region": {"r_name": "s", "r_regionkey": "i"},
    "supplier": {"s_name": "s", "s_nationkey": "i", "s_suppkey": "i", "s_acctbal": "d"},
}


def canon_sql(column: str, kind: str) -> str:
    return {"s": f"lower(trim({column}))", "i": f"cast({column} as varchar)", "t": f"strftime({column}, '%Y-%m-%d')", "d": f"cast(cast({column} as decimal(18,2)) as varchar)"}[kind]


def cells_sql(kinds: str = "sit", tables=tuple(STAR_COLUMNS), extra: str = "", source: dict[str, str] | None = None) -> str:
    """A row (kw, col) for each published cell of the star."""
    return " union all ".join(f"select {canon_sql(c, k)} as kw, '{t}.{c}' as col{extra} from {(source or {}).get(t, t)} where {c} is not null" for t in tables for c, k in STAR_COLUMNS[t].items() if k in kinds)


def words_sql(text: str, column: str, table: str, extra: str = "") -> str:
    return f"select kw, '{column}' as col{extra} from (select unnest(list_distinct(string_split_regex(lower({text}), '[^\\p{{L}}\\p{{N}}]+'))) as kw, * from {table}) where kw <> ''"


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def named(pub, df: DataFrame, key: str = "kw") -> DataFrame:
    return df.select(key, pub.column_name(F.col("col_id")).alias("col"))


def indexed(pub) -> tuple[DataFrame, DataFrame]:
    """(column index (h, col_id), its words (h, kw)): computed once and written aside, as folds use them several times."""
    plain = settled(locate.column_index(pub, None).withColumn("h", hashed(F.col("kw"))))
    return plain.select("h", "col_id"), plain.select("h", "kw").distinct()


def spelled(pub, index: DataFrame, words: DataFrame | None = None) -> DataFrame:
    """(kw, col) of a hashed index: the hashes are looked up in the publication's own words."""
    words = pub.long_form().select("kw").distinct().withColumn("h", hashed(F.col("kw"))) if words is None else words
    return named(pub, index.join(words, "h"))


# ---- publishing


@query("column_index_plain", f"select distinct kw, col from ({cells_sql()})")
def column_index_plain(spark, sf):
    pub = catalog.star(spark, sf)
    return named(pub, locate.column_index(pub, None))


@query("column_index_md5", f"select distinct ('0x' || substr(md5(kw), 1, 15))::bigint as h, col from ({cells_sql()})")
def column_index_md5(spark, sf):
    pub = catalog.star(spark, sf)
    return named(pub, locate.column_index(pub, "md5"), "h")


@query("column_index_star", f"select col, count(distinct kw) as n_keywords, count(*) as n_cells from ({cells_sql()}) group by col")
def column_index_star(spark, sf):
    pub = catalog.star(spark, sf)
    return locate.column_index(pub, counts=True).groupBy("col_id").agg(F.count("*").alias("n_keywords"), F.sum("n_occ").alias("n_cells")).select(pub.column_name(F.col("col_id")).alias("col"), "n_keywords", "n_cells")


@query("column_index_all", f"select col, count(distinct kw) as n_keywords from ({cells_sql('sitd')}) group by col")
def column_index_all(spark, sf):
    pub = catalog.star(spark, sf, "star_all")
    return locate.column_index(pub).groupBy("col_id").agg(F.count("*").alias("n_keywords")).select(pub.column_name(F.col("col_id")).alias("col"), "n_keywords")


@query("cell_counts", f"select kw, col, count(*) as n from ({cells_sql('s')}) group by kw, col")
def cell_counts(spark, sf):
    pub = catalog.star(spark, sf, "star_str")
    words = pub.long_form().select("kw").distinct().withColumn("h", hashed(F.col("kw")))
    return locate.cell_pairs(pub).groupBy("h", "col_id").agg(F.count("*").alias("n")).join(words, "h").select("kw", pub.column_name(F.col("col_id")).alias("col"), "n")


@query("cell_bitmap_counts", f"select kw, col, count(*) as n from ({cells_sql('s')}) group by kw, col")
def cell_bitmap_counts(spark, sf):
    pub = catalog.star(spark, sf, "star_str")
    words = pub.long_form().select("kw").distinct().withColumn("h", hashed(F.col("kw")))
    counts = locate.cell_bitmaps(locate.cell_pairs(pub)).groupBy("h", "col_id").agg(F.sum(F.expr("bitmap_count(bitmap)")).alias("n"))
    return counts.join(words, "h").select("kw", pub.column_name(F.col("col_id")).alias("col"), "n")


@query("cell_delta_counts", f"select kw, col, count(*) as n from ({cells_sql('s', ('orders',))}) group by kw, col")
def cell_delta_counts(spark, sf):
    pub = catalog.publish(spark, sf, "orders", {"orders": ["o_orderpriority", "o_orderstatus"]})
    words = pub.long_form().select("kw").distinct().withColumn("h", hashed(F.col("kw")))
    return locate.cell_deltas(locate.cell_pairs(pub)).join(words, "h").select("kw", pub.column_name(F.col("col_id")).alias("col"), F.size("gaps").cast("long").alias("n"))


def _orders_cells(spark, sf):
    """The operator's cells of orders, with words and order keys in place of hashes and row ids."""
    pub = catalog.star(spark, sf, "star_str")
    keys = pub.with_row_ids("orders").select(F.col("_rid").alias("rid"), "o_orderkey")
    words = pub.long_form(tables=["orders"]).select("kw").distinct().withColumn("h", hashed(F.col("kw")))
    return pub, keys, words


@query("cell_pairs_orders", cells_sql("s", ("orders",), ", o_orderkey"))
def cell_pairs_orders(spark, sf):
    pub, keys, words = _orders_cells(spark, sf)
    return locate.cell_pairs(pub, tables=["orders"]).join(words, "h").join(keys, "rid").select("kw", pub.column_name(F.col("col_id")).alias("col"), "o_orderkey")


@query("cell_lists_orders", f"select kw, count(*) as n, min(o_orderkey) as least, max(o_orderkey) as most, cast(sum(o_orderkey) as bigint) as total from ({cells_sql('s', ('orders',), ', o_orderkey')}) group by kw")
def cell_lists_orders(spark, sf):
    pub, keys, words = _orders_cells(spark, sf)
    lists = locate.cell_lists(locate.cell_pairs(pub, tables=["orders"])).join(words, "h")
    cells = lists.select("kw", F.explode("cells").alias("cell")).select("kw", "cell.rid").join(keys, "rid")
    return cells.groupBy("kw").agg(F.count("*").alias("n"), F.min("o_orderkey").alias("least"), F.max("o_orderkey").alias("most"), F.sum("o_orderkey").alias("total"))


@query("cells_inserted", f"select kw, col, count(*) as n from ({cells_sql('s', ('orders',))}) group by kw, col")
def cells_inserted(spark, sf):
    """Postings of most orders, merged with those of the others that come later."""
    pub = catalog.publish(spark, sf, "orders", {"orders": ["o_orderpriority", "o_orderstatus"]})
    rows = pub.with_row_ids("orders")
    old = locate.cell_bitmaps(maintain.insert_cells(pub, "orders", rows.where("o_orderkey % 7 <> 0")))
    new = locate.cell_bitmaps(maintain.insert_cells(pub, "orders", rows.where("o_orderkey % 7 = 0")))
    counts = maintain.merge_bitmaps(old, new).groupBy("h", "col_id").agg(F.sum(F.expr("bitmap_count(bitmap)")).alias("n"))
    words = pub.long_form().select("kw").distinct().withColumn("h", hashed(F.col("kw")))
    return counts.join(words, "h").select("kw", pub.column_name(F.col("col_id")).alias("col"), "n")


@query("row_index_counts", "select kw, tbl, count(*) as n_rows from (" + " union all ".join(f"select unnest(list_distinct([{', '.join(canon_sql(c, k) for c, k in cs.items() if k == 's')}])) as kw, '{t}' as tbl from {t}" for t, cs in STAR_COLUMNS.items()) + ") where kw is not null group by kw, tbl")
def row_index_counts(spark, sf):
    pub = catalog.star(spark, sf, "star_str")
    words = pub.long_form().select("kw").distinct().withColumn("h", hashed(F.col("kw")))
    tables = F.array(*map(F.lit, pub.tables))
    return locate.row_index(pub).groupBy("h", "table_id").agg(F.count("*").alias("n_rows")).join(words, "h").select("kw", F.element_at(tables, F.col("table_id") + 1).alias("tbl"), "n_rows")


PATHS = ("part.p_name", "customer.c_name")


@query("hybrid_index", f"select col, case when col in {PATHS} then 'column' else 'cell' end as kind, case when col in {PATHS} then count(distinct kw) else count(*) end as entries from ({cells_sql('s')}) group by col")
def hybrid_index(spark, sf):
    pub = catalog.star(spark, sf, "star_str")
    columns, cells = locate.hybrid_index(pub, set(PATHS))
    both = columns.groupBy("col_id").agg(F.count("*").alias("entries")).withColumn("kind", F.lit("column")).unionByName(cells.groupBy("col_id").agg(F.sum(F.expr("bitmap_count(bitmap)")).alias("entries")).withColumn("kind", F.lit("cell")))
    return both.select(pub.column_name(F.col("col_id")).alias("col"), "kind", "entries")


TITLE_SQL = "(select regexp_extract(html, '<title>([^<]*)', 1) as title, * from pages)"
NARROW = {"part": ("p_name", "part"), "pages_url": ("url", "pages"), "title": ("title", TITLE_SQL), "documents": ("text", "documents")}


def _column(spark, sf, which: str):
    column, source = NARROW[which]
    return workload.one_column(spark, sf, source if source.isalpha() else "pages", column)


def _token_query(which: str):
    column, source = NARROW[which]
    name = f"{source if source.isalpha() else 'pages'}.{column}"

    @query(f"token_index_{which}", f"select distinct kw, col from ({words_sql(column, name, source)})")
    def token_index(spark, sf):
        pub = _column(spark, sf, which)
        return named(pub, locate.column_index(pub, None))


for _which in NARROW:
    _token_query(_which)


def _prefix_sql(which: str, p: int) -> str:
    column, source = NARROW[which]
    name = f"{source if source.isalpha() else 'pages'}.{column}"
    return f"select distinct kw, col, prefix from ({words_sql(column, name, source, f', substr(lower({column}), 1, {p}) as prefix')})"


def _prefix_query(p: int):
    @query(f"prefix_index_p{p}", " union all ".join(_prefix_sql(w, p) for w in ("part", "pages_url", "title")))
    def prefix_index(spark, sf):
        out = None
        for which in ("part", "pages_url", "title"):
            pub = _column(spark, sf, which)
            rows = locate.prefix_index(pub, p, None).select("kw", pub.column_name(F.col("col_id")).alias("col"), "prefix")
            out = rows if out is None else out.unionByName(rows)
        return out


for _p in (2, 4, 8, 16):
    _prefix_query(_p)


@query("prefix_size_curve", " union all ".join(f"select col, {p} as p, count(*) as pairs from ({_prefix_sql(w, p)}) group by col" for w in ("part", "pages_url", "title") for p in range(2, 17, 2)))
def prefix_size_curve(spark, sf):
    out = None
    for which in ("part", "pages_url", "title"):
        pub = _column(spark, sf, which)
        rows = locate.prefix_index(pub, tuple(range(2, 17, 2)), None).groupBy("p").agg(F.count("*").alias("pairs")).select(F.lit(pub.columns[0].name).alias("col"), "p", "pairs")
        out = rows if out is None else out.unionByName(rows)
    return out


@query("prefix_limits", " union all ".join(f"select {p} as p, count(*) as pairs from ({_prefix_sql('part', p)})" for p in (0, 1000)))
def prefix_limits(spark, sf):
    pub = _column(spark, sf, "part")
    return locate.prefix_index(pub, 0, None).agg(F.count("*").alias("pairs")).select(F.lit(0).alias("p"), "pairs").unionByName(locate.prefix_index(pub, 1000, None).agg(F.count("*").alias("pairs")).select(F.lit(1000).alias("p"), "pairs"))


@query("adaptive_prefix", "with r as (" + " union all ".join(f"select {p} as p, * from ({_prefix_sql('title', p)})" for p in (2, 4, 8, 16)) + "), c as (select kw, p, count(*) as n from r group by all), b as (select kw, coalesce(max(p) filter (n <= 32), min(p)) as p from c group by kw) select kw, p, prefix from r join b using (kw, p)")
def adaptive_prefix(spark, sf):
    return locate.adaptive_prefix_index(_column(spark, sf, "title")).select("kw", "p", "prefix")


@query("find_databases", f"with w as (select unnest(['building', 'asia']) as kw), s as (select distinct kw from ({cells_sql('sit')})), p as (select distinct kw from ({cells_sql('sit', ('customer', 'nation', 'region', 'supplier'))})) select 'star' as db, count(*) as n from w join s using (kw) having count(*) = 2 union all select 'people', count(*) from w join p using (kw) having count(*) = 2")
def databases(spark, sf):
    return find_databases([catalog.star(spark, sf), catalog.people(spark, sf), catalog.activity(spark, sf)], ["building", "asia"])


@query("unpublish_column", f"select distinct kw, col from ({cells_sql('s')}) where col <> 'part.p_name'")
def unpublish_column(spark, sf):
    pub = catalog.star(spark, sf, "star_str")
    return spelled(pub, maintain.unpublish(locate.column_index(pub), pub, "part.p_name"))


@query("foreign_key_check", " union all ".join(f"select '{k}' as fk, count(*) as orphans from (select distinct {k.child_column} as v from {k.child}) where v not in (select {k.parent_column} from {k.parent})" for k in catalog.STAR_KEYS))
def foreign_key_check(spark, sf):
    return catalog.star(spark, sf).check_keys()


# ---- maintenance

MARK = "1996-01-01"
ORDERS = cells_sql("sit", ("orders",))


def _orders(spark, sf):
    pub = catalog.publish(spark, sf, "orders", {"orders": ["o_custkey", "o_orderdate", "o_orderkey", "o_orderpriority", "o_orderstatus"]})
    df = pub.frame("orders")
    old, new = df.where(F.col("o_orderdate") < F.lit(MARK).cast("timestamp_ntz")), df.where(F.col("o_orderdate") >= F.lit(MARK).cast("timestamp_ntz"))
    return pub, old, new


@query("insert_maintenance", f"select distinct kw, col from ({ORDERS})")
def insert_maintenance(spark, sf):
    pub, old, new = _orders(spark, sf)
    index = maintain.pairs_of(pub, "orders", old)
    return spelled(pub, index.unionByName(maintain.insert(index, pub, "orders", new)))


@query("delete_maintenance", f"select distinct kw, col from ({cells_sql('sit', ('orders',), source={'orders': f'(select * from orders where o_orderdate < timestamp {MARK!r})'})})")
def delete_maintenance(spark, sf):
    pub, old, new = _orders(spark, sf)
    index = maintain.pairs_of(pub, "orders", pub.frame("orders"))
    return spelled(pub, index.join(maintain.delete(index, pub, "orders", new, old), ["h", "col_id"], "left_anti"))


@query("update_maintenance", f"select distinct kw, col from ({cells_sql('sit', ('orders',), source={'orders': f'(select * replace (case when o_orderdate >= timestamp {MARK!r} then 0 else o_custkey end as o_custkey) from orders)'})})")
def update_maintenance(spark, sf):
    pub, old, new = _orders(spark, sf)
    index = maintain.pairs_of(pub, "orders", pub.frame("orders"))
    changed = new.withColumn("o_custkey", F.lit(0).cast("long"))
    after = maintain.update(index, pub, "orders", new, changed, old)
    extra = pub.long_form().select("kw").distinct().unionByName(spark.range(1).select(F.lit("0").alias("kw"))).distinct().withColumn("h", hashed(F.col("kw")))
    return named(pub, after.join(extra, "h"))


BEFORE = cells_sql("sit", ("orders",), source={"orders": f"(select * from orders where o_orderdate < timestamp {MARK!r})"})


@query("refold_groups", f"select distinct kw, col from ({BEFORE})")
def refold_groups(spark, sf):
    """A group-folded index after a delete: only the touched hashes are unfolded and placed again."""
    pub, old, new = _orders(spark, sf)
    index = settled(maintain.pairs_of(pub, "orders", pub.frame("orders")))
    folded, groups = compress.group_fold(index, columns=len(pub.columns))
    lost = settled(maintain.delete(index, pub, "orders", new, old))
    folded, groups = maintain.refold(folded, groups, lost.select("h").distinct(), lambda rows: rows.join(lost, ["h", "col_id"], "left_anti"), len(pub.columns))
    return spelled(pub, compress.expand_groups(folded, groups))


def _sales(spark, sf):
    pub = catalog.publish(spark, sf, "sales", {"customer": ["c_custkey", "c_mktsegment"], "orders": ["o_custkey", "o_orderpriority"]}, catalog.STAR_KEYS)
    return pub, pub.frame("orders").where("o_custkey % 5 = 0"), pub.frame("orders").where("o_custkey % 5 <> 0")


SALES = "select distinct cast(c_custkey as varchar) as kw, 'customer.c_custkey' as col from customer union select lower(c_mktsegment), 'customer.c_mktsegment' from customer union select cast(o_custkey as varchar), 'orders.o_custkey' from {o} union select lower(o_orderpriority), 'orders.o_orderpriority' from {o}"


@query("refold_keys", SALES.format(o="(select * from orders where o_custkey % 5 <> 0)"))
def refold_keys(spark, sf):
    """A key-folded index after a delete: a customer whose orders are gone gets the entry of the customer table back."""
    pub, gone, left = _sales(spark, sf)
    index, words = indexed(pub)
    lost = settled(maintain.delete(index, pub, "orders", gone, left))
    folded = maintain.refold_keys(compress.key_fold(index, pub), pub, lost.select("h").distinct(), lambda rows: rows.join(lost, ["h", "col_id"], "left_anti"))
    return spelled(pub, compress.expand_keys(folded, pub), words)


def _store(pub, **options):
    from .api import Store

    return Store.publish(pub, scratch(pub.spark, "store"), **options)


@query("store_delete", SALES.format(o="(select * from orders where o_custkey % 5 <> 0)"))
def store_delete(spark, sf):
    pub, gone, left = _sales(spark, sf)
    store = _store(pub, fold="both")
    store.delete("orders", gone, left)
    return spelled(pub, store.index())


@query("store_insert", SALES.format(o="orders"))
def store_insert(spark, sf):
    """Published without some orders, which are inserted; then everything is merged and folded again."""
    pub, new, old = _sales(spark, sf)
    store = _store(replace(pub, frames={"orders": old}), fold="both")
    store.insert("orders", new)
    store.compact()
    return spelled(pub, store.index())


@query("store_unpublish", SALES.format(o="orders").replace("union select lower(c_mktsegment), 'customer.c_mktsegment' from customer ", ""))
def store_unpublish(spark, sf):
    store = _store(_sales(spark, sf)[0], fold="both")
    store.unpublish("customer.c_mktsegment")
    return spelled(store.whole, store.index())


EVENTS_SQL = "select lower(trim(event_type)) as kw, 'events.event_type' as col, ts from events union all select cast(user_id as varchar), 'events.user_id', ts from events union all select json_extract_string(props, '$.k'), 'events.props_k', ts from events"


@query("events_new_keywords", f"with e as ({EVENTS_SQL}), m as (select min(ts) + (max(ts) - min(ts)) / 500 as mark from events) select distinct kw, col from e, m where ts > mark and (kw, col) not in (select (kw, col) from e, m where ts <= mark)")
def events_new_keywords(spark, sf):
    pub = catalog.activity(spark, sf)
    df = pub.frame("events")
    low, high = df.agg(F.min("ts"), F.max("ts")).first()
    mark = low + (high - low) / 500
    index = maintain.pairs_of(pub, "events", df.where(F.col("ts") <= F.lit(mark)))
    return spelled(pub, maintain.insert(index, pub, "events", maintain.since(df, "ts", mark)))


# ---- compression

INDEX = f"select distinct kw, col from ({cells_sql()})"
SETS = f"select kw, string_agg(col, ',' order by col) as cols, count(*) as m from ({INDEX}) group by kw"
CLASSES = f"select cols, m, count(*) as n from ({SETS}) group by cols, m"


@cache
def _above_sql() -> str:
    pairs = [(k.child, k.child_column, k.parent, k.parent_column) for k in catalog.STAR_KEYS]
    up: dict[str, set[str]] = {}
    for a, b, c, d in pairs:
        up.setdefault(f"{a}.{b}", set()).add(f"{c}.{d}")
    return " union all ".join(f"select '{a}' as child, '{b}' as above" for a in up for b in up[a])


KEY_FOLD = f"with i as ({INDEX}), a as ({_above_sql()}) select kw, col from i where (kw, col) not in (select (i.kw, a.above) from i join a on i.col = a.child)"


@query("key_fold_rows", KEY_FOLD)
def key_fold_rows(spark, sf):
    pub = catalog.star(spark, sf)
    index, words = indexed(pub)
    return spelled(pub, compress.key_fold(index, pub), words)


@query("key_fold_expanded", INDEX)
def key_fold_expanded(spark, sf):
    pub = catalog.star(spark, sf)
    index, words = indexed(pub)
    return spelled(pub, compress.expand_keys(compress.key_fold(index, pub), pub), words)


def _set_names(pub, masks: list[str]):
    names = F.array(*[F.lit(c.name) for c in pub.columns])
    return F.concat_ws(",", F.sort_array(F.transform(compress.members(masks), lambda i: F.element_at(names, i.cast("int") + 1))))


@query("column_sets", f"select cols, m, n from ({CLASSES})")
def column_sets(spark, sf):
    pub = catalog.star(spark, sf)
    sets = compress.classes(compress.column_sets(locate.column_index(pub), columns=len(pub.columns)))
    return sets.select(_set_names(pub, ["mask0"]).alias("cols"), F.col("m").cast("long").alias("m"), "n")


def _group_names(pub, folded: DataFrame, groups: DataFrame) -> DataFrame:
    names = groups.select("group", pub.column_name(F.col("col_id").cast("int")).alias("col")).groupBy("group").agg(F.concat_ws(",", F.sort_array(F.collect_list("col"))).alias("cols"))
    own = F.when(F.col("col_id") >= 0, pub.column_name(F.greatest(F.col("col_id"), F.lit(0)).cast("int")))
    return folded.join(names, F.col("col_id") == F.col("group"), "left").select("h", F.coalesce("cols", own).alias("place"))


@query("group_fold_rows", f"with s as ({SETS}), c as ({CLASSES}) select s.kw, unnest(case when n * c.m > n + c.m then [s.cols] else string_split(s.cols, ',') end) as place from s join c using (cols)")
def group_fold_rows(spark, sf):
    pub = catalog.star(spark, sf)
    index, words = indexed(pub)
    folded, groups = compress.group_fold(index, columns=len(pub.columns))
    return _group_names(pub, folded, groups).join(words, "h").select("kw", "place")


@query("group_map", f"select cols, unnest(string_split(cols, ',')) as col from ({CLASSES}) where n * m > n + m")
def group_map(spark, sf):
    pub = catalog.star(spark, sf)
    _, groups = compress.group_fold(locate.column_index(pub), columns=len(pub.columns))
    rows = groups.select("group", pub.column_name(F.col("col_id").cast("int")).alias("col"))
    names = rows.groupBy("group").agg(F.concat_ws(",", F.sort_array(F.collect_list("col"))).alias("cols"))
    return rows.join(names, "group").select("cols", "col")


@query("group_fold_expanded", INDEX)
def group_fold_expanded(spark, sf):
    pub = catalog.star(spark, sf)
    index, words = indexed(pub)
    return spelled(pub, compress.expand_groups(*compress.group_fold(index, columns=len(pub.columns))), words)


@query("both_folds_expanded", INDEX)
def both_folds_expanded(spark, sf):
    pub = catalog.star(spark, sf)
    index, words = indexed(pub)
    return spelled(pub, compress.expand_keys(compress.expand_groups(*compress.both(index, pub)), pub), words)


URL_TITLE = f"{_prefix_sql('pages_url', 4)} union all {_prefix_sql('title', 4)}"


@query("prefix_group_fold", f"with s as (select kw, prefix, string_agg(col, ',' order by col) as cols, count(*) as m from ({URL_TITLE}) group by kw, prefix), c as (select cols, m, count(*) as n from s group by cols, m) select cast(sum(case when n * m > n + m then n else n * m end) as bigint) as pairs, cast(coalesce(sum(m) filter (n * m > n + m), 0) as bigint) as map_rows from c")
def prefix_group_fold(spark, sf):
    pub = catalog.publish(spark, sf, "pages", {"pages": ["title", "url"]}, unit="token", derived=catalog.TITLE)
    folded, groups = compress.group_fold(locate.prefix_index(pub, 4), ["h", "prefix"], len(pub.columns))
    return folded.agg(F.count("*").alias("pairs")).crossJoin(groups.agg(F.count("*").alias("map_rows")))


@query("significant_columns", f"with g as (select unnest(string_split(cols, ',')) as col, (n * m - n - m) / m as gain from ({CLASSES}) where n * m > n + m), s as (select col, sum(gain) as saving from g group by col), r as (select col, saving, coalesce(sum(saving) over (order by saving desc, col rows between unbounded preceding and 1 preceding), 0) as before, sum(saving) over () as total from s) select col from r where before < 0.8 * total")
def significant_columns(spark, sf):
    pub = catalog.star(spark, sf)
    kept = compress.significant_columns(settled(locate.column_index(pub)), pub)
    return spark.createDataFrame([(pub.columns[i].name,) for i in kept], "col string")


@query("compression_report", f"with c as ({CLASSES}), k as ({KEY_FOLD}) select 'none' as fold, cast(sum(n * m) as bigint) as n_rows from c union all select 'group', cast(sum(case when n * m > n + m then n + m else n * m end) as bigint) from c union all select 'key', count(*) from k")
def compression_report(spark, sf):
    pub = catalog.star(spark, sf)
    index = settled(locate.column_index(pub))
    folded, groups = compress.group_fold(index, columns=len(pub.columns))
    parts = [("none", index.select("h")), ("group", folded.select("h").unionByName(groups.select(F.col("group").alias("h")))), ("key", compress.key_fold(index, pub).select("h"))]
    out = None
    for name, df in parts:
        row = df.agg(F.count("*").alias("n_rows")).select(F.lit(name).alias("fold"), "n_rows")
        out = row if out is None else out.unionByName(row)
    return out


# ---- search

LOOKED = ("asia", "building", "1-urgent", "small ring", "f", "7")


@query("lookup_columns", f"select distinct kw, col from ({cells_sql()}) where kw in {LOOKED}")
def lookup_columns(spark, sf):
    pub = catalog.star(spark, sf)
    folded, groups = compress.group_fold(settled(locate.column_index(pub)), columns=len(pub.columns))
    places = find_columns(pub, list(LOOKED), folded, groups)
    return spark.createDataFrame([(kw, c.name) for kw, cs in places.items() for c in cs], "kw string, col string")


@query("matched_tables", f"select distinct kw, string_split(col, '.')[1] as tbl from ({cells_sql()}) where kw in {LOOKED}")
def tables_matched(spark, sf):
    places = find_columns(catalog.star(spark, sf), list(LOOKED))
    return spark.createDataFrame([(kw, t) for kw, ts in matched_tables(places).items() for t in ts], "kw string, tbl string")


# the worked example's graph and places in the given tables: one keyword in orders alone, one in part, one in supplier, too
EXAMPLE = {"customer": ["c_mktsegment"], "lineitem": ["l_linestatus"], "orders": ["o_orderkey", "o_orderpriority"], "part": ["p_size"], "supplier": ["s_nationkey"]}
EXAMPLE_WORDS = ("1-urgent", "40", "0")
# every set of tables: connected if it has one edge less than tables, as the graph has no cycle
EXAMPLE_SQL = f"""
with cells as ({" union all ".join(f"select '{t}' as tbl, {canon_sql(c, STAR_COLUMNS[t][c])} as kw from {t}" for t, cs in EXAMPLE.items() for c in cs)}),
masks as (select tbl, bit_or(bit) as mask from cells join (values {", ".join(f"('{w}', {1 << i})" for i, w in enumerate(EXAMPLE_WORDS))}) as k(kw, bit) using (kw) group by tbl),
nodes as (select n.tbl, n.bit, coalesce(mask, 0) as mask from (values {", ".join(f"('{t}', {1 << i})" for i, t in enumerate(EXAMPLE))}) as n(tbl, bit) left join masks using (tbl)),
edges as (select a.bit as x, b.bit as y from (values ('lineitem', 'orders'), ('lineitem', 'part'), ('lineitem', 'supplier'), ('orders', 'customer')) as e(child, parent) join nodes a on a.tbl = child join nodes b on b.tbl = parent),
parts as (select s, tbl, mask, (select count(*) from edges where (x = bit or y = bit) and s & (x | y) = x | y) as degree from (select unnest(range(1, {1 << len(EXAMPLE)})) as s) join nodes on s & bit <> 0)
select string_agg(tbl, '+' order by tbl) as tables, cast(count(*) - 1 as integer) as n_joins from parts group by s
having sum(degree) = 2 * (count(*) - 1) and bit_or(mask) = {(1 << len(EXAMPLE_WORDS)) - 1} and bool_and(degree > 1 or mask <> 0)
"""


@query("join_trees_example", EXAMPLE_SQL)
def join_trees_example(spark, sf):
    pub = catalog.publish(spark, sf, "example", EXAMPLE, catalog.STAR_KEYS)
    trees = join_trees(pub, find_columns(pub, list(EXAMPLE_WORDS)))
    return spark.createDataFrame([("+".join(sorted(t.nodes)), t.joins) for t in trees], "tables string, n_joins int")


STAR_TREES = [("asia building", 2), ("asia building", 5), ("asia|small ring", 4), ("asia|small ring", 5), ("f 1-urgent", 0), ("f 1-urgent", 1), ("f 1-urgent", 4), ("building 1-urgent promo", 3), ("building 1-urgent promo", 5), ("building 1-urgent promo", 5), ("nation_3 brand#7 r", 3), ("nation_3 brand#7 r", 4)]


@query("join_trees_star", "select * from (values " + ", ".join(f"('{w}', {n})" for w, n in STAR_TREES) + ") as t(words, n_joins)")
def join_trees_star(spark, sf):
    pub = catalog.star(spark, sf)
    words = list(dict.fromkeys(w for w, _ in STAR_TREES))
    split = {w: w.split("|") if "|" in w else w.split() for w in words}
    found = find_columns(pub, sorted({k for ks in split.values() for k in ks}))
    return spark.createDataFrame([(w, t.joins) for w in words for t in join_trees(pub, {k: found[k] for k in split[w]})], "words string, n_joins int")


def _tree(spark, sf, words: list[str], tables: set[str]):
    pub = catalog.star(spark, sf)
    places = find_columns(pub, words)
    tree = next(t for t in join_trees(pub, places) if t.nodes == tables)
    return tree_frame(pub, tree, places)


@query("tree_asia_building", "select r_name, n_name, c_custkey, c_mktsegment from region join nation on n_regionkey = r_regionkey join customer on c_nationkey = n_nationkey where lower(r_name) = 'asia' and lower(c_mktsegment) = 'building'")
def tree_asia_building(spark, sf):
    rows = _tree(spark, sf, ["asia", "building"], {"region", "nation", "customer"})
    return rows.select(F.col("region__r_name").alias("r_name"), F.col("nation__n_name").alias("n_name"), F.col("customer__c_custkey").alias("c_custkey"), F.col("customer__c_mktsegment").alias("c_mktsegment"))


@query("tree_asia_ring_supplier", "select n_name, s_suppkey, l_orderkey, l_linenumber, p_partkey from region join nation on n_regionkey = r_regionkey join supplier on s_nationkey = n_nationkey join lineitem on l_suppkey = s_suppkey join part on p_partkey = l_partkey where lower(r_name) = 'asia' and lower(p_name) = 'small ring'")
def tree_asia_ring_supplier(spark, sf):
    rows = _tree(spark, sf, ["asia", "small ring"], {"region", "nation", "supplier", "lineitem", "part"})
    return rows.select(F.col("nation__n_name").alias("n_name"), F.col("supplier__s_suppkey").alias("s_suppkey"), F.col("lineitem__l_orderkey").alias("l_orderkey"), F.col("lineitem__l_linenumber").alias("l_linenumber"), F.col("part__p_partkey").alias("p_partkey"))


@query("tree_asia_ring_customer", "select n_name, c_custkey, o_orderkey, l_linenumber, p_partkey from region join nation on n_regionkey = r_regionkey join customer on c_nationkey = n_nationkey join orders on o_custkey = c_custkey join lineitem on l_orderkey = o_orderkey join part on p_partkey = l_partkey where lower(r_name) = 'asia' and lower(p_name) = 'small ring'")
def tree_asia_ring_customer(spark, sf):
    rows = _tree(spark, sf, ["asia", "small ring"], {"region", "nation", "customer", "orders", "lineitem", "part"})
    return rows.select(F.col("nation__n_name").alias("n_name"), F.col("customer__c_custkey").alias("c_custkey"), F.col("orders__o_orderkey").alias("o_orderkey"), F.col("lineitem__l_linenumber").alias("l_linenumber"), F.col("part__p_partkey").alias("p_partkey"))


LINE = "'lineitem=' || l_orderkey || ':' || l_linenumber || ':' || l_partkey || ':' || l_suppkey"
ONE = "select 0 as n_joins, 'orders=' || o_orderkey as \"row\" from orders where lower(o_orderstatus) = 'f' and lower(o_orderpriority) = '1-urgent'"
TWO = f"select 1 as n_joins, {LINE} || ' orders=' || o_orderkey as \"row\" from orders join lineitem on l_orderkey = o_orderkey where lower(o_orderpriority) = '1-urgent' and (lower(o_orderstatus) = 'f' or lower(l_linestatus) = 'f' or lower(l_returnflag) = 'f')"


def found(spark, sf, words, which: str = "star", **options) -> DataFrame:
    return find_rows(catalog.star(spark, sf, which), words, keys=ROW_KEYS, **options).select("n_joins", "row")


@query("search_orders_single", ONE)
def search_orders_single(spark, sf):
    return found(spark, sf, "f 1-urgent", max_joins=0)


@query("search_shared_keyword", f"{ONE} union all {TWO}")
def search_shared_keyword(spark, sf):
    return found(spark, sf, "f 1-urgent", max_joins=1)


THREE = f"select 3 as n_joins, 'customer=' || c_custkey || ' ' || {LINE} || ' orders=' || o_orderkey || ' part=' || p_partkey as \"row\" from customer join orders on o_custkey = c_custkey join lineitem on l_orderkey = o_orderkey join part on p_partkey = l_partkey where lower(c_mktsegment) = 'building' and lower(o_orderpriority) = '1-urgent' and lower(p_type) = 'promo'"


@query("search_three_keywords", THREE)
def search_three_keywords(spark, sf):
    return found(spark, sf, "building 1-urgent promo", max_joins=3)


@query("search_ranked_topk", f"select n_joins, \"row\" from ({ONE} union all {TWO}) order by n_joins, \"row\" limit 1200")
def search_ranked_topk(spark, sf):
    return found(spark, sf, "f 1-urgent", max_joins=1, limit=1200)


BUILDING = "select 1 as n_joins, 'customer=' || c_custkey || ' orders=' || o_orderkey as \"row\" from customer join orders on o_custkey = c_custkey where lower(c_mktsegment) = 'building' and lower(o_orderpriority) = '1-urgent'"


@query("search_column", BUILDING)
def search_column(spark, sf):
    return found(spark, sf, "building 1-urgent", max_joins=1)


@query("search_cell", BUILDING)
def search_cell(spark, sf):
    return found(spark, sf, "building 1-urgent", "star_str", max_joins=1, by="cell")


@query("search_hybrid", BUILDING)
def search_hybrid(spark, sf):
    return found(spark, sf, "building 1-urgent", "star_str", max_joins=1, by="hybrid", with_path={"customer.c_mktsegment"})


@query("search_brute_force", BUILDING)
def search_brute_force(spark, sf):
    return scan_all(catalog.star(spark, sf, "star_str"), "building 1-urgent", ROW_KEYS, max_joins=1).select("n_joins", "row")


@query("search_minimal", ONE)
def search_minimal(spark, sf):
    return found(spark, sf, "f 1-urgent", minimal=True)


SMALL = "select 'part=' || p_partkey as \"row\" from part where list_contains(string_split_regex(lower(p_name), '[^\\p{L}\\p{N}]+'), 'small')"


SMALL_RING = SMALL + " and list_contains(string_split_regex(lower(p_name), '[^\\p{L}\\p{N}]+'), 'ring')"


def _part(spark, sf, word: str, **options) -> DataFrame:
    pub = catalog.publish(spark, sf, "part", {"part": ["p_name"]}, unit="token")
    return find_rows(pub, word, keys=ROW_KEYS, **options).select("row")


@query("search_token_scan", SMALL)
def search_token_scan(spark, sf):
    return _part(spark, sf, "small")


@query("search_prefix", SMALL)
def search_prefix(spark, sf):
    return _part(spark, sf, "small", by="prefix", p=2)


@query("search_fulltext", SMALL)
def search_fulltext(spark, sf):
    return _part(spark, sf, "small", by="fulltext")


def _two_word_query(by: str):
    """Two words in one table, over trees of no and of one join, and two tokens of one cell; every way gives the same rows."""
    if by != "fulltext":

        @query(f"search_two_words_{by}", f"{ONE} union all {TWO}")
        def two_words(spark, sf):
            return found(spark, sf, "f 1-urgent", max_joins=1, by=by, p=4, with_path={"orders.o_orderstatus", "lineitem.l_returnflag"})

    @query(f"search_two_tokens_{by}", SMALL_RING)
    def two_tokens(spark, sf):
        return _part(spark, sf, "small ring", by=by, p=8, with_path={"part.p_name"})


for _by in ("column", "cell", "hybrid", "prefix", "fulltext"):
    _two_word_query(_by)


@query("search_prefix_values", "select 0 as n_joins, 'part=' || p_partkey as \"row\" from part where lower(trim(p_name)) = 'small ring'")
def search_prefix_values(spark, sf):
    return found(spark, sf, ["small ring"], max_joins=0, by="prefix", p=4)


PATHS_OF_STORE = {"ordered": ["orders.o_orderpriority", "customer.c_mktsegment", "part.p_brand"], "cells": ["orders.o_orderstatus", "lineitem.l_linestatus", "part.p_type"], "prefix": {"part.p_name": 8}}


def _searchable(spark, sf):
    return _store(catalog.publish(spark, sf, "sales", dict.fromkeys(("customer", "lineitem", "orders", "part")), catalog.STAR_KEYS, unit={"p_name": "token"}), fold="both", **PATHS_OF_STORE)


@query("store_search", f"{ONE} union all {TWO}")
def store_search(spark, sf):
    """Each column by the way that the store has for it: ordered values, postings, conditions."""
    return _searchable(spark, sf).find_rows("f 1-urgent", max_joins=1, keys=ROW_KEYS).select("n_joins", "row")


@query("store_search_prefix", f"select 1 as n_joins, {LINE} || ' part=' || p_partkey as \"row\" from lineitem join part on p_partkey = l_partkey where lower(l_returnflag) = 'r' and (lower(p_type) = 'small' or list_contains(string_split_regex(lower(p_name), '[^\\p{{L}}\\p{{N}}]+'), 'small')) and list_contains(string_split_regex(lower(p_name), '[^\\p{{L}}\\p{{N}}]+'), 'ring')")
def store_search_prefix(spark, sf):
    return _searchable(spark, sf).find_rows("small ring r", max_joins=1, keys=ROW_KEYS).where("n_joins = 1").select("n_joins", "row")


@query("first_rows", f"select n_joins, \"row\" from ({ONE} union all {TWO}) order by n_joins, \"row\" limit 1200")
def first_rows_of_trees(spark, sf):
    return first_rows(catalog.star(spark, sf), "f 1-urgent", 1200, ROW_KEYS, max_joins=1).select("n_joins", "row")


EDGES = " union all ".join(f"select '{k.child}' as a, '{k.parent}' as b, '{k}' as e" for k in catalog.STAR_KEYS)


@query("every_join_tree", f"with recursive g as ({EDGES}), t as (select [n] as nodes, []::varchar[] as edges from (select a as n from g union select b from g) union select list_sort(list_append(nodes, case when list_contains(nodes, a) then b else a end)), list_sort(list_append(edges, e)) from t join g on list_contains(nodes, a) <> list_contains(nodes, b)) select array_to_string(nodes, '+') as tables, len(edges) as n_joins, count(*) as n from t group by all")
def every_join_tree(spark, sf):
    """A word that all seven tables hold: every connected subgraph without a cycle is a join tree, and none is left out."""
    pub = catalog.star(spark, sf)
    trees = join_trees(pub, find_columns(pub, ["1"]))
    return spark.createDataFrame([("+".join(sorted(t.nodes)), t.joins) for t in trees], "tables string, n_joins long").groupBy("tables", "n_joins").agg(F.count("*").alias("n"))


@query("search_substring", "select 'part=' || p_partkey as \"row\" from part where lower(p_name) like '%mal%'")
def search_substring(spark, sf):
    return _part(spark, sf, "mal", match="substring")


@query("search_multi_database", "select 'people' as db, 'customer=' || c_custkey as \"row\" from customer where lower(c_mktsegment) = 'building' union all select 'star', 'customer=' || c_custkey from customer where lower(c_mktsegment) = 'building'")
def search_multi_database(spark, sf):
    pubs = [catalog.star(spark, sf), catalog.people(spark, sf), catalog.forum(spark, sf)]
    return find_rows(pubs, "building", max_joins=0, keys=ROW_KEYS).select("db", "row")


# ---- wider matches

WORDS_PART = words_sql("p_name", "part.p_name", "part")


STEM = "regexp_replace(regexp_replace(regexp_replace({0}, '^(.{{3,}})ies$', '\\1y'), '^(.{{3,}}[^s])s$', '\\1'), '^(.{{3,}})(?:ing|edly|ed|ly)$', '\\1')"


@query("stem_variants", f"with w as (select distinct {STEM.format('w')} as stem from (select unnest(['things', 'token', 'licensed']) as w)), k as (select distinct kw from ({words_sql('text', 'documents.text', 'documents')})) select stem, kw from (select kw, {STEM.format('kw')} as stem from k) join w using (stem)")
def stem_variants(spark, sf):
    return variants(_column(spark, sf, "documents"), ["things", "token", "licensed"])


@query("fuzzy_tokens", f"select distinct kw, levenshtein(kw, 'ting') as d from ({words_sql('title', 'pages.title', TITLE_SQL)}) where levenshtein(kw, 'ting') <= 1")
def fuzzy_tokens(spark, sf):
    return fuzzy(_column(spark, sf, "title"), "ting", 1).select("kw", F.col("d").cast("long").alias("d"))


@query("synonym_search", "select p_partkey from part where (p_name like '%small%' or p_name like '%old%') and p_name like '%ring%' and list_has_any(string_split(p_name, ' '), ['small', 'old']) and list_contains(string_split(p_name, ' '), 'ring')")
def synonym_search(spark, sf):
    pub = catalog.publish(spark, sf, "part", {"part": ["p_name"]}, unit="token")
    return synonym_rows(pub, "part", ["small", "ring"], spark.createDataFrame([("small", "old")], "word string, other string")).select("p_partkey")


@query("search_synonyms", "with w as (select *, string_split_regex(lower(p_name), '[^\\p{L}\\p{N}]+') as w from part) select 'part=' || p_partkey as \"row\" from w where list_has_any(w, ['small', 'old']) and list_contains(w, 'ring')")
def search_synonyms(spark, sf):
    """Synonyms in a search, through cell postings."""
    pub = catalog.publish(spark, sf, "part", {"part": ["p_name"]}, unit="token")
    words = widened(pub, "small ring", synonyms=spark.createDataFrame([("small", "old")], "word string, other string"))
    return find_rows(pub, words, by="cell", keys=ROW_KEYS).select("row")


@query("search_fuzzy", f"select distinct 'part=' || p_partkey as \"row\" from (select p_partkey, unnest(string_split_regex(lower(p_name), '[^\\p{{L}}\\p{{N}}]+')) as kw from part) where levenshtein(kw, 'rong') <= 1")
def search_fuzzy(spark, sf):
    pub = catalog.publish(spark, sf, "part", {"part": ["p_name"]}, unit="token")
    return find_rows(pub, widened(pub, "rong", distance=1), by="prefix", p=4, keys=ROW_KEYS).select("row")


@query("search_stems", f"select distinct 'documents=' || doc_id as \"row\" from (select doc_id, unnest(string_split_regex(lower(text), '[^\\p{{L}}\\p{{N}}]+')) as kw from documents) where {STEM.format('kw')} = {STEM.format(chr(39) + 'licenses' + chr(39))}")
def search_stems(spark, sf):
    pub = _column(spark, sf, "documents")
    return find_rows(pub, widened(pub, "licenses", stems=True), by="fulltext", keys={"documents": ["doc_id"]}).select("row")


@query("boolean_query", "with w as (select p_partkey, string_split(p_name, ' ') as w from part) select p_partkey from w where (list_contains(w, 'small') or list_contains(w, 'red')) and not list_contains(w, 'ring')")
def boolean_query(spark, sf):
    pub = catalog.publish(spark, sf, "part", {"part": ["p_name"]}, unit="token")
    return boolean_rows(pub, "part", ("and", ("or", "small", "red"), ("not", "ring"))).select("p_partkey")


NOT_F = "select 0 as n_joins, 'orders=' || o_orderkey as \"row\" from orders where (lower(o_orderpriority) = '1-urgent' and lower(o_orderstatus) <> 'f') or lower(o_orderpriority) = '5-low'"


@query("boolean_search", NOT_F)
def boolean_search(spark, sf):
    pub = catalog.star(spark, sf)
    rows = find_boolean(pub, ("or", ("and", "1-urgent", ("not", "f")), "5-low"), max_joins=0, keys=ROW_KEYS)
    return rows.select("n_joins", "row")


@query("search_counts", f"select 0 as n_joins, count(*) as n from ({ONE}) union all select 1, count(*) from ({TWO})")
def search_counts(spark, sf):
    return find_rows(catalog.star(spark, sf), "f 1-urgent", max_joins=1, count_only=True).select("n_joins", "n")


@query("search_key_ranges", "select 'customer=' || c_custkey as \"row\" from customer where c_custkey = 77 or c_nationkey = 77 union all select 'orders=' || o_orderkey from orders where o_orderkey = 77 or o_custkey = 77")
def search_key_ranges(spark, sf):
    pub = catalog.publish(spark, sf, "sales", {"customer": None, "orders": None}, catalog.STAR_KEYS)
    places = find_columns(pub, ["77"], locate.sparse_part(pub, locate.column_index(pub)), ranges=locate.key_ranges(pub))
    out = None
    for tree in join_trees(pub, places, max_joins=0):
        rows = tree_frame(pub, tree, places)
        rows = rows.select(row_text(rows, ROW_KEYS).alias("row"))
        out = rows if out is None else out.unionByName(rows)
    return out


LINE_COLUMNS = ("l_orderkey", "l_partkey", "l_suppkey")


@query("proposed_keys", " union all ".join(f"select 'lineitem.{c}=orders.o_orderkey' as fk where not exists (select 1 from lineitem where {c} is not null and {c} not in (select o_orderkey from orders))" for c in LINE_COLUMNS))
def proposed_keys(spark, sf):
    keys = catalog.proposed_keys(catalog.star(spark, sf), "lineitem", "orders", "o_orderkey")
    return spark.createDataFrame([(str(k),) for k in keys], "fk string")


# ---- measures and workloads

SELECT = f"select kw, count(*) as n from ({cells_sql()}) group by kw"


@query("keyword_selectivity", SELECT)
def keyword_selectivity(spark, sf):
    return workload.selectivity(catalog.star(spark, sf))


@query("rare_frequent_counts", f"select count(*) filter (n < 10) as rare, count(*) filter (n > 100) as frequent, count(*) as words from ({SELECT})")
def rare_frequent_counts(spark, sf):
    n = F.col("n")
    return workload.selectivity(catalog.star(spark, sf)).agg(F.count(F.when(n < 10, 1)).alias("rare"), F.count(F.when(n > 100, 1)).alias("frequent"), F.count("*").alias("words"))


def _workload_query(which: str, test: str):
    @query(f"workload_{which}", f"select kw, row_number() over (order by md5('0:' || kw), kw) as place from ({SELECT}) where {test} qualify place <= 100")
    def picked(spark, sf):
        words = workload.picked(catalog.star(spark, sf), which, 100)
        return spark.createDataFrame([(w, i + 1) for i, w in enumerate(words)], "kw string, place long")


_workload_query("rare", "n < 10")
_workload_query("frequent", "n > 100")


@query("size_report_rollup", f"with c as (select string_split(col, '.')[1] as tbl, col, kw from ({cells_sql()})) select tbl, col, count(*) as cells, count(distinct kw || '@' || col) as pairs from c group by rollup (tbl, col)")
def size_report_rollup(spark, sf):
    pub = catalog.star(spark, sf)
    rows = locate.column_index(pub, counts=True).withColumn("col", pub.column_name(F.col("col_id"))).withColumn("tbl", F.substring_index("col", ".", 1))
    return rows.rollup("tbl", "col").agg(F.sum("n_occ").alias("cells"), F.count("*").alias("pairs"))


@query("facet_counts", "select coalesce(c_mktsegment, 'all') as segment, coalesce(cast(c_nationkey as varchar), 'all') as nation, count(*) as n from customer group by rollup (c_mktsegment, c_nationkey)")
def facet_counts(spark, sf):
    rows = facets(catalog.people(spark, sf), "customer", ["c_mktsegment", "c_nationkey"])
    return rows.select(F.coalesce("c_mktsegment", F.lit("all")).alias("segment"), F.coalesce(F.col("c_nationkey").cast("string"), F.lit("all")).alias("nation"), "n")


@query("cells_of_frequent_value", "select 'cells' as what, count(*) as n from orders where lower(o_orderpriority) = '1-urgent' union all select 'columns', 1")
def cells_of_frequent_value(spark, sf):
    pub = catalog.publish(spark, sf, "orders", {"orders": ["o_orderpriority"]})
    h = hashed(F.lit("1-urgent"))
    cells = locate.cell_bitmaps(locate.cell_pairs(pub)).where(F.col("h") == h).agg(F.coalesce(F.sum(F.expr("bitmap_count(bitmap)")), F.lit(0)).alias("n")).select(F.lit("cells").alias("what"), "n")
    return cells.unionByName(locate.column_index(pub).where(F.col("h") == h).agg(F.count("*").alias("n")).select(F.lit("columns").alias("what"), "n"))


@query("zipf_same_index", f"select distinct kw, col from ({cells_sql('s', ('orders',))})")
def zipf_same_index(spark, sf):
    pub = catalog.publish(spark, sf, "orders", {"orders": ["o_orderpriority", "o_orderstatus"]})
    pub.frames = {"orders": workload.skewed(pub, "orders", "o_orderpriority", 2.0)}
    return named(pub, locate.column_index(pub, None))


@query("keyword_windows", "select strftime(date_trunc('day', ts), '%Y-%m-%d') as day, lower(event_type) as kw, count(*) as n from events group by 1, 2")
def keyword_windows(spark, sf):
    from .streaming.maintain import keyword_counts

    rows = keyword_counts(spark.read.parquet(f"{sf}/events.parquet"), "ts", "event_type")
    return rows.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "kw", "n")


@query("trees_by_keywords")
def trees_by_keywords(spark, sf):
    return workload.w7_drawn(spark, sf)


@query("seed_rule")
def seed_rule(spark, sf):
    return workload.seed_rule(spark, sf)


SIZED = (("p_name", "part.p_name", "part"), ("url", "pages.url", "pages"), ("title", "pages.title", TITLE_SQL), ("c_name", "customer.c_name", "customer"))


@query("prefix_size_workload", " union all ".join(f"select '{name}/p={p}' as config, 'pairs' as metric, cast(count(*) as double) as value from (select distinct kw, prefix from ({words_sql(c, name, source, f', substr(lower({c}), 1, {p}) as prefix')}))" for c, name, source in SIZED for p in range(2, 17, 2)))
def prefix_size_workload(spark, sf):
    return workload.w10_prefix_size(spark, sf)


def _tuned_sql(p: int) -> str:
    return f"select 0 as col_id, {p} as p, cast(sum(pairs) as bigint) as pairs, avg(n) as candidates from (select kw, count(*) as pairs, sum(n) as n from ({_prefix_sql('part', p)}) join (select substr(lower(p_name), 1, {p}) as prefix, count(*) as n from part group by 1) using (prefix) group by kw)"


@query("prefix_tuning", " union all ".join(_tuned_sql(p) for p in range(2, 17, 2)))
def prefix_tuning(spark, sf):
    return locate.tune_prefix(_column(spark, sf, "part"))


@query("best_prefix", "with t as (" + " union all ".join(_tuned_sql(p) for p in range(2, 17, 2)) + f"), w as (select count(distinct kw) as words from ({WORDS_PART})) select col_id, arg_min(p, (candidates + 20.0 * pairs / words, p)) as p from t, w group by col_id")
def best_prefix(spark, sf):
    return locate.best_prefix(_column(spark, sf, "part"))
