"""The experiments, re-expressed on the given tables. Each gives rows (config, metric, value)."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import measure
from .baselines import unpruned
from .functions.normalize import hashed
from .operators import compress, locate
from .plans.assemble import tree_frame
from .plans.graph import Counters, SchemaGraph, colours, enumerate_trees
from .plans.search import Cells, find_columns, find_rows, join_trees, matched_tables
from .sources import catalog
from .sources.catalog import ForeignKey, Publication
from .sources.storage import scratch, settled

Rows = list[tuple[str, str, float]]


def table(spark: SparkSession, rows: Rows) -> DataFrame:
    return spark.createDataFrame([(a, b, float(c)) for a, b, c in rows], "config string, metric string, value double")


def selectivity(pub: Publication) -> DataFrame:
    """(kw, n): cells that hold each keyword."""
    return pub.long_form().groupBy("kw").agg(F.count("*").alias("n"))


def picked(pub: Publication, which: str, n: int, seed: int = 0) -> list[str]:
    """n keywords of the rare (under 10 cells) or frequent (over 100) ones, in the order of a seeded md5."""
    test = {"rare": F.col("n") < 10, "frequent": F.col("n") > 100, "any": F.lit(True)}[which]
    return [r[0] for r in selectivity(pub).where(test).orderBy(F.md5(F.concat(F.lit(f"{seed}:"), "kw")), "kw").limit(n).select("kw").collect()]


def keyword_queries(pub: Publication, which: str, n: int = 100, kmin: int = 1, kmax: int = 5, seed: int = 0) -> list[list[str]]:
    """n queries of kmin..kmax random keywords."""
    pool = picked(pub, which, n * kmax, seed)
    out, at = [], 0
    for i in range(n):
        k = kmin + i % (kmax - kmin + 1)
        out.append([pool[(at + j) % len(pool)] for j in range(k)])
        at += k
    return out


def publications(spark: SparkSession, path: str) -> list[Publication]:
    return [catalog.star(spark, path), catalog.people(spark, path), catalog.forum(spark, path), catalog.articles(spark, path)]


def w1_index_size(spark: SparkSession, path: str, pubs: list[Publication] | None = None) -> DataFrame:
    """Rows and bytes of each granularity, and their ratio to the published text."""
    out: Rows = []
    for pub in pubs or publications(spark, path):
        base = measure.base_text_bytes(pub).agg(F.sum("bytes")).first()[0]
        pairs = locate.cell_pairs(pub)
        built = {"column": locate.column_index(pub), "plain": locate.column_index(pub, None), "pairs": pairs, "list": locate.cell_lists(pairs), "bitmap": locate.cell_bitmaps(pairs), "row": locate.row_index(pub)}
        for name, df in built.items():
            place = scratch(spark, "index")
            df.write.mode("overwrite").parquet(place)
            size = measure.stored_size(spark, place)
            out += [(f"{pub.name}/{name}", "rows", spark.read.parquet(place).count()), (f"{pub.name}/{name}", "bytes", size), (f"{pub.name}/{name}", "bytes_to_base", size / base)]
    return table(spark, out)


def w2_publish_time(spark: SparkSession, path: str, pubs: list[Publication] | None = None) -> DataFrame:
    out: Rows = []
    for pub in pubs or publications(spark, path):
        for name, build in (("column", locate.column_index), ("group fold", lambda p: compress.group_fold(locate.column_index(p), columns=len(p.columns))[0]), ("row", locate.row_index), ("pairs", locate.cell_pairs), ("bitmap", lambda p: locate.cell_bitmaps(locate.cell_pairs(p)))):
            place = scratch(spark, "index")
            out += [(f"{pub.name}/{name}", k, v) for k, v in measure.publish_phases(pub, build, place).items()]
    return table(spark, out)


def w3_query_time(spark: SparkSession, path: str, n: int = 100, by: tuple[str, ...] = ("column", "cell"), pub: Publication | None = None, max_joins: int = 3, kmax: int = 5) -> DataFrame:
    """Mean seconds of look-up, statement generation and execution, for rare and frequent keywords."""
    pub = pub or catalog.star(spark, path)
    index = locate.column_index(pub).persist()
    cells = locate.cell_bitmaps(locate.cell_pairs(pub)).persist()
    index.count(), cells.count()
    out: Rows = []
    for which in ("rare", "frequent"):
        queries = keyword_queries(pub, which, n, kmax=kmax)
        for way in by:
            how = None
            if way == "cell":
                how = Cells(pub, cells)
            sums = dict.fromkeys(("lookup_s", "generate_s", "execute_s", "trees"), 0.0)
            for words in queries:
                t, places = measure.timed(lambda: find_columns(pub, words, index))
                if way == "cell":  # the postings of the words, too
                    t += measure.timed(lambda: cells.where(F.col("h").isin([r[0] for r in spark.range(1).select(F.explode(F.array(*[hashed(F.lit(w)) for w in words]))).collect()])).agg(F.sum(F.expr("bitmap_count(bitmap)"))).collect())[0]
                sums["lookup_s"] += t
                t, frames = measure.timed(lambda: [tree_frame(pub, tree, places, restrict=how) for tree in join_trees(pub, places, max_joins=max_joins)] if all(places.values()) else [])
                sums["generate_s"] += t
                sums["trees"] += len(frames)
                sums["execute_s"] += measure.timed(lambda: [measure.run(f) for f in frames])[0]
            out += [(f"{which}/{way}", k, v / len(queries)) for k, v in sums.items()]
    index.unpersist(), cells.unpersist()
    return table(spark, out)


def w4_cold_warm(spark: SparkSession, path: str, n: int = 20) -> DataFrame:
    """Look-up with the index read anew and with it kept in memory."""
    pub = catalog.star(spark, path)
    words = picked(pub, "frequent", n)
    out: Rows = []
    for name, df in (("column", locate.column_index(pub)), ("bitmap", locate.cell_bitmaps(locate.cell_pairs(pub)))):
        place = scratch(spark, "index")
        df.write.mode("overwrite").parquet(place)
        look = lambda frame: [frame.where(F.col("h") == hashed(F.lit(w))).count() for w in words]
        cold = measure.timed(lambda: look(spark.read.parquet(place)))[0]
        kept = spark.read.parquet(place).persist()
        kept.count()
        warm = measure.timed(lambda: look(kept))[0]
        kept.unpersist()
        out += [(name, "cold_s", cold / n), (name, "warm_s", warm / n), (name, "increase", cold / warm - 1)]
    return table(spark, out)


def scaled(pub: Publication, percent: int) -> Publication:
    """A hash sample of the orders, and their lines."""
    orders = pub.frame("orders").where(F.pmod(F.xxhash64("o_orderkey"), F.lit(100)) < percent)
    lines = pub.frame("lineitem").where(F.pmod(F.xxhash64("l_orderkey"), F.lit(100)) < percent)
    return Publication(pub.name, pub.spark, pub.path, pub.columns, pub.keys, pub.derived, {"orders": orders, "lineitem": lines})


def w5_scale(spark: SparkSession, path: str, percents: tuple[int, ...] = (20, 40, 60, 80, 100), n: int = 100, max_joins: int = 3) -> DataFrame:
    """Rows, bytes and seconds of the column index, and mean seconds of the rare query set, by share of the orders; each also as a
    multiple of the smallest share's."""
    out: Rows = []
    queries = keyword_queries(scaled(catalog.star(spark, path), percents[0]), "rare", n)
    first: dict[str, float] = {}
    for p in percents:
        pub, place = scaled(catalog.star(spark, path), p), scratch(spark, "index")
        seconds = measure.timed(lambda: locate.column_index(pub).write.parquet(place))[0]
        index = spark.read.parquet(place)
        query = measure.timed(lambda: [measure.run(find_rows(pub, q, max_joins=max_joins, index=index)) for q in queries])[0] / len(queries)
        for name, value in (("rows", index.count()), ("bytes", measure.stored_size(spark, place)), ("publish_s", seconds), ("query_s", query)):
            out += [(f"{p}%", name, value), (f"{p}%", f"{name}_ratio", value / (first.setdefault(name, value) or 1))]
    return table(spark, out)


def ranked(values: DataFrame, column: str, parts: int = 4096) -> DataFrame:
    """(column, place 1..n) in the order of a hash: places within a part of the hash range, after the sizes of the parts before."""
    rows = values.withColumn("_m", F.xxhash64(F.col(column).cast("string"), F.lit(7))).withColumn("_part", F.shiftrightunsigned("_m", 64 - parts.bit_length() + 1))
    sizes = {r["_part"]: r["count"] for r in rows.groupBy("_part").count().collect()}  # at most `parts` rows
    before, sums = 0, []
    for part in sorted(sizes):
        sums.append((part, before))
        before += sizes[part]
    known = values.sparkSession.createDataFrame(sums, "_part long, _before long")
    within = F.row_number().over(Window.partitionBy("_part").orderBy("_m", column))
    return rows.withColumn("_within", within).join(F.broadcast(known), "_part").select(column, (F.col("_before") + F.col("_within")).alias("place"))


def skewed(pub: Publication, name: str, column: str, z: float) -> DataFrame:
    """A table whose column is drawn anew, the k-th value with a chance of about 1 / k^z; one row of each value keeps it, so the
    values stay the same. Places are drawn by the inverse of the bounded power law and joined with their values."""
    df = pub.frame(name)
    values = settled(ranked(df.select(column).where(F.col(column).isNotNull()).distinct(), column), "values")
    n = values.count()
    once = df.withColumn("_h", F.xxhash64(*df.columns))
    keep = once.groupBy(column).agg(F.min("_h").alias("_h")).withColumn("_keep", F.lit(True))
    u = (F.pmod(F.xxhash64(*df.columns, F.lit(z)), F.lit(1_000_003)) + 0.5) / 1_000_003.0
    drawn = F.pow(F.lit(float(n + 1)), u) if z == 1 else F.pow(1 + u * (float(n + 1) ** (1 - z) - 1), F.lit(1 / (1 - z)))
    moved = once.join(keep, [column, "_h"], "left").withColumn("place", F.when(F.col("_keep").isNull(), F.least(F.floor(drawn), F.lit(n))))
    moved = moved.join(values.withColumnRenamed(column, "_value"), "place", "left")
    return moved.withColumn(column, F.coalesce("_value", column)).select(*df.columns)


def w6_skew(spark: SparkSession, path: str, zipf: tuple[float, ...] = (0, 1, 2, 3), n: int = 20) -> DataFrame:
    """Index rows, seconds to publish and mean seconds of searches when columns are drawn with ever more skew."""
    out: Rows = []
    queries = keyword_queries(catalog.star(spark, path, "star_str"), "any", n, kmax=2)
    for z in zipf:
        pub = catalog.star(spark, path, "star_str")
        if z:
            drawn = {t: settled(skewed(pub, t, c, z), "skewed") for t, c in (("orders", "o_orderpriority"), ("lineitem", "l_returnflag"), ("part", "p_name"), ("customer", "c_mktsegment"))}
            pub.frames = drawn
        place = scratch(spark, "index")
        t = measure.timed(lambda: locate.column_index(pub).write.parquet(place))[0]
        index = spark.read.parquet(place)
        s = measure.timed(lambda: [measure.run(find_rows(pub, q, max_joins=2, index=index)) for q in queries])[0] / len(queries)
        out += [(f"zipf {z:g}", "index_rows", index.count()), (f"zipf {z:g}", "bytes", measure.stored_size(spark, place)), (f"zipf {z:g}", "publish_s", t), (f"zipf {z:g}", "search_s", s)]
    return table(spark, out)


def wide_graph(copies: int = 12) -> SchemaGraph:
    """A schema of 7 * copies tables: copies of the star, each linked with the next."""
    pairs = []
    for i in range(copies):
        pairs += [(f"{k.child}{i}", f"{k.parent}{i}") for k in catalog.STAR_KEYS]
        if i:
            pairs.append((f"region{i}", f"part{i - 1}"))
    return SchemaGraph.from_pairs(pairs)


def w7_keywords(spark: SparkSession, path: str, ks: tuple[int, ...] = (2, 4, 6, 8, 10), n: int = 100, max_joins: int = 4, execute: bool = False) -> DataFrame:
    """Trees and states by number of random published keywords, and look-up and enumeration seconds as multiples of those of the
    fewest; execute adds the seconds to run the statements. In a third schema of 84 tables the star's rows are dealt to copies of it."""
    out: Rows = []
    for pub in (catalog.people(spark, path), catalog.star(spark, path)):
        index, first = settled(locate.column_index(pub)), {}
        for k in ks:
            counters, sums = Counters(), dict.fromkeys(("lookup_s", "generate_s", "execute_s")[: 2 + execute], 0.0)
            for words in keyword_queries(pub, "any", n, k, k, seed=k):
                t, places = measure.timed(lambda: find_columns(pub, words, index))
                sums["lookup_s"] += t
                t, trees = measure.timed(lambda: list(join_trees(pub, places, max_joins=max_joins, counters=counters)) if all(places.values()) else [])
                sums["generate_s"] += t
                if execute:
                    sums["execute_s"] += measure.timed(lambda: [measure.run(tree_frame(pub, tree, places)) for tree in trees])[0]
            out += [(f"{pub.name}/{k}", "trees", counters.trees / n), (f"{pub.name}/{k}", "states", counters.states / n)]
            for name, value in sums.items():
                out += [(f"{pub.name}/{k}", name, value / n), (f"{pub.name}/{k}", f"{name}_ratio", value / (first.setdefault(name, value) or 1))]
    return table(spark, out).unionByName(w7_drawn(spark, path, ks, n, max_joins))


DEALT_BY = {"customer": "c_custkey", "lineitem": "l_orderkey", "nation": "n_nationkey", "orders": "o_orderkey", "part": "p_partkey", "region": "r_regionkey", "supplier": "s_suppkey"}


def wide_places(spark: SparkSession, path: str, copies: int = 12) -> DataFrame:
    """(kw, first, last): keywords that occur in one or two tables of wide_graph(), whose copies of the star have the rows
    of the given tables dealt by the hash of a key, and these tables."""
    pub = catalog.star(spark, path)
    place = lambda t: [F.concat(F.lit(t), F.pmod(F.xxhash64(F.col(DEALT_BY[t]).cast("long")), F.lit(copies))).alias("place")]
    index = pub.long_form(place).select("kw", "place").distinct()
    return index.groupBy("kw").agg(F.min("place").alias("first"), F.max("place").alias("last"), F.count("*").alias("n")).where("n <= 2").drop("n")


def w7_drawn(spark: SparkSession, path: str, ks: tuple[int, ...] = (2, 4, 6, 8, 10), n: int = 100, max_joins: int = 4) -> DataFrame:
    """Trees and states of random keywords that one or two of 84 tables hold."""
    out: Rows = []
    graph, index = wide_graph(), settled(wide_places(spark, path), "places")
    for k in ks:
        counters = Counters()
        pool = [(r[0], {r[1], r[2]}) for r in index.orderBy(F.md5(F.concat(F.lit(f"{k}:"), "kw")), "kw").limit(n * k).collect()]
        for i in range(n):
            words = dict(pool[(i * k + j) % len(pool)] for j in range(k)) if pool else {}
            for _ in enumerate_trees(graph, colours(words, list(words)), len(words), max_joins=max_joins, counters=counters):
                pass
        out += [(f"wide84/{k}", "trees", counters.trees / n), (f"wide84/{k}", "states", counters.states / n)]
    return table(spark, out)


def seed_rule(spark: SparkSession, path: str, n: int = 20, kmax: int = 3) -> DataFrame:
    """Mean states of the enumeration with pruning and seeds, and without either, over random frequent keywords of the star."""
    pub = catalog.star(spark, path)
    index, graph, out = settled(locate.column_index(pub)), SchemaGraph.of(pub), {"ruled": 0, "unruled": 0}
    for words in keyword_queries(pub, "frequent", n, kmax=kmax):
        masks, counters = colours(matched_tables(find_columns(pub, words, index)), words), Counters()
        list(enumerate_trees(graph, masks, len(words), counters=counters))
        out["ruled"] += counters.states
        out["unruled"] += unpruned(graph, masks, len(words)).states
    return table(spark, [("star", name, v / n) for name, v in out.items()])


def w8_compression(spark: SparkSession, path: str, pubs: list[Publication] | None = None) -> DataFrame:
    """Rows (group map included) and seconds without a fold, with each fold, with both, and with the significance cut."""
    out: Rows = []
    for pub in pubs or [catalog.star(spark, path), catalog.star(spark, path, "star_all"), catalog.articles(spark, path), catalog.forum(spark, path)]:
        index = locate.column_index(pub).persist()
        out.append((f"{pub.name}/none", "rows", index.count()))

        place = scratch(spark, "index")
        index.write.parquet(place)
        out.append((f"{pub.name}/none", "bytes", measure.stored_size(spark, place)))
        words = [r[0] for r in index.select("h").distinct().orderBy(F.hash("h")).limit(20).collect()]

        def folded(name: str, make) -> None:
            places = [scratch(spark, "index") for _ in range(2)]
            t = measure.timed(lambda: [df.write.parquet(at) for df, at in zip(make(), places)])[0]
            parts = [spark.read.parquet(at) for at, _ in zip(places, make())]
            out.extend([(f"{pub.name}/{name}", "rows", sum(p.count() for p in parts)), (f"{pub.name}/{name}", "seconds", t), (f"{pub.name}/{name}", "bytes", sum(measure.stored_size(spark, at) for at, _ in zip(places, parts)))])
            own = parts[0].where(F.col("h").isin(words))
            out.append((f"{pub.name}/{name}", "lookup_s", measure.timed(lambda: (compress.expand_groups(own, parts[1]) if len(parts) > 1 else compress.expand_keys(own, pub)).collect())[0] / len(words)))

        out.append((f"{pub.name}/none", "lookup_s", measure.timed(lambda: spark.read.parquet(place).where(F.col("h").isin(words)).collect())[0] / len(words)))
        folded("key", lambda: [compress.key_fold(index, pub)])
        folded("group", lambda: compress.group_fold(index, columns=len(pub.columns)))
        folded("both", lambda: compress.both(index, pub))
        folded("group_cut", lambda: compress.group_fold(index, columns=len(pub.columns), kept=compress.significant_columns(index, pub)))
        index.unpersist()
    return table(spark, out)


def one_column(spark: SparkSession, path: str, name: str, column: str) -> Publication:
    return catalog.publish(spark, path, f"{name}.{column}", {name: [column]}, unit="token", derived=catalog.TITLE)


def w9_prefix_search(spark: SparkSession, path: str, columns: tuple[tuple[str, str], ...] = (("pages", "url"), ("part", "p_name"), ("conversations", "text")), ps: tuple[int, ...] = tuple(range(2, 17, 2)), n: int = 100) -> DataFrame:
    """Mean seconds of a token search by prefix length over a stored, ordered column, beside stored postings (cell and full-text
    granularity) and the plain column; also as multiples of the plain column's. The last column is wide."""
    from .api import Store

    out: Rows = []
    for name, column in columns:
        pub = one_column(spark, path, name, column)
        words, whole = picked(pub, "any", n), f"{name}.{column}"

        def mean(how) -> float:
            t = 0.0
            for w in words:
                tree = next(join_trees(pub, {w: pub.columns}))
                t += measure.timed(lambda: measure.run(tree_frame(pub, tree, {w: pub.columns}, restrict=how)))[0]
            return t / len(words)

        plain = mean(None)
        out += [(f"{whole}/plain", "seconds", plain), (f"{whole}/plain", "ratio", 1.0)]
        posted = Store.publish(pub, scratch(spark, "store"), fulltext=[whole])
        for way in ("cell", "fulltext"):
            t = mean(posted.restriction(way))
            out += [(f"{whole}/{way}", "seconds", t), (f"{whole}/{way}", "ratio", t / plain)]
        for p in ps:
            store = Store.publish(pub, scratch(spark, "store"), prefix={whole: p})
            t = mean(store.restriction("prefix"))
            out += [(f"{whole}/p={p}", "seconds", t), (f"{whole}/p={p}", "ratio", t / plain), (f"{whole}/p={p}", "bytes", measure.stored_size(spark, f"{store.path}/prefix/{whole}"))]
    return table(spark, out)


def w10_prefix_size(spark: SparkSession, path: str, columns=(("part", "p_name"), ("pages", "url"), ("pages", "title"), ("customer", "c_name")), ps: tuple[int, ...] = tuple(range(2, 17, 2))) -> DataFrame:
    """Pairs of the prefix index by length; one scan a column for all lengths."""
    out = None
    for t, c in columns:
        rows = locate.prefix_index(one_column(spark, path, t, c), tuple(ps), None).groupBy("p").agg(F.count("*").cast("double").alias("value"))
        rows = rows.select(F.concat(F.lit(f"{t}.{c}/p="), F.col("p").cast("string")).alias("config"), F.lit("pairs").alias("metric"), "value")
        out = rows if out is None else out.unionByName(rows)
    return out


def w11_frequent_value(spark: SparkSession, path: str, keyword: str = "1-urgent") -> DataFrame:
    cells, columns = measure.entries_fetched(catalog.star(spark, path, "star_str"), keyword)
    return table(spark, [(keyword, "cells", cells), (keyword, "columns", columns)])


def b8_no_access_path(spark: SparkSession, path: str, n: int = 10, columns: tuple[str, ...] = ("customer.c_name", "part.p_name", "supplier.s_name")) -> DataFrame:
    """Mean seconds of single-table searches for rare values of these columns: with an ordered access path, without, and by cell."""
    from .api import Store

    pub = catalog.star(spark, path)
    own = replace(pub, columns=[c for c in pub.columns if c.name in columns])
    words = picked(own, "rare", n)
    store = Store.publish(own, scratch(spark, "store"), ordered=list(columns), cells=list(columns))
    places = {w: store.find_columns([w])[w] for w in words}

    def mean(by: str) -> float:
        how = store.restriction(by)
        return sum(measure.timed(lambda: measure.run(find_rows(own, [w], max_joins=0, places={w: places[w]}, restrict=how)))[0] for w in words) / len(words)

    return table(spark, [(name, "seconds", mean(by)) for name, by in (("column, ordered", "ordered"), ("column, scanned", "column"), ("cell", "cell"))])


def chained(links: int, spark: SparkSession, path: str) -> Publication:
    """A longer schema for tests: the nation table again and again, chained by its own key."""
    pub = catalog.publish(spark, path, "chain", {"nation": ["n_name", "n_nationkey"]})
    frames = {f"nation{i}": pub.frame("nation") for i in range(links)}
    columns = [catalog.Published(t, c.column, c.kind) for t in frames for c in pub.columns]
    return Publication("chain", spark, path, columns, [ForeignKey(f"nation{i}", "n_nationkey", f"nation{i + 1}", "n_nationkey") for i in range(links - 1)], frames=frames)
