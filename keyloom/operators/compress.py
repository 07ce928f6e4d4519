"""Compression of column indexes: by foreign-key containment (key fold) and by shared sets of columns (group fold)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.catalog import Publication
from ..sources.storage import settled

WORD = 62  # columns in one mask


def ancestors(pub: Publication) -> list[tuple[int, int]]:
    """(column, column that contains it by one or more foreign keys)."""
    ids = {c.name: i for i, c in enumerate(pub.columns)}
    up = {}
    for k in pub.keys:
        a, b = ids.get(f"{k.child}.{k.child_column}"), ids.get(f"{k.parent}.{k.parent_column}")
        if a is not None and b is not None:
            up.setdefault(a, set()).add(b)
    out = []
    for child in up:
        todo, seen = list(up[child]), set()
        while todo:
            if (c := todo.pop()) not in seen:
                seen.add(c)
                todo += up.get(c, ())
        out += [(child, a) for a in sorted(seen)]
    return sorted(out)


def _closure(pub: Publication) -> DataFrame:
    return F.broadcast(pub.spark.createDataFrame(ancestors(pub), "col_id int, above int"))  # a row a pair of published columns at most


def key_fold(index: DataFrame, pub: Publication, key: str = "h") -> DataFrame:
    """The index without entries that a descendant column's entry implies."""
    implied = index.join(_closure(pub), "col_id").select(key, F.col("above").alias("col_id")).distinct()
    return index.join(implied, [key, "col_id"], "left_anti")


def expand_keys(index: DataFrame, pub: Publication, key: str = "h") -> DataFrame:
    """Inverse of key_fold()."""
    above = index.join(_closure(pub), "col_id").select(key, F.col("above").alias("col_id"))
    return index.select(key, "col_id").unionByName(above).distinct()


def column_sets(index: DataFrame, keys: list[str] | None = None, columns: int = WORD) -> DataFrame:
    """(keys..., mask0, mask1, ...): the set of columns that hold each keyword, as bits. Stays in hash aggregation."""
    masks = [F.bit_or(F.when(F.col("col_id").between(w * WORD, w * WORD + WORD - 1), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("col_id") - w * WORD)).otherwise(0)).alias(f"mask{w}") for w in range(-(-columns // WORD))]
    return index.groupBy(*(keys or ["h"])).agg(*masks)


def _masks(sets: DataFrame) -> list[str]:
    return [c for c in sets.columns if c.startswith("mask")]


def _bits(mask: str, first: int) -> Column:
    each = F.transform(F.sequence(F.lit(0), F.lit(WORD - 1)), lambda i: F.when(F.call_function("shiftright", F.col(mask), i).bitwiseAND(F.lit(1)) == 1, i + first))
    return F.filter(each, lambda x: x.isNotNull())


def members(masks: list[str]) -> Column:
    """Column numbers in a set."""
    each = [_bits(m, w * WORD) for w, m in enumerate(masks)]
    return each[0] if len(each) == 1 else F.concat(*each)


def classes(sets: DataFrame) -> DataFrame:
    """(masks..., n keywords, m columns): keywords grouped by their exact set of columns."""
    masks = _masks(sets)
    return sets.groupBy(*masks).agg(F.count("*").alias("n")).withColumn("m", reduce(lambda a, b: a + b, [F.bit_count(m) for m in masks]))


def group_id(masks: list[str]) -> Column:
    """A negative number made of the set itself, so an unchanged group keeps it."""
    return (-F.col(masks[0])) if len(masks) == 1 else -F.abs(F.xxhash64(*masks)) - 1


def group_fold(index: DataFrame, keys: list[str] | None = None, columns: int = WORD, kept: list[int] | None = None) -> tuple[DataFrame, DataFrame]:
    """(index with groups, group map (group, col_id)).

    A class of n keywords in the same m columns is replaced by one synthetic column when n * m > n + m; kept limits the
    columns that are looked at (see significant_columns()). The map is as large as the number of distinct column sets."""
    keys = keys or ["h"]
    index = index.select(*keys, F.col("col_id").cast("long").alias("col_id"))
    rest = index.where(~F.col("col_id").isin(kept)) if kept is not None else None
    sets = column_sets(index if kept is None else index.where(F.col("col_id").isin(kept)), keys, columns)
    masks = _masks(sets)
    folded = classes(sets).where(F.col("n") * F.col("m") > F.col("n") + F.col("m")).select(*masks, group_id(masks).alias("group"))
    if len(masks) > 1:  # only then is the number a hash of the set
        folded = settled(folded, "groups")
        if (found := folded.agg(F.count("*"), F.count_distinct("group")).first())[0] != found[1]:
            raise ValueError("two sets of columns have one number")
    marked = sets.join(folded, masks, "left")
    place = F.when(F.col("group").isNotNull(), F.array("group")).otherwise(members(masks).cast("array<bigint>"))
    out = marked.select(*keys, F.explode(place).alias("col_id"))
    if rest is not None:
        out = out.unionByName(rest)
    return out, folded.select("group", F.explode(members(masks)).alias("col_id"))


def expand_groups(rows: DataFrame, group_map: DataFrame) -> DataFrame:
    """Inverse of group_fold(), for some rows or all."""
    named = group_map.select(F.col("group").alias("col_id"), F.col("col_id").alias("_member"))
    return rows.join(named, "col_id", "left").withColumn("col_id", F.coalesce("_member", "col_id").cast("int")).drop("_member")


def savings(sets: DataFrame) -> DataFrame:
    """(col_id, saving): what each column brings, a class's saving being shared by its columns alike."""
    masks = _masks(sets)
    gain = classes(sets).withColumn("gain", F.col("n") * F.col("m") - F.col("n") - F.col("m")).where("gain > 0")
    return gain.select((F.col("gain") / F.col("m")).alias("gain"), F.explode(members(masks)).alias("col_id")).groupBy("col_id").agg(F.sum("gain").alias("saving"))


def significant_columns(index: DataFrame, pub: Publication, share: float = 0.8, keys: list[str] | None = None) -> list[int]:
    """The columns of largest saving that together reach the share of all savings; ties by name. A row a column reaches the driver."""
    per = savings(column_sets(index, keys, len(pub.columns))).withColumn("name", pub.column_name(F.col("col_id")))
    up_to = Window.orderBy(F.desc("saving"), "name").rowsBetween(Window.unboundedPreceding, -1)
    total = per.agg(F.sum("saving")).first()[0]
    if total is None:
        return []
    return [r[0] for r in per.withColumn("before", F.coalesce(F.sum("saving").over(up_to), F.lit(0.0))).where(F.col("before") < share * total).orderBy(F.desc("saving"), "name").select("col_id").collect()]


def both(index: DataFrame, pub: Publication) -> tuple[DataFrame, DataFrame]:
    """Key fold, then group fold of what is left; expand_groups() then expand_keys() undo it."""
    return group_fold(key_fold(index, pub), columns=len(pub.columns))


def group_bitmaps(folded: DataFrame, buckets: int = 1 << 32) -> DataFrame:
    """Inverted-list compression after the fold: (col_id, bucket, bitmap) over hashes cut to a dense range."""
    at = F.pmod("h", F.lit(buckets)) + 1
    return folded.groupBy("col_id", F.call_function("bitmap_bucket_number", at).alias("bucket")).agg(F.call_function("bitmap_construct_agg", F.call_function("bitmap_bit_position", at)).alias("bitmap"))


def fold_cells(*_) -> None:
    raise ValueError("a cell holds one value, so cells share no set of places; fold column or prefix indexes")
