"""Where indexes are kept, and the access paths that take the place of an ordered index on a column."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.normalize import canonical
from .catalog import Published, Publication


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that all executors share (spark.checkpoint.dir); where none is set, a temporary one if all
    run on one machine (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="keyloom-")
        spark.sparkContext.setCheckpointDir(root)
    return f"{root.rstrip('/')}/keyloom-{name}-{uuid.uuid4().hex}"


def settled(df: DataFrame, name: str = "index") -> DataFrame:
    """df written aside and read again: what uses it several times computes it once."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def write_index(index: DataFrame, path: str, key: str = "h", mode: str = "overwrite", partition: str | None = None) -> None:
    """Range-partitioned and sorted by the key, with Bloom filters on it: a look-up reads a few row groups."""
    out = index.repartitionByRange(key).sortWithinPartitions(key).write.mode(mode).option(f"parquet.bloom.filter.enabled#{key}", "true")
    (out.partitionBy(partition) if partition else out).parquet(path)


def sorted_projection(pub: Publication, c: Published) -> DataFrame:
    """(value, rid) in order of value, which is the canonical text: row groups' least and greatest values give the seek."""
    text = canonical(F.col(f"`{c.column}`"), c.kind) if c.unit == "value" else F.lower(F.col(f"`{c.column}`"))
    rows = pub.with_row_ids(c.table).select(text.alias("value"), F.col("_rid").alias("rid"))
    return rows.repartitionByRange("value").sortWithinPartitions("value")


def rowid_copy(pub: Publication, table: str, path: str) -> None:
    """The table with its row ids, sorted by them, so that a range of ids is a few row groups."""
    pub.with_row_ids(table).repartitionByRange("_rid").sortWithinPartitions("_rid").write.mode("overwrite").parquet(path)


def bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table in buckets of a key: joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def choose_path(pub: Publication, c: Published, has_fulltext: set[str] = frozenset(), has_order: set[str] = frozenset(), narrow: int = 100) -> str:
    """How tokens of a column should be found: full-text where there is such an index; by prefix where the column is
    ordered and narrow; else by cell."""
    if c.name in has_fulltext:
        return "fulltext"
    if c.name in has_order:
        width = pub.frame(c.table).agg(F.avg(F.length(c.column))).first()[0] or 0
        if width < narrow:
            return "prefix"
    return "cell"


def overlap_of_files(df: DataFrame, column: str) -> Column:
    """Share of files whose range of the column meets the range of the file before it: near 0 where the column is ordered."""
    from pyspark.sql import Window

    ranges = df.groupBy(F.col("_metadata.file_path").alias("f")).agg(F.min(column).alias("low"), F.max(column).alias("high"))
    return ranges.withColumn("meets", F.col("low") < F.lag("high").over(Window.orderBy("low"))).agg(F.avg(F.coalesce("meets", F.lit(False)).cast("int")).alias("share"))
