"""Index maintenance and monitoring on streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.normalize import hashed
from ..operators.maintain import pairs_of
from ..sources.catalog import Publication


def read_index(pub: Publication, path: str) -> DataFrame:
    return pub.spark.read.schema("h long, col_id int, batch long").parquet(path)


def exists(pub: Publication, path: str) -> bool:
    at = pub.spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(pub.spark._jsc.hadoopConfiguration()).exists(at)


def index_stream(pub: Publication, table: str, source: str, index: str, checkpoint: str, how: str = "xx64") -> StreamingQuery:
    """Append the entries that new files of a table bring. A batch that is done again writes its own folder again, and
    what earlier batches hold is looked up in the index, so no state grows."""
    schema = pub.frame(table).schema

    def batch(df: DataFrame, number: int) -> None:
        new = pairs_of(pub, table, df, how)
        if exists(pub, index):  # the first batch finds no index yet
            known = read_index(pub, index).where(F.col("batch") < number).join(new.select("h").distinct(), "h", "left_semi")
            new = new.join(known.select("h", "col_id"), ["h", "col_id"], "left_anti")
        new.write.mode("overwrite").parquet(f"{index}/batch={number}")

    rows = pub.spark.readStream.schema(schema).parquet(source)
    return rows.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def keyword_counts(events: DataFrame, time: str, keyword: str, late: str = "1 hour", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(window, kw, n): how often keywords appear; rows later than the watermark are left out. Works on streams and tables."""
    rows = events.select(F.col(time).cast("timestamp").alias("at"), F.explode(F.array(F.lower(F.col(keyword)))).alias("kw"))
    return rows.withWatermark("at", late).groupBy(F.window("at", width, slide) if slide else F.window("at", width), "kw").agg(F.count("*").alias("n"))


def keyword_sessions(events: DataFrame, time: str, keyword: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(session, kw, n): runs of a keyword without a longer gap."""
    rows = events.select(F.col(time).cast("timestamp").alias("at"), F.lower(F.col(keyword)).alias("kw"))
    return rows.withWatermark("at", late).groupBy(F.session_window("at", gap), "kw").agg(F.count("*").alias("n"))


def first_seen(events: DataFrame, time: str, keyword: str, late: str = "1 day", how: str = "xx64") -> DataFrame:
    """Keywords that were not seen within the watermark; state is bounded by it."""
    rows = events.select(F.col(time).cast("timestamp").alias("at"), F.lower(F.col(keyword)).alias("kw")).withColumn("h", hashed(F.col("kw"), how))
    return rows.withWatermark("at", late).dropDuplicatesWithinWatermark(["h"])
