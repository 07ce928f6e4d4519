"""Cost measures: rows and bytes of indexes, seconds by phase, entries fetched, trees and states."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import locate
from .sources.catalog import Publication


def timed(do: Callable[[], object]) -> tuple[float, object]:
    began = time.perf_counter()
    out = do()
    return time.perf_counter() - began, out


def run(df: DataFrame) -> None:
    """Compute every row and keep none."""
    df.write.format("noop").mode("overwrite").save()


def stored_size(spark: SparkSession, path: str) -> int:
    """Bytes of the files below a path of any file system that Spark reads."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


def base_text_bytes(pub: Publication) -> DataFrame:
    """(table, bytes): the published cells as text, what an index is compared with."""
    out = None
    for t in pub.tables:
        size = sum((F.coalesce(F.octet_length(F.col(c.column).cast("string")), F.lit(0)) for c in pub.of(t)), F.lit(0))
        row = pub.frame(t).agg(F.sum(size).alias("bytes")).select(F.lit(t).alias("table"), "bytes")
        out = row if out is None else out.unionByName(row)
    return out


def entries_fetched(pub: Publication, keyword: str, bitmaps: DataFrame | None = None) -> tuple[int, int]:
    """(cells, columns) that a look-up of the keyword fetches."""
    from .functions.normalize import hashed

    h = hashed(F.lit(keyword))
    bitmaps = locate.cell_bitmaps(locate.cell_pairs(pub)) if bitmaps is None else bitmaps
    cells = bitmaps.where(F.col("h") == h).agg(F.sum(F.expr("bitmap_count(bitmap)"))).first()[0]
    return int(cells or 0), locate.column_index(pub).where(F.col("h") == h).count()


def publish_phases(pub: Publication, build: Callable[[Publication], DataFrame], path: str) -> dict[str, float]:
    """Seconds to scan, to compute the index, and to compute and store it; the last less the second is populating."""
    scan = timed(lambda: run(pub.long_form()))[0]
    compute = timed(lambda: run(build(pub)))[0]
    whole = timed(lambda: build(pub).write.mode("overwrite").parquet(path))[0]
    return {"scan_s": scan, "compute_s": compute, "store_s": whole, "populate_s": max(0.0, whole - compute), "bytes": stored_size(pub.spark, path)}


def scanned_rows(df: DataFrame) -> int:
    """Rows that the scans of a plan gave out, from the executed plan's metrics."""
    run_plan = df._jdf.queryExecution().executedPlan()
    df._jdf.queryExecution().toRdd().count()
    todo, total = [run_plan], 0
    while todo:
        p = todo.pop()
        if p.nodeName().startswith("AdaptiveSparkPlan"):
            p = p.executedPlan()
        name = p.nodeName()
        if "QueryStage" in name:
            todo.append(p.plan())
            continue
        if name.startswith("Scan"):
            metric = p.metrics().get("numOutputRows")
            total += metric.get().value() if metric.isDefined() else 0
        children = p.children()
        todo += [children.apply(i) for i in range(children.size())]
    return total
