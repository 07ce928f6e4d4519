"""Maintenance on a stream equals the batch build."""

from pyspark.sql import functions as F

from keyloom.operators.maintain import pairs_of
from keyloom.sources import catalog
from keyloom.streaming.maintain import first_seen, index_stream, keyword_counts, keyword_sessions, read_index


def test_stream_equals_batch(spark, small, tmp_path):
    pub = catalog.activity(spark, small)
    raw = spark.read.parquet(f"{small}/events.parquet")
    parts = [raw.where(F.pmod("event_id", F.lit(3)) == i) for i in range(3)]
    base = catalog.Publication("activity", spark, small, [c for c in pub.columns if c.column != "props_k"], pub.keys)
    source, index = f"file://{tmp_path}/in", f"file://{tmp_path}/index"
    for i, part in enumerate(parts):
        part.coalesce(1).write.mode("append").parquet(source)
        index_stream(base, "events", source, index, f"file://{tmp_path}/ck").awaitTermination()
        assert i >= 0
    got = read_index(base, index).select("h", "col_id")
    want = pairs_of(base, "events", raw)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_monitoring(spark, small):
    events = spark.read.parquet(f"{small}/events.parquet")
    n = events.count()
    assert keyword_counts(events, "ts", "event_type").agg(F.sum("n")).first()[0] == n
    assert keyword_sessions(events, "ts", "event_type").agg(F.sum("n")).first()[0] == n
    assert first_seen(events, "ts", "event_type").columns[-1] == "h"
