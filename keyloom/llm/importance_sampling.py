"""Quality by importance resampling: hashed n-gram models of target and raw text, and a Gumbel top-k sample.

A text's weight is the ratio of its probability under the two models. Adding Gumbel noise to the logarithm of the weight
and taking the k largest draws k texts without replacement with chances in proportion to the weights.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, documents, mix, slices, word_hashes, written

#: Half of the buckets are for words, half for pairs of neighbouring words.
BUCKETS = 1 << 16
#: The target model is drawn to the raw one as if it had seen this many more n-grams of raw text for each bucket.
SHRINK = 1.0
SEED = 20_240_611


def buckets_of(column: pa.Array, buckets: int = BUCKETS) -> tuple[np.ndarray, np.ndarray]:
    """(bucket of every n-gram, n-grams before each row): a row's words, then its pairs of words."""
    word, before = word_hashes(column)
    half = U64(buckets // 2)
    one = (word % half).astype(np.int64)
    with np.errstate(over="ignore"):
        two = (mix(word[:-1] * U64(0xD1342543DE82EF95) + word[1:]) % half).astype(np.int64) + buckets // 2 if len(word) > 1 else np.zeros(0, np.int64)
    inside = np.ones(len(two), bool)
    border = before[1:-1] - 1
    inside[border[(border >= 0) & (border < len(two))]] = False
    row = np.repeat(np.arange(len(before) - 1), np.diff(before))
    owner = np.concatenate([row, row[:-1][inside] if len(row) else row])
    bucket = np.concatenate([one, two[inside]])
    order = np.argsort(owner, kind="stable")
    return bucket[order], np.searchsorted(owner[order], np.arange(len(before)))


def bucket_counts(marked: DataFrame, buckets: int = BUCKETS) -> tuple[np.ndarray, np.ndarray]:
    """n-grams in each bucket, of all texts and of those with target = true; marked: (text, target)."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
        for batch in slices(batches):
            bucket, start = buckets_of(batch.column("text"), buckets)
            raw += np.bincount(bucket, minlength=buckets)
            mark = np.repeat(np.asarray(batch.column("target").fill_null(False)).astype(bool), np.diff(start))
            target += np.bincount(bucket[mark], minlength=buckets)
        some = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(raw[some]), pa.array(target[some])], ["bucket", "raw", "target"])

    sums = marked.mapInArrow(task, "bucket int, raw long, target long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).toArrow()
    raw, target = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
    at = sums.column("bucket").to_numpy()
    raw[at], target[at] = sums.column("raw").to_numpy(), sums.column("target").to_numpy()
    return raw, target


def log_weights(row: np.ndarray, bucket: np.ndarray, n: np.ndarray, rows: int, raw: np.ndarray, target: np.ndarray, in_target: bool) -> np.ndarray:
    """log(target probability / raw probability) of each row under models that have not seen that row; 0.0 without n-grams.

    row, bucket, n: how often a row has an n-gram of a bucket. in_target: whether the rows are in the target."""
    size = np.bincount(row, n, rows)
    more = SHRINK * len(raw)
    p = (raw[bucket] - n + 1.0) / (raw.sum() - size[row] + len(raw))
    own = n if in_target else 0
    q = (np.maximum(target[bucket] - own, 0) + more * p) / (np.maximum(target.sum() - (size[row] if in_target else 0), 0) + more)
    return np.bincount(row, n * np.log(q / p), rows).astype(float)  # of no n-grams at all, bincount makes whole numbers


def weighted(docs: DataFrame, raw: np.ndarray, target: np.ndarray, good: DataFrame, key: str = "doc_id", text: str = "text", seed: int = SEED) -> DataFrame:
    """key, n_grams, log_weight and noisy (log_weight plus Gumbel noise, drawn from a hash of key and seed).

    good: (key, target). A null or empty text has no n-grams and log weight 0."""
    shared = docs.sparkSession.sparkContext.broadcast((raw, target))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = shared.value
        for batch in slices(batches):
            bucket, start = buckets_of(batch.column("text"), len(raw))
            rows = len(start) - 1
            code, n = np.unique(np.repeat(np.arange(rows), np.diff(start)) * len(raw) + bucket, return_counts=True)
            both = [np.round(log_weights(code // len(raw), code % len(raw), n, rows, raw, target, own), 9) for own in (True, False)]
            yield pa.RecordBatch.from_arrays([batch.column("key"), pa.array(np.diff(start)), *map(pa.array, both)], ["key", "n_grams", "as_target", "as_raw"])

    source = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    kind = source.schema["key"].dataType.simpleString()
    out = source.mapInArrow(task, f"key {kind}, n_grams long, as_target double, as_raw double").withColumnRenamed("key", key).join(good, key, "left")
    uniform = (F.shiftrightunsigned(F.xxhash64(F.col(key).cast("string"), F.lit(seed)), 11).cast("double") + 0.5) / F.lit(float(1 << 53))
    out = out.withColumn("log_weight", F.when(F.col("target"), F.col("as_target")).otherwise(F.col("as_raw")))
    return out.select(key, "n_grams", "log_weight", (F.col("log_weight") - F.log(-F.log(uniform))).alias("noisy"))


def largest(rows: DataFrame, k: int, value: str = "noisy", tie: str = "doc_id", bins: int = 4096, small: int = 4096) -> DataFrame:
    """The k rows of largest value (then least tie). Counts in ever finer bins find the place of the k-th; only what shares its bin is sorted."""
    n, low, high = rows.agg(F.count("*"), F.min(value), F.max(value)).first()
    if k >= n:
        return rows
    if k <= 0:
        return rows.limit(0)
    left, inside, lowest = k, n, low
    while inside > small and low < high:
        width = (high - low) / bins
        place = F.least(F.floor((F.col(value) - low) / width), F.lit(bins - 1)).cast("int")
        within = rows.where((F.col(value) >= low) & (F.col(value) <= high))
        got = within.groupBy(place.alias("bin")).agg(F.count("*").alias("n"), F.min(value).alias("low"), F.max(value).alias("high")).collect()
        for r in sorted(got, key=lambda r: -r["bin"]):
            if r["n"] >= left:
                break
            left -= r["n"]
        if r["n"] == inside:
            break
        inside, low, high = r["n"], r["low"], r["high"]
    above = rows.where(F.col(value) > high)
    if left == inside:
        return rows.where(F.col(value) >= low)
    edge = rows.where((F.col(value) >= low) & (F.col(value) <= high)).orderBy(F.desc(value), tie).limit(left)
    return above.unionByName(edge)


def resample(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", share: float | None = None) -> DataFrame:
    """A sample of share * rows texts (default: the labelled texts' share of good, harmless ones).

    labels: (doc_id, quality, toxic); the target are texts labelled quality 1 and toxic 0. A text that is labelled
    several times is in the target if all its labels say so. Null, empty and wordless texts have log weight 0 and are
    drawn like any other; rows without a key belong to no label; ties of noise go to the least key. Without rows the
    sample is empty, without labels it is everything."""
    good = labels.groupBy(F.col("doc_id").alias(key)).agg(F.min(F.coalesce(F.col("quality") == 1, F.lit(False)) & F.coalesce(F.col("toxic") == 0, F.lit(False))).alias("target"))
    if share is None:
        share = good.agg(F.avg(F.col("target").cast("int"))).first()[0]
        share = 1.0 if share is None else float(share)
    raw, target = bucket_counts(docs.select(key, text).join(good.hint("merge"), key, "left").select(F.col(text).alias("text"), "target"))
    rows = written(weighted(docs, raw, target, good, key, text), "weighted")
    return largest(rows, round(share * rows.count()), tie=key)


def op3_importance_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return resample(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))
