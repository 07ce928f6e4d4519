import numpy as np
import pyarrow as pa

from keyloom.llm import importance_sampling as s
from keyloom.llm.common import documents


def test_largest_is_sorted_head(spark):
    rng = np.random.default_rng(1)
    values = [(i, float(v)) for i, v in enumerate(rng.integers(0, 50, 3000))] + [(5000 + i, float(v) * 1e6) for i, v in enumerate(rng.normal(size=500))]
    df = spark.createDataFrame(values, "doc_id long, noisy double")
    for k in (0, 1, 37, 1500, 3499, 3500, 9999):
        want = sorted(values, key=lambda r: (-r[1], r[0]))[:k]
        assert sorted((r["doc_id"], r["noisy"]) for r in s.largest(df, k, bins=8, small=16).collect()) == sorted(want)


def test_buckets_stay_in_their_row():
    column = pa.array(["a b c", None, "", "d", "a b"])
    bucket, start = s.buckets_of(column)
    assert np.diff(start).tolist() == [5, 0, 0, 1, 3]
    assert sorted(bucket[:5].tolist())[:2] and set(bucket[6:].tolist()) <= set(bucket[:5].tolist())


def test_edge_cases(spark, docs, none):
    labels = spark.createDataFrame([(3, 1, 0), (4, 0, 0), (6, 1, 1), (99, 1, 0), (None, 1, 0), (5, None, None)], "doc_id long, quality int, toxic int")
    assert s.resample(docs, labels, share=1.0).count() == docs.count()
    assert s.resample(docs, labels, share=0.5).count() == round(docs.count() / 2)
    assert s.resample(docs, labels.limit(0)).count() == docs.count()
    assert s.resample(none, labels).count() == 0


def test_sample_prefers_the_target(spark, middle):
    labels = spark.read.parquet(f"{middle}/labels.parquet")
    got = s.resample(documents(spark, middle), labels)
    again = s.resample(documents(spark, middle), labels)
    ids = {r["doc_id"] for r in got.collect()}
    assert ids == {r["doc_id"] for r in again.collect()}
    share = lambda q: np.mean([r["doc_id"] in ids for r in labels.where(q).collect()])
    assert share("quality = 1 and toxic = 0") > 0.8
    assert share("quality = 0") < 0.3
    assert share("quality = 1 and toxic = 1") < share("quality = 1 and toxic = 0")


def test_gumbel_draws_by_weight():
    """With noise from the same distribution, the chance to be first is the weight's share."""
    rng = np.random.default_rng(0)
    weights = np.array([1.0, 2.0, 7.0])
    wins = np.bincount((np.log(weights) - np.log(-np.log(rng.random((20_000, 3))))).argmax(1), minlength=3) / 20_000
    assert np.abs(wins - weights / 10).max() < 0.02
