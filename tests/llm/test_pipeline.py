import corpus_pipeline
from keyloom.llm.decontamination import Patterns, leaks_in, lowered
from keyloom.llm.private_spans import find_spans, redacted, trained

from .conftest import made
from .test_shingle_join import brute


def test_stages_one_by_one(spark, docs, nasty, tmp_path):
    spark.createDataFrame([(1, "more " * 8 + "the one and only passage")], "item_id long, text string").write.parquet(f"file://{tmp_path}/benchmark.parquet")
    sf = f"file://{tmp_path}"
    language = corpus_pipeline.language(spark, docs, sf)
    assert language.columns == docs.columns
    assert {0, 1, 2, 8}.isdisjoint({r["doc_id"] for r in language.collect()})
    for name, stage in corpus_pipeline.STAGES[1:]:
        out = stage(spark, docs, sf)
        rows = out.collect()
        if name == "decontamination":
            assert len(rows) == len(nasty)
        if name == "personal_data":
            assert out.columns == docs.columns and len(rows) == len(nasty)
            field = trained()
            assert sorted(str(r["text"]) for r in rows) == sorted(str(redacted(t, find_spans(t, field)[1])) if t else str(t) for _, t in nasty)
        if name == "bpe_encoding":
            assert len(rows) == len(nasty) and all(len(r["token_ids"]) == r["n_tokens"] for r in rows)


def test_near_duplicates(spark, nasty):
    rows = [r for r in nasty if r[0] is not None]
    kept = corpus_pipeline.near_duplicates(spark, made(spark, rows), "").collect()
    want = {c for d, n, c in brute(rows, 5, 80, 100) if n}
    assert {r["doc_id"] for r in kept if r["text"] and r["text"].strip()} == want


def test_run(spark, small):
    out = corpus_pipeline.run(spark, small)
    ids = [r["doc_id"] for r in out.select("doc_id").collect()]
    source = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    items = spark.read.parquet(f"{small}/benchmark.parquet").collect()
    patterns = Patterns([r["item_id"] for r in items], [lowered(r["text"]) for r in items])
    leaks = {i for i, hits in zip(source, leaks_in(list(source.values()), patterns)) if hits}
    least = {c for _, n, c in brute(list(source.items()), 5, 80, 100)}
    assert len(ids) == len(set(ids)) and set(ids) <= least - leaks
    assert len(least - leaks - set(ids)) <= 2  # documents without a language


def test_empty(spark, none, tmp_path):
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"file://{tmp_path}/benchmark.parquet")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, f"file://{tmp_path}").count() == 0


def test_stage_list():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "ngram_jaccard_join", "decontamination", "personal_data", "bpe_encoding"]


def test_language_prediction_counts(spark, middle):
    """A planted label that contradicts its text is replaced, a missing one is filled in, junk without a letter goes."""
    docs = spark.read.parquet(f"{middle}/documents.parquet")
    texts = {r["lang"]: r["text"] for r in docs.where("length(text) between 2000 and 4000").orderBy("doc_id").collect()}
    planted = [(10_000_001, texts["fr"], "de", "src0", 1), (10_000_002, texts["es"], None, "src0", 1), (10_000_003, "## 77 %% == 0193 " * 40, "en", "src0", 1)]
    rows = corpus_pipeline.language(spark, docs.unionByName(spark.createDataFrame(planted, docs.schema)), middle).collect()
    lang = {r["doc_id"]: r["lang"] for r in rows}
    assert lang[10_000_001] == "fr" and lang[10_000_002] == "es" and 10_000_003 not in lang
    source = {r["doc_id"]: r["lang"] for r in docs.collect()}
    assert set(lang) - {10_000_001, 10_000_002} == set(source)
    assert sum(lang[i] != v for i, v in source.items()) <= 5  # very short texts
