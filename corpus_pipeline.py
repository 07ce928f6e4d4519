"""From raw documents to token ids: language, near duplicates, benchmark passages, personal data, encoding."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyloom.llm.common import workspace
from keyloom.llm.decontamination import mark_leaks
from keyloom.llm.language_id import UNKNOWN, fit, predicted
from keyloom.llm.lexicon_bpe import compile_lexicon, encode_columns
from keyloom.llm.private_spans import private_columns
from keyloom.llm.shingle_join import one_of_each

#: The score from which the language stage trusts the network more than a label.
SURE = 0.8


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has a language. A missing label is filled in, one that the network contradicts with a score of
    SURE or more is replaced. Null texts and texts without a letter go."""
    found = predicted(docs, fit(docs), keep=tuple(docs.columns), flat=False).where(F.col("lang_pred") != UNKNOWN)
    named = F.when(F.col("kept.lang").isNull() | (F.col("score") >= SURE), F.col("lang_pred")).otherwise(F.col("kept.lang"))
    return found.select(*[named.alias(c) if c == "lang" else F.col(f"kept.`{c}`").alias(c) for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group that shingles of five words with a similarity of 0.8 or more link, that of the least doc_id."""
    return one_of_each(docs, size=5, ratio=(80, 100))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of the benchmark."""
    found = mark_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), keep=tuple(docs.columns), flat=False)
    return found.where("n_leaks = 0").select("kept.*")


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, each span of personal data replaced by its kind."""
    found = private_columns(docs, keep=tuple(docs.columns), flat=False)
    new = {"text": F.col("redacted"), "n_chars": F.length("redacted").cast("long")}
    return found.select(*[new.get(c, F.col(f"kept.`{c}`")).alias(c) for c in docs.columns])


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source and the token ids of every document, with checksums of the ids and of the decoded text."""
    from keyloom import _tokenizer_assets

    vocabulary = _tokenizer_assets.path("word_bpe_49k.json")
    found = encode_columns(docs, vocabulary, compile_lexicon(docs, vocabulary), keep=["doc_id", "lang", "source"], ids=True)
    return found.drop("decoded")


STAGES = [
    ("language_id", language),
    ("ngram_jaccard_join", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("bpe_encoding", encoding),
]

#: No stage can be told in SQL; tests hold each against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents; each result is written to the shared folder and read again as the next one's input."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = workspace(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
