"""Functions that need Python: a stemmer for several languages and a tokenising table function."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

ENDINGS = {"en": ("edly", "ing", "ies", "ed", "ly", "es", "s"), "de": ("ungen", "ung", "en", "er", "es", "e", "n"), "fr": ("ements", "ement", "ions", "ion", "es", "s"), "es": ("aciones", "ación", "mente", "os", "as", "es", "s")}


def stemmer(lang: str = "en", shortest: int = 3):
    """A vectorised function that takes the longest known ending off words that stay long enough."""
    pattern = re.compile("(?:" + "|".join(sorted(ENDINGS[lang], key=len, reverse=True)) + ")$")

    @F.pandas_udf("string")
    def stem(words: pd.Series) -> pd.Series:
        def one(w):
            if w is None:
                return None
            m = pattern.search(w, shortest)
            return w[: m.start()] if m else w

        return words.map(one)

    return stem


@F.udtf(returnType="token string, place int")
class Tokens:
    """tokens(text): a row a word, for use in SQL."""

    def eval(self, text: str):
        place = 0
        for word in re.split(r"[^\w]+|_", (text or "").lower()):
            if word:
                yield word, place
                place += 1


def register(spark: SparkSession, name: str = "tokens") -> None:
    spark.udtf.register(name, Tokens)
