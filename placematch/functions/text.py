"""Names as words: a sorted set for learning and set matching, a sequence for edits."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What separates words: everything but letters and digits.
SEPARATORS = r"[^\p{L}\p{N}]+"


def token_seq(name: Column) -> Column:
    """Words in order, repeats kept; lower case. A null name has none."""
    return F.filter(F.split(F.lower(F.coalesce(name, F.lit(""))), SEPARATORS), lambda w: w != "")


def token_set(name: Column) -> Column:
    """Distinct words, sorted."""
    return F.array_sort(F.array_distinct(token_seq(name)))


def vocabulary(places: DataFrame, tokens: str = "tokens_set") -> DataFrame:
    """(word, df): in how many places each word occurs."""
    return places.select(F.explode(tokens).alias("word")).groupBy("word").agg(F.count("*").alias("df"))


def initials(words: Column) -> Column:
    return F.array_join(F.transform(words, lambda w: F.substring(w, 1, 1)), "")
