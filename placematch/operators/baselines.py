"""The baselines: document frequency of words, edit distance and TF-IDF cosine of names."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.functions.text import vocabulary


def idf_words(places: DataFrame, threshold: float | None = None) -> DataFrame:
    """(word, df, idf[, descriptive]): a word is descriptive if it occurs in more than threshold places."""
    df = vocabulary(places)
    n = F.broadcast(places.agg(F.count("*").alias("n")))
    out = df.crossJoin(n).select("word", "df", F.ln(F.col("n") / F.col("df")).alias("idf"))
    return out if threshold is None else out.withColumn("descriptive", F.col("df") > threshold)


def _names(pairs: DataFrame, places: DataFrame, column: str = "name") -> DataFrame:
    one = places.select(F.col("place_id").alias("id1"), F.col(column).alias("x1"))
    two = places.select(F.col("place_id").alias("id2"), F.col(column).alias("x2"))
    return pairs.join(one, "id1").join(two, "id2")


def edit(pairs: DataFrame, places: DataFrame, normalised: bool = False) -> DataFrame:
    """pairs with score: minus the Levenshtein distance of the names, or 1 - distance / longer length."""
    rows = _names(pairs, places)
    d = F.levenshtein("x1", "x2")
    longest = F.greatest(F.length("x1"), F.length("x2"))
    score = F.when(longest > 0, 1 - d / longest).otherwise(1.0) if normalised else (0 - d).cast("double")
    return rows.withColumn("score", score).drop("x1", "x2")


def tfidf_vectors(places: DataFrame, ids: DataFrame | None = None) -> DataFrame:
    """(place_id, words, norm): words are (word, weight), weight = idf = ln(N / df) as tf is 1 on word sets. ids: the
    places whose vectors are wanted; frequencies are of all places."""
    idf = idf_words(places).select("word", "idf")
    wanted = places if ids is None else places.join(ids, "place_id", "left_semi")
    rows = wanted.select("place_id", F.explode("tokens_set").alias("word")).join(idf, "word")
    return rows.groupBy("place_id").agg(F.collect_list(F.struct("word", F.col("idf").alias("c"))).alias("words"), F.sqrt(F.sum(F.col("idf") * F.col("idf"))).alias("norm"))


def tfidf(pairs: DataFrame, places: DataFrame) -> DataFrame:
    """pairs with score: the cosine of the idf-weighted word sets; 0 where a name has no weight."""
    v = tfidf_vectors(places, pairs.select(F.explode(F.array("id1", "id2")).alias("place_id")).distinct())
    one = v.select(F.col("place_id").alias("id1"), F.col("words").alias("w1"), F.col("norm").alias("n1"))
    two = v.select(F.col("place_id").alias("id2"), F.map_from_entries("words").alias("w2"), F.col("norm").alias("n2"))
    dot = F.aggregate("w1", F.lit(0.0), lambda acc, x: acc + x["c"] * F.coalesce(F.try_element_at(F.col("w2"), x["word"]), F.lit(0.0)))
    score = F.when((F.col("n1") > 0) & (F.col("n2") > 0), dot / (F.col("n1") * F.col("n2"))).otherwise(0.0)
    return pairs.join(one, "id1", "left").join(two, "id2", "left").withColumn("score", F.coalesce(score, F.lit(0.0))).drop("w1", "w2", "n1", "n2")
