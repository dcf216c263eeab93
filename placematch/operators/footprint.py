"""Where on the map a phrase occurs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def density(places: DataFrame, phrase: str, tile: str = "tile") -> DataFrame:
    """(tile, n): places of each tile whose name holds the words of the phrase in order."""
    words = phrase.lower().split()
    padded = F.concat(F.lit(" "), F.array_join("tokens_seq", " "), F.lit(" "))
    return places.where(F.contains(padded, F.lit(f" {' '.join(words)} "))).groupBy(tile).agg(F.count("*").alias("n"))


def concentration(places: DataFrame, tile: str = "tile") -> DataFrame:
    """(word, n, tiles, top_share): how many tiles a word occurs in, and the share of its places in its main tile."""
    by = places.select(tile, F.explode("tokens_set").alias("word")).groupBy("word", tile).agg(F.count("*").alias("n"))
    return by.groupBy("word").agg(F.sum("n").alias("n"), F.count("*").alias("tiles"), (F.max("n") / F.sum("n")).alias("top_share"))
