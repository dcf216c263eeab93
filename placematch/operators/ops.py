"""The store's three operations: create, search, check in; and searches that fail."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.functions.text import token_set


def create(places: DataFrame, new: DataFrame) -> DataFrame:
    """The places with new rows; columns that a new place lacks are null."""
    return places.unionByName(new, allowMissingColumns=True)


def checkin(log: DataFrame, new: DataFrame) -> DataFrame:
    return log.unionByName(new, allowMissingColumns=True)


def search(places: DataFrame, checkins: DataFrame, x: int, y: int, radius: int, name: str | None = None, k: int = 10, lat: str = "lat_m", lon: str = "lon_m") -> DataFrame:
    """The k best places within radius (per axis): by shared words with the name, if there is one, then by check-ins,
    then by id. Without a name: the popular places near the user. The position filter reaches the scan."""
    near = places.where(F.col(lat).between(x - radius, x + radius) & F.col(lon).between(y - radius, y + radius))
    if name is not None:
        asked = token_set(F.lit(name))
        near = near.withColumn("shared", F.size(F.array_intersect("tokens_set", asked))).where("shared > 0")
    else:
        near = near.withColumn("shared", F.lit(0))
    popular = checkins.groupBy("place_id").agg(F.count("*").alias("visits"))
    ranked = near.join(popular, "place_id", "left").withColumn("visits", F.coalesce("visits", F.lit(0).cast("long")))
    return ranked.orderBy(F.desc("shared"), F.desc("visits"), "place_id").limit(k).select("place_id", "name", "shared", "visits")


def search_failures(wanted: DataFrame, results: DataFrame, stored: DataFrame) -> DataFrame:
    """Wanted places (query_id, place_id) that are stored but not among the results (query_id, place_id)."""
    return wanted.join(stored.select("place_id"), "place_id", "left_semi").join(results, ["query_id", "place_id"], "left_anti").select("query_id", "place_id")
