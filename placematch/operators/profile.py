"""How complete the places are, and how check-ins are scattered over copies."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def coverage(places: DataFrame, columns: list[str]) -> DataFrame:
    """(attribute, share): the share of places that have each attribute."""
    shares = places.agg(*[F.avg(F.col(c).isNotNull().cast("double")).alias(c) for c in columns])
    return shares.select(F.explode(F.array(*[F.struct(F.lit(c).alias("attribute"), F.col(c).alias("share")) for c in columns])).alias("x")).select("x.*")


def fragmentation(checkins: DataFrame, groups: DataFrame) -> DataFrame:
    """(component, visits, copies, top_share): how a group's check-ins fall on its copies. groups: (place_id, component)."""
    per = checkins.groupBy("place_id").agg(F.count("*").alias("n")).join(groups, "place_id")
    return per.groupBy("component").agg(F.sum("n").alias("visits"), F.count("*").alias("copies"), (F.max("n") / F.sum("n")).alias("top_share"))
