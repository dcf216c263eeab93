"""Feature vectors of pairs: the name score beside distance, shared visitors and equal attributes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def build(pairs: DataFrame, places: DataFrame, checkins: DataFrame | None = None, x: str = "lat_m", y: str = "lon_m") -> DataFrame:
    """pairs (id1, id2, score) with features: name_score, dist, shared_users, phone_eq, addr_eq (null where unknown)."""
    has = lambda c: F.col(c) if c in places.columns else F.lit(None).cast("string")
    side = lambda i: places.select(F.col("place_id").alias(f"id{i}"), F.col(x).alias(f"x{i}"), F.col(y).alias(f"y{i}"), has("phone").alias(f"p{i}"), has("address").alias(f"a{i}"))
    rows = pairs.join(side(1), "id1").join(side(2), "id2")
    if checkins is not None:
        visits = checkins.select("place_id", "uid").distinct()
        shared = (rows.select("id1", "id2").join(visits.withColumnsRenamed({"place_id": "id1"}), "id1").join(visits.withColumnsRenamed({"place_id": "id2"}), ["id2", "uid"])
                  .groupBy("id1", "id2").agg(F.count("*").alias("shared_users")))
        rows = rows.join(shared, ["id1", "id2"], "left").withColumn("shared_users", F.coalesce("shared_users", F.lit(0).cast("long")))
    else:
        rows = rows.withColumn("shared_users", F.lit(0).cast("long"))
    dist = F.greatest(F.abs(F.col("x1") - F.col("x2")), F.abs(F.col("y1") - F.col("y2"))).cast("double")
    vector = F.struct(F.col("score").alias("name_score"), dist.alias("dist"), "shared_users", (F.col("p1") == F.col("p2")).alias("phone_eq"), (F.col("a1") == F.col("a2")).alias("addr_eq"))
    return rows.select("id1", "id2", vector.alias("features"))
