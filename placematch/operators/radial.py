"""A term's map as a centre with power-law decay: the model that spans without a centre do not fit."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def counts(places: DataFrame, terms: list[str], cell: int, x: str = "lat_m", y: str = "lon_m") -> DataFrame:
    """(term, gx, gy, n, k): places of each cell and those whose name has the term; cells are few by the grid's size."""
    cells = places.select(F.floor(F.col(x) / cell).cast("int").alias("gx"), F.floor(F.col(y) / cell).cast("int").alias("gy"), "tokens_set")
    out = cells.select("gx", "gy", F.explode(F.array(*[F.struct(F.lit(t).alias("term"), F.array_contains("tokens_set", t).cast("long").alias("k")) for t in terms])).alias("x"))
    return out.groupBy("x.term", "gx", "gy").agg(F.count("*").alias("n"), F.sum("x.k").alias("k"))


def fit(places: DataFrame, terms: list[str], cell: int, alphas=(0.0, 0.5, 1.0, 2.0), peaks=(0.01, 0.05, 0.2, 0.5, 0.9), x: str = "lat_m", y: str = "lon_m") -> DataFrame:
    """(term, cx, cy, peak, alpha, loglik): the likeliest centre cell, peak and decay of each term, where a place at
    distance d cells has the term with probability peak * max(d, 1) ** -alpha. The centre grid is the occupied cells."""
    spark = places.sparkSession
    cells = counts(places, terms, cell, x, y)
    grid = spark.createDataFrame([(float(a), float(p)) for a in alphas for p in peaks], "alpha double, peak double")
    centres = cells.select("term", F.col("gx").alias("cx"), F.col("gy").alias("cy")).distinct()
    rows = cells.join(centres, "term").crossJoin(F.broadcast(grid))
    d = F.greatest(F.sqrt(F.pow(F.col("gx") - F.col("cx"), 2) + F.pow(F.col("gy") - F.col("cy"), 2)), F.lit(1.0))
    p = F.col("peak") * F.pow(d, -F.col("alpha"))
    ll = F.sum(F.col("k") * F.ln(p) + (F.col("n") - F.col("k")) * F.ln(1 - p))
    scored = rows.groupBy("term", "cx", "cy", "alpha", "peak").agg(F.round(ll, 6).alias("loglik"))
    by = Window.partitionBy("term").orderBy(F.desc("loglik"), "cx", "cy", "alpha", "peak")
    return scored.withColumn("r", F.row_number().over(by)).where("r = 1").drop("r")
