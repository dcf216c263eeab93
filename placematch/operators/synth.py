"""Names drawn from the generative model: one core word, a number of background words, all from given distributions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def cumulative(dist: DataFrame, value: str, p: str) -> DataFrame:
    """(value, low, high): each value's slice of [0, 1)."""
    rows = dist.select(F.col(value).alias("value"), F.col(p).alias("p")).where("p > 0")
    by = Window.orderBy("value")  # a distribution over words that is given by hand or learned on samples
    return rows.withColumn("high", F.sum("p").over(by)).withColumn("low", F.col("high") - F.col("p")).drop("p")


def draw(rows: DataFrame, u: str, slices: DataFrame, out: str) -> DataFrame:
    """rows with the value in whose slice u lies; slices are a broadcast table and the last one is closed."""
    top = slices.agg(F.max("high").alias("top"))
    s = slices.crossJoin(top)
    return rows.join(F.broadcast(s), (F.col(u) * F.col("top") >= F.col("low")) & (F.col(u) * F.col("top") < F.col("high"))).withColumnRenamed("value", out).drop("low", "high", "top")


def sample_names(spark: SparkSession, core: DataFrame, back: DataFrame, k_dist: dict[int, float], n: int, seed: int = 1) -> DataFrame:
    """(place_id, name, core, tokens_set): n names. core: (word, c), back: (word, b); k_dist: probability of each number
    of background words."""
    ks = spark.createDataFrame([(int(k), float(p)) for k, p in k_dist.items()], "k int, p double")
    rows = spark.range(n).withColumnRenamed("id", "place_id").withColumns({"u": F.rand(seed), "v": F.rand(seed + 1)})
    rows = draw(rows, "u", cumulative(core, "word", "c"), "core").drop("u")
    rows = draw(rows, "v", cumulative(ks, "k", "p"), "k").drop("v")
    places = rows.select("place_id", "core", F.col("k").cast("int").alias("k"))
    slots = places.where("k > 0").withColumn("slot", F.explode(F.sequence(F.lit(1), F.col("k")))).withColumn("u", (F.pmod(F.xxhash64("place_id", "slot", F.lit(seed)), F.lit(1 << 40)) + 0.5) / float(1 << 40))
    words = draw(slots, "u", cumulative(back, "word", "b"), "word").groupBy("place_id").agg(F.collect_list("word").alias("back"))
    named = places.join(words, "place_id", "left").withColumn("words", F.concat(F.array("core"), F.coalesce("back", F.array().cast("array<string>"))))
    return named.select("place_id", F.array_join("words", " ").alias("name"), "core", F.array_sort(F.array_distinct("words")).alias("tokens_set"), F.col("words").alias("tokens_seq"))
