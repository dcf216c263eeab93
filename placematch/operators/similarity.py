"""The probability that two places have the same core words, over word sets, as one column expression."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def same_core_column(left: Column, right: Column) -> Column:
    """left, right: arrays of (word, c), words distinct. Words of one side only must be background; a shared word is
    core in both or in neither. The factors multiply in any order, so two folds over the arrays give the product."""
    held = F.map_from_entries(right)
    mine = F.transform(left, lambda x: x["word"])

    def factor(acc, x):
        other = F.try_element_at(held, x["word"])
        return acc * F.when(other.isNull(), 1 - x["c"]).otherwise(x["c"] * other + (1 - x["c"]) * (1 - other))

    one = F.lit(1.0)
    return F.aggregate(left, one, factor) * F.aggregate(F.filter(right, lambda y: ~F.array_contains(mine, y["word"])), one, lambda acc, y: acc * (1 - y["c"]))


def with_profiles(pairs: DataFrame, profiles: DataFrame) -> DataFrame:
    """pairs (id1, id2, ...) with left and right, the two places' words and probabilities."""
    one = profiles.select(F.col("place_id").alias("id1"), F.col("words").alias("left"))
    two = profiles.select(F.col("place_id").alias("id2"), F.col("words").alias("right"))
    return pairs.join(one, "id1").join(two, "id2")


def same_core(pairs: DataFrame, profiles: DataFrame) -> DataFrame:
    """pairs with score, by the closed form over word sets."""
    return with_profiles(pairs, profiles).withColumn("score", same_core_column(F.col("left"), F.col("right"))).drop("left", "right")


def decide(scored: DataFrame, theta: float) -> DataFrame:
    return scored.withColumn("match", F.col("score") >= theta)
