"""Probability that a word is core: of a word alone, of a word in a place, and the core words that follow."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placematch.operators.em import Model, with_background


def core_prob(c: Column, b: Column, alpha: float, floor: float) -> Column:
    """alpha c / (alpha c + (1 - alpha) b), both floored; exact at alpha 0 and 1."""
    core, back = alpha * F.greatest(c, F.lit(floor)), (1 - alpha) * F.greatest(b, F.lit(floor))
    return core / (core + back)


def word_core(model: Model, alpha: float = 0.5) -> DataFrame:
    """(word, p): without context."""
    return model.words.select("word", core_prob(F.col("c"), F.col("b"), alpha, model.floor).alias("p"))


def place_core(places: DataFrame, model: Model, alpha: float = 0.5, tokens: str = "tokens_set") -> DataFrame:
    """(place_id, pos, word, p): each word of each place, in the background of the place's tile. Words that the model
    has not seen have even odds of the floor, so p is alpha."""
    rows = places.select("place_id", F.col("tile").cast("string").alias("tile"), F.posexplode(tokens).alias("pos", "word"))
    known = with_background(rows, model, unseen=True)
    p = F.when(F.col("c").isNull(), F.lit(float(alpha))).otherwise(core_prob(F.col("c"), F.col("bl"), alpha, model.floor))
    return known.select("place_id", "pos", "word", p.alias("p"))


def core_set(place_words: DataFrame, rule: str = "threshold") -> DataFrame:
    """(place_id, core): words with p of a half or more, sorted; or the one with the highest p (ties: first by name)."""
    if rule == "argmax":
        top = Window.partitionBy("place_id").orderBy(F.desc("p"), "word")
        return place_words.withColumn("at", F.row_number().over(top)).where("at = 1").select("place_id", F.array("word").alias("core"))
    return place_words.groupBy("place_id").agg(F.array_sort(F.collect_set(F.when(F.col("p") >= 0.5, F.col("word")))).alias("core"))


def name_cores(tokens: DataFrame, models: dict[str, Model]) -> DataFrame:
    """(sig, <name>...): the core set by threshold of each name of a token table under each model, in one pass: a word's
    parameters under all models are one row, and so are those of a tile and a word."""
    words = tiles = known = None
    both = lambda x, y, on: y if x is None else x.join(y, on, "full")
    for n, m in models.items():
        words = both(words, m.words.select("word", F.col("c").alias(f"c_{n}"), F.col("b").alias(f"b_{n}")), ["word"])
        if m.tiles is not None and m.lam:
            tiles = both(tiles, m.tiles.select("tile", "word", F.col("ml").alias(f"ml_{n}")), ["tile", "word"])
            known = both(known, m.tiles.select("tile").distinct().withColumn(f"known_{n}", F.lit(True)), ["tile"])
    rows = tokens.join(words, "word", "left")
    if tiles is not None:
        rows = rows.join(tiles, ["tile", "word"], "left").join(known, "tile", "left")
    chosen = []
    for n, m in models.items():
        c, b = F.col(f"c_{n}"), F.col(f"b_{n}")
        if m.tiles is not None and m.lam:
            b = F.when(F.col(f"known_{n}"), m.lam * F.coalesce(f"ml_{n}", F.lit(0.0)) + (1 - m.lam) * b).otherwise(b)
        p = F.when(c.isNull(), F.lit(0.5)).otherwise(core_prob(c, b, 0.5, m.floor))
        chosen.append(F.array_sort(F.collect_set(F.when(p >= 0.5, F.col("word")))).alias(n))
    return rows.groupBy("sig").agg(*chosen)


def profile(place_words: DataFrame) -> DataFrame:
    """(place_id, words): the place's words with their probabilities, in order."""
    return place_words.groupBy("place_id").agg(F.array_sort(F.collect_list(F.struct("pos", "word", F.col("p").alias("c")))).alias("w")).select("place_id", F.transform("w", lambda x: F.struct(x["word"].alias("word"), x["c"].alias("c"))).alias("words"))
