"""Unsupervised learning of core and background word distributions by expectation-maximisation on DataFrames.

Equal names of a tile are one signature with a multiplicity, as their posteriors are equal; all rounds run on the
signatures' token table. A round joins the words' parameters, takes the posterior of each word being its name's core in
logarithms with a floor (a word seen only alone has no background mass), and sums expected counts in one aggregate.
The new model is written to the shared folder each round, so plans stay small and a lost executor costs one round.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placematch.plans.store import keep

FLOOR = 1e-12


@dataclass
class Model:
    """words: (word, c, b); tiles: (tile, word, ml) or None; lam: the tile's weight in its background."""

    words: DataFrame
    tiles: DataFrame | None = None
    lam: float = 0.0
    floor: float = FLOOR
    history: list[float] = field(default_factory=list)

    def views(self, prefix: str = "model") -> None:
        """The model as temporary views for SQL."""
        self.words.createOrReplaceTempView(f"{prefix}_words")
        if self.tiles is not None:
            self.tiles.createOrReplaceTempView(f"{prefix}_tiles")


def signature(words: str):
    """The key of a name in its tile."""
    return F.unhex(F.md5(F.concat_ws("\x01", F.coalesce(F.col("tile").cast("string"), F.lit("")), F.array_join(words, "\x02"))))


def token_table(places: DataFrame, tile: bool = True, weight: str | None = None) -> DataFrame:
    """(sig, tile, word, m): distinct names (of a tile, if tile) exploded to words, m names each. Names without words are
    none. weight: how many places a row stands for."""
    region = F.col("tile").cast("string") if tile else F.lit(None).cast("string")
    m = F.sum(weight) if weight else F.count("*")
    sigs = places.where(F.size("tokens_set") > 0).groupBy(region.alias("tile"), F.col("tokens_set").alias("words")).agg(m.alias("m"))
    return keep(sigs.select(signature("words").alias("sig"), "tile", "m", F.explode("words").alias("word")), "tokens")


def uniform(tokens: DataFrame, jitter: float = 0.0) -> DataFrame:
    """Equal c and b for every word. jitter > 0 moves c by a hash of the word, which breaks symmetric starting points."""
    words = tokens.select("word").distinct()
    n = words.crossJoin(F.broadcast(words.agg(F.count("*").alias("n"))))
    noise = 1 + jitter * (F.pmod(F.xxhash64("word"), F.lit(10_007)) / 10_007.0 - 0.5)
    return n.select("word", (noise / F.col("n")).alias("c"), (F.lit(1.0) / F.col("n")).alias("b"))


def with_background(tokens: DataFrame, model: Model, unseen: bool = False) -> DataFrame:
    """Token rows with c and bl, the background probability in the row's tile (global where the tile has none). unseen:
    words that the model lacks stay, with nulls."""
    out = tokens.join(model.words, "word", "left" if unseen else "inner")
    if model.tiles is None or model.lam == 0:
        return out.withColumn("bl", F.col("b"))
    known = model.tiles.select("tile").distinct().withColumn("known", F.lit(True))
    out = out.join(model.tiles, ["tile", "word"], "left").join(known, "tile", "left")
    return out.withColumn("bl", F.when(F.col("known"), model.lam * F.coalesce("ml", F.lit(0.0)) + (1 - model.lam) * F.col("b")).otherwise(F.col("b"))).drop("ml", "known")


def e_step(tokens: DataFrame, model: Model, key: str = "sig") -> DataFrame:
    """Token rows with z: the probability that the word is the core of its name."""
    rows = with_background(tokens, model)
    by = Window.partitionBy(key)
    ratio = F.ln(F.greatest("c", F.lit(model.floor))) - F.ln(F.greatest("bl", F.lit(model.floor)))
    rows = rows.withColumn("lr", ratio).withColumn("e", F.exp(F.col("lr") - F.max("lr").over(by)))
    return rows.withColumn("z", F.col("e") / F.sum("e").over(by)).drop("lr", "e")


def counts(posterior: DataFrame) -> DataFrame:
    """(tile, word, ez, eb): expected core and background counts, from which all distributions are rolled up."""
    return posterior.groupBy("tile", "word").agg(F.sum(F.col("m") * F.col("z")).alias("ez"), F.sum(F.col("m") * (1 - F.col("z"))).alias("eb"))


def m_step(expected: DataFrame) -> DataFrame:
    """(word, c, b) from expected counts; without any background mass b is 0."""
    words = expected.groupBy("word").agg(F.sum("ez").alias("ez"), F.sum("eb").alias("eb"))
    total = F.broadcast(words.agg(F.sum("ez").alias("tz"), F.sum("eb").alias("tb")))
    share = lambda x, t: F.when(F.col(t) > 0, F.col(x) / F.col(t)).otherwise(0.0)
    return words.crossJoin(total).select("word", share("ez", "tz").alias("c"), share("eb", "tb").alias("b"))


def fit_name_model(places: DataFrame, rounds: int = 5, tol: float | None = None, floor: float = FLOOR, init: str = "uniform", log: bool = False, weight: str | None = None) -> Model:
    """C and B from names alone. tol: stop when no probability moves by more. init: 'uniform' or 'jitter'. weight: how many
    places a row stands for."""
    tokens = token_table(places, tile=False, weight=weight)
    model = Model(keep(uniform(tokens, 0.2 if init == "jitter" else 0.0), "words"), floor=floor)
    for _ in range(rounds):
        words = keep(m_step(counts(e_step(tokens, model))), "words")
        before, model.words = model.words, words
        if log:
            model.history.append(observed_loglik(tokens, model))
        if tol is not None and largest_change(before, words) <= tol:
            break
    return model


def largest_change(before: DataFrame, after: DataFrame) -> float:
    old = before.select("word", F.col("c").alias("c0"), F.col("b").alias("b0"))
    return after.join(old, "word").agg(F.max(F.greatest(F.abs(F.col("c") - F.col("c0")), F.abs(F.col("b") - F.col("b0"))))).first()[0] or 0.0


def fit_unconstrained(places: DataFrame) -> Model:
    """The ablation without one core word a name: both distributions are relative document frequency."""
    words = places.select(F.explode("tokens_set").alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    share = words.crossJoin(F.broadcast(words.agg(F.sum("n").alias("t")))).select("word", (F.col("n") / F.col("t")).alias("c"))
    return Model(share.withColumn("b", F.col("c")))


def expected_loglik(posterior: DataFrame, model: Model) -> float:
    """Complete-data log-likelihood under the posteriors: z ln C + (1 - z) ln B, over all names."""
    ln = lambda x: F.ln(F.greatest(x, F.lit(model.floor)))
    rows = with_background(posterior.select("sig", "tile", "word", "m", "z"), model)
    return rows.agg(F.sum(F.col("m") * (F.col("z") * ln("c") + (1 - F.col("z")) * ln("bl")))).first()[0] or 0.0


def observed_loglik(tokens: DataFrame, model: Model) -> float:
    """Log-likelihood of the names with the core word summed out."""
    ln = lambda x: F.ln(F.greatest(x, F.lit(model.floor)))
    rows = with_background(tokens, model).select("sig", "m", ln("c").alias("lc"), ln("bl").alias("lb")).withColumn("r", F.col("lc") - F.col("lb"))
    by = Window.partitionBy("sig")
    per = rows.withColumn("top", F.max("r").over(by)).groupBy("sig").agg(F.first("m").alias("m"), F.sum("lb").alias("lb"), F.first("top").alias("top"), F.sum(F.exp(F.col("r") - F.col("top"))).alias("s"))
    total = per.agg(F.sum(F.col("m") * (F.col("lb") + F.col("top") + F.ln("s")))).first()[0]
    return total if total is not None and not math.isnan(total) else 0.0
