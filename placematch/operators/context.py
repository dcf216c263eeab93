"""Background words of each map tile, smoothed to the global background; fitted after the name model or with it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.operators import em
from placematch.operators.em import Model
from placematch.plans.store import keep


def tile_ml(expected: DataFrame, least: float = 0.0) -> DataFrame:
    """(tile, word, ml): each word's share of its tile's expected background count. Tiles of no more background mass
    than `least` have no rows and fall back to the global background."""
    total = expected.groupBy("tile").agg(F.sum("eb").alias("t")).where(F.col("t") > least)
    return expected.join(total, "tile").where("eb > 0").select("tile", "word", (F.col("eb") / F.col("t")).alias("ml"))


def smooth(ml: DataFrame, words: DataFrame, lam: float) -> DataFrame:
    """(tile, word, bl) of observed pairs: lam * ml + (1 - lam) * b. The rest of a tile is (1 - lam) * b, never stored."""
    return ml.join(words.select("word", "b"), "word").select("tile", "word", (lam * F.col("ml") + (1 - lam) * F.col("b")).alias("bl"))


def fit_pipeline(places: DataFrame, rounds: int = 5, lam: float = 0.9, floor: float = em.FLOOR, least: float = 0.0, base: Model | None = None, tokens: DataFrame | None = None) -> Model:
    """The name model first, then the tiles once, by its posteriors. tokens: the places' token table, where it is there."""
    base = base or em.fit_name_model(places, rounds, floor=floor)
    expected = em.counts(em.e_step(em.token_table(places) if tokens is None else tokens, Model(base.words, floor=floor)))
    return Model(base.words, keep(tile_ml(expected, least), "tiles"), lam, floor)


def fit_context_model(places: DataFrame, rounds: int = 5, lam: float = 0.9, floor: float = em.FLOOR, init: str = "uniform", least: float = 0.0, log: bool = False, base: Model | None = None, tokens: DataFrame | None = None) -> Model:
    """C, B and all tiles learned together. init: 'uniform', 'jitter', or 'warm' from a name model of as many rounds, or base.
    One aggregate by (tile, word) a round; C, B and the tiles are rolled up from it. tokens: the places' token table, where
    it is there."""
    tokens = em.token_table(places) if tokens is None else tokens
    if init == "warm":
        model = Model((base or em.fit_name_model(places, rounds, floor=floor)).words, None, lam, floor)
    else:
        model = Model(keep(em.uniform(tokens, 0.2 if init == "jitter" else 0.0), "words"), None, lam, floor)
    for _ in range(rounds):
        expected = keep(em.counts(em.e_step(tokens, model)), "expected")
        model.words, model.tiles = keep(em.m_step(expected), "words"), keep(tile_ml(expected, least), "tiles")
        if log:
            model.history.append(em.observed_loglik(tokens, model))
    return model
