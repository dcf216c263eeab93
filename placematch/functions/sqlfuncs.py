"""Named SQL functions and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from placematch.operators import align
from placematch.operators.edits import all_edits

WORDS = T.ArrayType(T.StructType([T.StructField("word", T.StringType()), T.StructField("c", T.DoubleType())]))


def register(spark: SparkSession) -> None:
    """core_prob(c, b, alpha) and same_core(left, right) as SQL expressions, name_similarity(left, right) as an Arrow
    function, tile_neighbours(gx, gy) and alignment_trace(left, right) as table functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION core_prob(c DOUBLE, b DOUBLE, alpha DOUBLE) RETURNS DOUBLE RETURN alpha * greatest(c, 1e-12D) / (alpha * greatest(c, 1e-12D) + (1 - alpha) * greatest(b, 1e-12D))")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION same_core(l ARRAY<STRUCT<word: STRING, c: DOUBLE>>, r ARRAY<STRUCT<word: STRING, c: DOUBLE>>) RETURNS DOUBLE RETURN
 aggregate(l, 1D, (acc, x) -> acc * coalesce(x.c * try_element_at(map_from_entries(r), x.word) + (1 - x.c) * (1 - try_element_at(map_from_entries(r), x.word)), 1 - x.c))
 * aggregate(filter(r, y -> NOT array_contains(transform(l, x -> x.word), y.word)), 1D, (acc, y) -> acc * (1 - y.c))""")

    @F.pandas_udf("double")
    def name_similarity(left, right):
        import pandas as pd

        words = lambda xs: [(x["word"], float(x["c"])) for x in xs]
        edits = all_edits()
        return pd.Series([align.score(words(a), words(b), edits) for a, b in zip(left, right, strict=True)], dtype=float)

    spark.udf.register("name_similarity", name_similarity)
    spark.udtf.register("tile_neighbours", F.udtf(Neighbours, returnType="gx int, gy int"))
    spark.udtf.register("alignment_trace", F.udtf(Trace, returnType="weight double, steps string"))


class Neighbours:
    """The cell and the eight around it."""

    def eval(self, gx: int, gy: int):
        for x in (gx - 1, gx, gx + 1):
            for y in (gy - 1, gy, gy + 1):
                yield x, y


class Trace:
    """All alignments of two short names and their weights, with all edits."""

    def eval(self, left, right):
        words = lambda xs: [(x["word"], float(x["c"])) for x in xs]
        yield from align.trace(words(left), words(right), all_edits())
