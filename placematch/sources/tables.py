"""Input tables with explicit schemas, other formats of places, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A place as a user creates it: all but name and position may be missing.
PLACE = T.StructType([
    T.StructField("place_id", T.LongType()), T.StructField("name", T.StringType()), T.StructField("lat", T.DoubleType()), T.StructField("lon", T.DoubleType()),
    T.StructField("address", T.StringType()), T.StructField("phone", T.StringType()), T.StructField("category", T.StringType()), T.StructField("uid", T.LongType()),
])
EVENT = T.StructType([
    T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()),
    T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType()),
])


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_places(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Places from parquet, csv (with a header) or json files of the PLACE schema, or from text files of one name a line."""
    if form == "text":
        lines = spark.read.text(path).select(F.xxhash64("value").alias("place_id"), F.col("value").alias("name"))
        return lines.select(*[F.col(f.name) if f.name in lines.columns else F.lit(None).cast(f.dataType).alias(f.name) for f in PLACE])
    reader = spark.read.schema(PLACE)
    return {"parquet": reader.parquet, "csv": lambda p: reader.option("header", True).csv(p), "json": reader.json}[form](path)


def write_by_tile(df: DataFrame, path: str, tile: str = "tile") -> None:
    """Parquet in one folder per tile, so that a tile's rows are found by partition pruning."""
    df.repartition(tile).write.mode("overwrite").partitionBy(tile).parquet(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by a key: later joins and aggregates on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
