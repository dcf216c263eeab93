"""Rendezvous hashing of stable record keys over weighted shards, with DataFrame functions only.

A record's score on shard i is weight_i / -ln(u), with u in (0, 1) from a hash of (key, i); the shard with the highest
score takes it. A shard's score does not depend on the other shards, so one more shard takes records only into itself,
and a removed or lighter one gives up only its own. The key alone decides: copies of a key share a shard.

Nulls: a null key is hashed as an empty one and has a shard; a null text has size 1 and the crc of no bytes.
Repeated rows are each numbered. An empty table gives no rows. Extra columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placematch.llm.common import Scratch

LANES = 4096  # numbering lanes per shard: bounds the offsets table at LANES x shards rows
CHUNK = 65_536  # copies of one identical row that one task numbers at once


def _unit(key: Column, salt: str) -> Column:
    """52 bits of md5(salt:key) as a double in (0, 1)."""
    bits = F.conv(F.substring(F.md5(F.concat(F.lit(f"{salt}:"), F.coalesce(key.cast("string"), F.lit(""))).cast("binary")), 1, 13), 16, 10)
    return (bits.cast("double") + 0.5) / float(1 << 52)


def shard_of(key: Column, weights: list[float]) -> Column:
    """Index of the shard that takes the key. Shards of weight 0 take nothing; weights must not be negative."""
    if not weights or min(weights) < 0 or max(weights) <= 0:
        raise ValueError("weights: at least one above 0, none below")
    scores = [F.struct((F.lit(float(w)) / -F.ln(_unit(key, f"shard{i}"))).alias("score"), F.lit(-i).alias("i")) for i, w in enumerate(weights) if w > 0]
    best = F.greatest(*scores) if len(scores) > 1 else scores[0]
    return (-best["i"]).cast("int")


def assign(df: DataFrame, key: str, weights: list[float], column: str = "shard") -> DataFrame:
    """df with its shard; no shuffle. An input column of that name is replaced."""
    return df.withColumn(column, shard_of(F.col(key), weights))


def numbered(df: DataFrame, key: str, text: str, weights: list[float], grown: list[float] | None = None) -> DataFrame:
    """One row per record: key, size, text_crc32, shard, slot (gapless from 0 within its shard) and grown_shard.

    Equal rows are counted before they are shuffled; lanes (shard, hash prefix) are numbered apart and shifted by the
    totals of the lanes before them, so no task holds a shard. The lane totals are at most LANES x shards rows, which
    is the only broadcast. Only the small columns are shuffled, never the text."""
    keep = Scratch(df.sparkSession, "shards")
    k, t = F.col(key), F.coalesce(F.col(text), F.lit("")).cast("binary")
    rows = df.select(k.alias(key), (F.octet_length(t) + 1).cast("long").alias("size"), F.crc32(t).alias("text_crc32"))
    counted = rows.groupBy(key, "size", "text_crc32").agg(F.count("*").alias("copies"))
    counted = (counted.withColumn("shard", shard_of(k, weights)).withColumn("grown_shard", shard_of(k, grown) if grown else F.lit(None).cast("int"))
               .withColumn("h", F.md5(F.concat_ws(":", F.lit("slot"), F.coalesce(k.cast("string"), F.lit("")), F.col("text_crc32"), F.col("size")).cast("binary")))
               .withColumn("lane", F.conv(F.substring("h", 1, 3), 16, 10).cast("int")))
    counted = keep.keep(counted)
    lanes = counted.groupBy("shard", "lane").agg(F.sum("copies").alias("n"))
    before = F.broadcast(lanes.select("shard", "lane", (F.sum("n").over(Window.partitionBy("shard").orderBy("lane")) - F.col("n")).alias("before")))
    order = Window.partitionBy("shard", "lane").orderBy("h", key)
    placed = counted.withColumn("within", F.sum("copies").over(order) - F.col("copies")).join(before, ["shard", "lane"])
    base = F.col("before") + F.col("within")
    one = placed.where("copies = 1").withColumn("slot", base)
    many = (placed.where("copies > 1").withColumn("base", base)
            .withColumn("at", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1, F.lit(CHUNK).cast("long"))))
            .hint("rebalance").withColumn("slot", F.explode(F.sequence(F.col("base") + F.col("at"), F.col("base") + F.least(F.col("copies"), F.col("at") + CHUNK) - 1))))
    columns = [key, "size", "text_crc32", "shard", "slot", "grown_shard"]
    return one.select(*columns).unionByName(many.select(*columns))


def write(df: DataFrame, path: str, key: str, weights: list[float]) -> None:
    """The records themselves, one folder per shard. Rows are not shuffled: each task writes to every shard's folder."""
    assign(df, key, weights).write.mode("overwrite").partitionBy("shard").parquet(path)
