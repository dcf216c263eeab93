"""Tiles of the map: grid cells, or regions that a column names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cell(lat: Column, lon: Column, size) -> tuple[Column, Column]:
    return F.floor(lat / size).cast("int"), F.floor(lon / size).cast("int")


def assign(places: DataFrame, size, lat: str = "lat", lon: str = "lon") -> DataFrame:
    """Adds gx, gy and tile 'gx:gy' for square cells of the given size, in the unit of the columns."""
    gx, gy = cell(F.col(lat), F.col(lon), size)
    return places.withColumns({"gx": gx, "gy": gy}).withColumn("tile", F.concat_ws(":", "gx", "gy"))


def by_column(places: DataFrame, column: str) -> DataFrame:
    """The named region is the tile."""
    return places.withColumn("tile", F.col(column).cast("string"))


def neighbours(gx: Column, gy: Column) -> Column:
    """The cell and the eight around it, as an array of (gx, gy)."""
    return F.flatten(F.transform(F.sequence(gx - 1, gx + 1), lambda x: F.transform(F.sequence(gy - 1, gy + 1), lambda y: F.struct(x.alias("gx"), y.alias("gy")))))


def haversine_m(lat1: Column, lon1: Column, lat2: Column, lon2: Column) -> Column:
    """Metres between two positions in degrees."""
    half = lambda a, b: F.pow(F.sin(F.radians(b - a) / 2), 2)
    return 2 * 6_371_000.0 * F.asin(F.sqrt(F.least(F.lit(1.0), half(lat1, lat2) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * half(lon1, lon2))))


def micros(ts: str) -> Column:
    """Microseconds of a time with or without a zone."""
    return F.unix_micros(F.col(ts).cast("timestamp"))
