"""Keys of several attributes, whole or with wildcards, and the devices they belong to."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.hashing import word

SEPARATOR, ABSENT = "\x1f", "\x00"


def key_of(*attributes: str | Column) -> Column:
    """One string for a tuple of attributes; nulls differ from every value."""
    parts = [F.coalesce((F.col(a) if isinstance(a, str) else a).cast("string"), F.lit(ABSENT)) for a in attributes]
    return F.concat_ws(SEPARATOR, *parts)


def exact_key(df: DataFrame, attributes: list[str], out: str = "key") -> DataFrame:
    return df.withColumn(out, key_of(*attributes))


def partial_key(df: DataFrame, attributes: list[str], pattern: str, out: str = "key") -> DataFrame:
    """Key of the attributes that the pattern names; it has one comma-separated place each, * for a wildcard."""
    places = [p.strip() for p in pattern.split(",")]
    if len(places) != len(attributes):
        raise ValueError("the pattern has a place for each attribute")
    kept = [a for a, p in zip(attributes, places) if p != "*"]
    if not kept:
        raise ValueError("a pattern names at least one attribute")
    return df.withColumn(out, key_of(*kept))


def assign_device(df: DataFrame, key: str = "key", devices: int = 8) -> DataFrame:
    """The device whose stream a key is part of."""
    return df.withColumn("device", device_of(key, devices))


def device_of(key: str | Column, devices: int = 8) -> Column:
    return (word(F.concat(F.lit(f"d{SEPARATOR}"), F.col(key) if isinstance(key, str) else key), 0) % devices).cast("int")
