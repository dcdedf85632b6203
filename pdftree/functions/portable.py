"""Draws that Spark and DuckDB compute alike: uniform and normal numbers from md5, folds, hash samples."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def uniform(*key, salt: str = "") -> Column:
    """A number in [0, 1) from the first 32 bits of md5 over the key columns and salt."""
    text = F.concat_ws("|", *[(F.col(k) if isinstance(k, str) else k).cast("string") for k in key], F.lit(salt))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def normal(*key, salt: str = "") -> Column:
    """A standard normal number by the polar form of two uniform draws."""
    u = (uniform(*key, salt=f"{salt}/u") * 4294967295.0 + 1.0) / 4294967296.0
    v = uniform(*key, salt=f"{salt}/v")
    return F.sqrt(-2.0 * F.ln(u)) * F.cos(2.0 * math.pi * v)


def rounded(x, digits: int) -> Column:
    """x to digits as DuckDB rounds a number: scaled first. Spark's round() reads the decimal text, where a half may be whole that is not one once scaled."""
    scale = float(10**digits)
    return F.round((F.col(x) if isinstance(x, str) else x) * F.lit(scale), 0) / F.lit(scale)


def fold_of(*key, folds: int = 10, salt: str = "") -> Column:
    return F.floor(uniform(*key, salt=salt) * folds).cast("int")


def with_fold(df: DataFrame, *key, folds: int = 10, salt: str = "") -> DataFrame:
    return df.withColumn("fold", fold_of(*key, folds=folds, salt=salt))


def hash_sample(df: DataFrame, fraction: float, *key, salt: str = "sample") -> DataFrame:
    return df.filter(uniform(*key, salt=salt) < fraction)


def stable_ids(df: DataFrame, name: str = "tid") -> DataFrame:
    """Distinct ids in the order of all columns; one task orders them, so for fixtures only. Large inputs bring their own id."""
    return df.withColumn(name, F.row_number().over(Window.orderBy(*df.columns)).cast("long"))


# --- the same draws in plain Python, for code that holds rows in one task ---------------------------------------------

def uniform_of(key, salt: str = "") -> float:
    return int(hashlib.md5(f"{key}|{salt}".encode()).hexdigest()[:8], 16) / 4294967296.0


def normal_of(key, salt: str = "") -> float:
    u = (uniform_of(key, f"{salt}/u") * 4294967295.0 + 1.0) / 4294967296.0
    return math.sqrt(-2.0 * math.log(u)) * math.cos(2.0 * math.pi * uniform_of(key, f"{salt}/v"))


def fold_number(key, folds: int, salt: str = "") -> int:
    return int(uniform_of(key, salt) * folds)
