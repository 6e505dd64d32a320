"""Pseudo-random draws that are equal in every engine, and weights made of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def draw_text(*key: Column | str, seed: int = 42) -> Column:
    """The MD5, in hexadecimal digits, of the key and seed joined by bars; these texts are in the order of their draws, but for draws that are equal."""
    return F.md5(F.concat_ws("|", *[(F.col(k) if isinstance(k, str) else k).cast("string") for k in key], F.lit(str(seed))))


def text_draw(text: Column) -> Column:
    return F.conv(F.substring(text, 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def unit_draw(*key: Column | str, seed: int = 42) -> Column:
    """A number in [0, 1): the first eight hexadecimal digits of the MD5 of the key and seed joined by bars, divided by 2**32."""
    return text_draw(draw_text(*key, seed=seed))


def unit_draw_sql(*key: str, seed: int = 42) -> str:
    """The same draw as DuckDB text."""
    joined = " || '|' || ".join([f"CAST({k} AS VARCHAR)" for k in key] + [f"'{seed}'"])
    return f"(CAST(('0x' || substr(md5({joined}), 1, 8)) AS BIGINT) / 4294967296.0)"


def hash_weights(arcs: DataFrame, lo: int, hi: int, seed: int = 42) -> DataFrame:
    """Whole weights lo..hi drawn for each unordered pair, so that both directions agree."""
    a, b = F.least("src", "dst"), F.greatest("src", "dst")
    return arcs.withColumn("cost", (F.lit(lo) + F.floor(unit_draw(a, b, seed=seed) * (hi - lo + 1))).cast("int"))


def weight_policy(arcs: DataFrame, scale: float = 1.0, rounding: str = "ceil") -> DataFrame:
    """Whole costs from real weights: scaled, then rounded up, down or to the nearest, at least 1; the real weight stays."""
    x = F.col("weight") * scale
    rounded = {"ceil": F.ceil(x), "floor": F.floor(x), "round": F.round(x)}[rounding]
    return arcs.withColumn("cost", F.greatest(rounded, F.lit(1)).cast("int"))
