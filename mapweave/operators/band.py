"""Bands: the upper and lower bounding series of a set, and what is measured on them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def band_long(df: DataFrame, by: list[str], up: str = "values", lo: str = "values") -> DataFrame:
    """by, t, up, lo: position-wise maximum and minimum; partial aggregates before the shuffle."""
    rows = df.select(*by, F.posexplode(F.arrays_zip(F.col(up).alias("u"), F.col(lo).alias("l"))).alias("t", "p"))
    return rows.groupBy(*by, "t").agg(F.max("p.u").alias("up"), F.min("p.l").alias("lo"))


def band(df: DataFrame, by: list[str], up: str = "values", lo: str = "values") -> DataFrame:
    """by, up, lo as arrays. Bands of bands: give the two bounding columns."""
    long = band_long(df, by, up, lo)
    made = long.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("t", "up", "lo"))).alias("_r"))
    return made.select(*by, F.transform("_r", lambda r: r["up"]).alias("up"), F.transform("_r", lambda r: r["lo"]).alias("lo"))


def mid(up: Column, lo: Column) -> Column:
    return F.zip_with(up, lo, lambda a, b: (a + b) / 2)


def in_band(v: Column, up: Column, lo: Column) -> Column:
    return F.forall(F.arrays_zip(v.alias("v"), up.alias("u"), lo.alias("l")), lambda p: (p["v"] <= p["u"]) & (p["v"] >= p["l"]))


def dist_to_band(v: Column, up: Column, lo: Column) -> Column:
    """Distance from a series to a band: 0 inside, and never more than the distance to a member."""
    off = F.zip_with(v, F.arrays_zip(up.alias("u"), lo.alias("l")), lambda x, p: F.greatest(x - p["u"], p["l"] - x, F.lit(0.0)))
    return F.sqrt(F.aggregate(off, F.lit(0.0), lambda s, d: s + d * d))


def band_width(up: Column, lo: Column, how: str = "mean") -> Column:
    """Mean or Euclidean norm of the width."""
    wide = F.zip_with(up, lo, lambda a, b: a - b)
    if how == "mean":
        return F.aggregate(wide, F.lit(0.0), lambda s, d: s + d) / F.size(up)
    return F.sqrt(F.aggregate(wide, F.lit(0.0), lambda s, d: s + d * d))


def mean_series(df: DataFrame, by: list[str]) -> DataFrame:
    """by, t, mean of the members: what a mid-line is not."""
    return df.select(*by, F.posexplode("values").alias("t", "v")).groupBy(*by, "t").agg(F.avg("v").alias("mean"))


def time_slice(df: DataFrame, first: int, last: int, cols: tuple[str, ...] = ("values",)) -> DataFrame:
    """Series or bands cut to positions first..last; the slice of a band is the band of the slices."""
    out = df
    for c in cols:
        out = out.withColumn(c, F.slice(c, first + 1, last - first + 1))
    return out
