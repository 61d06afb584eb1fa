"""Functions for SQL users: scalar functions on series and bands, and table functions."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from mapweave.store import ship_package


@udtf(returnType="ci bigint, cj bigint")
class CoverCells:
    """Cells (ci, cj) of a grid of side g that a rectangle covers."""

    def eval(self, xlo: float, ylo: float, xhi: float, yhi: float, g: float):
        if None in (xlo, ylo, xhi, yhi, g):
            return
        for i in range(math.floor(xlo / g), math.floor(xhi / g) + 1):
            for j in range(math.floor(ylo / g), math.floor(yhi / g) + 1):
                yield i, j


@udtf(returnType="copy bigint, x double, y double")
class InflateSeries:
    """Places of the copies of a seed, on a ring of the given radius around it."""

    def eval(self, x: float, y: float, copies: int, radius: float):
        for c in range(copies or 0):
            a = 2 * math.pi * c / copies
            yield c, x + radius * math.cos(a) * (c > 0), y + radius * math.sin(a) * (c > 0)


@F.pandas_udf("double")
def dist_ts(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([float(np.sqrt(((np.asarray(p) - np.asarray(q)) ** 2).sum())) if p is not None and q is not None and len(p) == len(q) else None for p, q in zip(a, b, strict=True)])


@F.pandas_udf("double")
def dist_to_band(v: pd.Series, up: pd.Series, lo: pd.Series) -> pd.Series:
    return pd.Series([float(np.sqrt((np.maximum(np.maximum(np.asarray(x) - u, np.asarray(low) - x), 0) ** 2).sum())) if x is not None else None for x, u, low in zip(v, up, lo, strict=True)])


@F.pandas_udf("boolean")
def band_contains(v: pd.Series, up: pd.Series, lo: pd.Series) -> pd.Series:
    return pd.Series([bool((np.asarray(x) <= u).all() and (np.asarray(x) >= low).all()) if x is not None else None for x, u, low in zip(v, up, lo, strict=True)])


@F.pandas_udf("array<double>")
def band_up(values: pd.Series) -> list:
    """Aggregate: position-wise maximum."""
    return np.max(np.stack(values.to_list()), axis=0).tolist()


@F.pandas_udf("array<double>")
def band_lo(values: pd.Series) -> list:
    return np.min(np.stack(values.to_list()), axis=0).tolist()


def register(spark: SparkSession) -> None:
    """Makes the functions known to SQL."""
    ship_package(spark)
    spark.udtf.register("cover_cells", CoverCells)
    spark.udtf.register("inflate_series", InflateSeries)
    for f in (dist_ts, dist_to_band, band_contains):
        spark.udf.register(f.__name__, f)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dist_sp(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS DOUBLE RETURN sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rect_overlaps(a0 DOUBLE, b0 DOUBLE, a1 DOUBLE, b1 DOUBLE, c0 DOUBLE, d0 DOUBLE, c1 DOUBLE, d1 DOUBLE) RETURNS BOOLEAN RETURN a0 <= c1 AND a1 >= c0 AND b0 <= d1 AND b1 >= d0")
