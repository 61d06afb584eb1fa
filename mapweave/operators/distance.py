"""Distances between places and between series, and the largest distance of a set."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mapweave.operators.geometry import whole_values
from mapweave.store import materialise, ship_package

#: Hull corners that the driver compares; more are compared in tasks.
HULL_LIMIT = 20_000
#: Series of a block; two blocks meet in a task.
BLOCK_ROWS = 2_048
#: Distances that are summed at a time: rows and columns of a tile that stays in a core's cache.
TILE_ROWS, TILE_COLS = 64, 512


def dist_sp(x1: Column, y1: Column, x2: Column, y2: Column, max_dist: float = 1.0) -> Column:
    """Euclidean distance of two places over the largest distance."""
    return F.sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)) / F.lit(float(max_dist))


def dist_ts(a: Column, b: Column, max_dist: float = 1.0) -> Column:
    """Euclidean distance of two series over the largest distance."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda s, v: s + v)) / F.lit(float(max_dist))


def dist_dtw(a: Column, b: Column, band: int = 8) -> Column:
    """Dynamic time warping within a band (Arrow; not for hot paths)."""

    @F.pandas_udf("double")
    def warp(left: pd.Series, right: pd.Series) -> pd.Series:
        def one(p, q):
            n, m = len(p), len(q)
            wide = max(band, abs(n - m))
            row = np.full(m + 1, np.inf)
            row[0] = 0.0
            for i in range(1, n + 1):
                new = np.full(m + 1, np.inf)
                for j in range(max(1, i - wide), min(m, i + wide) + 1):
                    new[j] = (p[i - 1] - q[j - 1]) ** 2 + min(row[j], new[j - 1], row[j - 1])
                row = new
            return float(np.sqrt(row[m]))

        return pd.Series([one(p, q) for p, q in zip(left, right, strict=True)])

    return warp(a, b)


def hull(points: list[tuple[float, float]]) -> list[tuple[float, float]]:
    """Corners of the convex hull (monotone chain); the farthest pair of a set is among them."""
    points = sorted(set(points))
    if len(points) < 3:
        return points

    def half(order):
        out: list[tuple[float, float]] = []
        for p in order:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) <= (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]):
                out.pop()
            out.append(p)
        return out[:-1]

    return half(points) + half(points[::-1])


def max_dist_sp(df: DataFrame, how: str = "exact", hull_limit: int = HULL_LIMIT) -> float:
    """Largest distance of two places: exact over hull corners, or the extent's diagonal. Corners are found in every
    partition; while there are more than ``hull_limit``, they are dealt into few partitions, fewer in each round, which
    give the corners of what they hold. Corners of one partition that are still too many for the driver are compared pair by
    pair in tasks. No corner is left out."""
    if how == "bound":
        r = df.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
        return float(np.hypot(r[2] - r[0], r[3] - r[1])) if r[0] is not None else 0.0

    ship_package(df.sparkSession)

    def corners(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        best: list[tuple[float, float]] = []
        for p in parts:
            best = hull(best + list(zip(p["x"], p["y"], strict=True)))
        yield pd.DataFrame(best, columns=["x", "y"])

    found = materialise(df.select("x", "y").mapInPandas(corners, "x double, y double"), "corners")
    n_parts = None
    while (n := found.count()) > hull_limit and n_parts != 1:
        n_parts = min(-(-n // hull_limit), -(-(n_parts or n) // 4))
        found = materialise(found.repartition(n_parts).mapInPandas(corners, "x double, y double"), "corners")
    if n > hull_limit:
        a, b = found.repartition(max(1, -(-n // 1_000))), found.toDF("x2", "y2")
        return float(a.crossJoin(b).agg(F.max(dist_sp(F.col("x"), F.col("y"), F.col("x2"), F.col("y2")))).first()[0])
    ends = np.array(hull([(r[0], r[1]) for r in found.collect()]))
    if len(ends) < 2:
        return 0.0
    return max(float(np.hypot(ends[:, 0] - x, ends[:, 1] - y).max()) for x, y in ends)


def _any_order(values: np.ndarray) -> bool:
    """Whether squares and sums of the values' differences are exact in doubles, so that their order doesn't matter: whole
    numbers that aren't too large."""
    most = float(np.abs(values).max(initial=0.0))
    return bool(4 * values.shape[1] * most * most < 2.0**53 and (values == np.rint(values)).all())


def _squares(a: np.ndarray, b: np.ndarray, any_order: bool) -> np.ndarray:
    """Squared distances of the columns of ``a`` and of ``b``: by a matrix product where that is exact, else summed slot by
    slot from the first, as ``dist_ts`` sums them."""
    if any_order:
        total = (a.T @ b) * -2.0
        total += (a * a).sum(axis=0)[:, None]
        total += (b * b).sum(axis=0)
        return total
    total = np.zeros((a.shape[1], b.shape[1]))
    gap = np.empty_like(total)
    for p, q in zip(a, b, strict=True):
        np.subtract(p[:, None], q, out=gap)
        np.multiply(gap, gap, out=gap)
        np.add(total, gap, out=total)
    return total


def _tiles(blk: np.ndarray, ids: np.ndarray, values: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(ids, ids, squared distances) of all pairs of one block, or of two blocks that meet, a tile at a time. Of one block
    a tile may hold pairs twice and a series with itself."""
    order = np.lexsort((ids, blk))
    blk, ids, values = blk[order], ids[order], values[order]
    cut = int(np.searchsorted(blk, blk[-1]))
    alone, any_order = cut == 0, _any_order(values)
    left, right = (values, values) if alone else (values[:cut], values[cut:])
    a, b = np.ascontiguousarray(left.T), np.ascontiguousarray(right.T)
    i, j = (ids, ids) if alone else (ids[:cut], ids[cut:])
    for r in range(0, len(i), TILE_ROWS):
        for c in range(r // TILE_COLS * TILE_COLS if alone else 0, len(j), TILE_COLS):
            yield i[r : r + TILE_ROWS], j[c : c + TILE_COLS], _squares(a[:, r : r + TILE_ROWS], b[:, c : c + TILE_COLS], any_order)


def _met_blocks(df: DataFrame, block_rows: int):
    """Series dealt into blocks of about ``block_rows`` by their ids, and the groups (i, j) of every two blocks and of
    every block alone. Each pair of series is in one group, and no task holds more than two blocks."""
    kept = materialise(df.filter(F.col("series_id").isNotNull() & whole_values()).select("series_id", "values"), "paired")
    n = max(1, -(-kept.count() // block_rows))
    ship_package(df.sparkSession)
    rows = kept.withColumn("blk", F.expr(f"cast(pmod(xxhash64(series_id), {n}) as int)")).withColumn("to", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    return rows.select("blk", "series_id", "values", F.least("blk", "to").alias("i"), F.greatest("blk", "to").alias("j")).groupBy("i", "j")


def _block(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    blk, ids = table.column("blk").to_numpy(), table.column("series_id").to_numpy()
    lists = table.column("values").combine_chunks()
    lengths = set(lists.value_lengths().to_pylist())
    if len(lengths) > 1:
        raise ValueError(f"series of unequal lengths {sorted(lengths)[:5]}")
    return blk, ids, lists.flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)


def ts_pairs(df: DataFrame, digits: int = 6, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """a, b, dist of all pairs of series with a < b, rounded half up. Blocks of series meet in tasks as arrays, and pairs leave
    a task tile by tile. Series without an id or with a missing value have no pairs; unequal lengths raise."""
    scale = 10.0**digits

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = list(batches)
        parts = _block(pa.Table.from_batches(got))
        alone = parts[0].min() == parts[0].max()
        for i, j, squares in _tiles(*parts):
            p, q = np.repeat(i, len(j)), np.tile(j, len(i))
            far = np.sqrt(squares.ravel()) * scale
            whole = np.floor(far)
            far = (whole + (far - whole >= 0.5)) / scale
            keep = p < q if alone else p != q
            if not keep.all():
                p, q, far = p[keep], q[keep], far[keep]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q)), pa.array(far)], names=["a", "b", "dist"])

    work.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return _met_blocks(df, block_rows).applyInArrow(work, "a bigint, b bigint, dist double")


def max_dist_ts(df: DataFrame, how: str = "bound", block_rows: int = BLOCK_ROWS) -> float:
    """Largest distance of two series: the norm of the width of the set's band bounds it in one pass; exact compares
    all pairs, block by block, of which each task gives its largest."""
    if how == "bound":
        wide = df.select(F.posexplode("values").alias("t", "v")).groupBy("t").agg((F.max("v") - F.min("v")).alias("d"))
        return float(wide.agg(F.sqrt(F.sum(F.col("d") * F.col("d")))).first()[0] or 0.0)

    def work(table: pa.Table) -> pa.Table:
        return pa.table({"most": [max(float(squares.max()) for _, _, squares in _tiles(*_block(table)))]})

    return float(np.sqrt(_met_blocks(df, block_rows).applyInArrow(work, "most double").agg(F.max("most")).first()[0] or 0.0))
