"""Closed rectangles, grids and curve keys. Rectangles are four columns or four numbers, so that filters reach Parquet."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.schemas import RECT, VIEW


def _c(v) -> Column:
    return v if isinstance(v, Column) else F.lit(float(v))


def rect_cols(names: list[str] = RECT) -> list[Column]:
    return [F.col(n) for n in names]


def contains(q: list, r: list) -> Column:
    """Rectangle ``q`` holds all of ``r``."""
    return (_c(r[0]) >= _c(q[0])) & (_c(r[1]) >= _c(q[1])) & (_c(r[2]) <= _c(q[2])) & (_c(r[3]) <= _c(q[3]))


def overlaps(q: list, r: list) -> Column:
    """The two rectangles share a point; touching counts."""
    return (_c(r[0]) <= _c(q[2])) & (_c(r[2]) >= _c(q[0])) & (_c(r[1]) <= _c(q[3])) & (_c(r[3]) >= _c(q[1]))


def placed(df: DataFrame) -> DataFrame:
    """The rows with an id and a place that is a number."""
    good = [F.col("series_id").isNotNull()] + [F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf")) for c in ("x", "y")]
    return df.filter(good[0] & good[1] & good[2])


def whole_values() -> Column:
    """Whether a row's values are there, all of them."""
    return F.col("values").isNotNull() & F.forall("values", lambda v: v.isNotNull() & ~F.isnan(v))


#: Views that are sent to every worker at most (40 bytes each).
VIEW_LIMIT = 100_000


def sent(views: DataFrame) -> DataFrame:
    """view_id and the rectangle as vxlo, vylo, vxhi, vyhi, to be sent to all workers; the number of views is checked."""
    if views.count() > VIEW_LIMIT:
        raise ValueError(f"more than {VIEW_LIMIT} views at a time; take them in batches")
    return F.broadcast(views.select("view_id", *[F.col(c).alias(f"v{c}") for c in RECT]))


def point_in(q: list, x: Column, y: Column) -> Column:
    return (x >= _c(q[0])) & (x <= _c(q[2])) & (y >= _c(q[1])) & (y <= _c(q[3]))


def mindist(x, y, r: list) -> Column:
    """Distance from a place to the nearest point of a rectangle."""
    dx = F.greatest(_c(r[0]) - _c(x), F.lit(0.0), _c(x) - _c(r[2]))
    dy = F.greatest(_c(r[1]) - _c(y), F.lit(0.0), _c(y) - _c(r[3]))
    return F.sqrt(dx * dx + dy * dy)


def mbr_agg(x: str = "x", y: str = "y") -> list[Column]:
    return [F.min(x).alias("xlo"), F.min(y).alias("ylo"), F.max(x).alias("xhi"), F.max(y).alias("yhi")]


def mbr_union_agg() -> list[Column]:
    return [F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi")]


def extent(df: DataFrame) -> tuple[float, float, float, float]:
    return tuple(df.agg(*mbr_agg()).first())


def widened(rect, share: float = 0.01) -> tuple[float, float, float, float]:
    dx, dy = (rect[2] - rect[0]) * share, (rect[3] - rect[1]) * share
    return rect[0] - dx, rect[1] - dy, rect[2] + dx, rect[3] + dy


def views_frame(spark: SparkSession, rects: list[tuple]) -> DataFrame:
    """Views numbered from 0."""
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(rects)], VIEW)


def densest_cell(df: DataFrame, cells: int = 20) -> tuple[float, float]:
    """Centre of the cell with the most series (ties: lowest cell) in a grid of cells x cells over the extent."""
    x0, y0, x1, y1 = extent(df)
    dx, dy = (x1 - x0) / cells or 1.0, (y1 - y0) / cells or 1.0
    i = F.least(F.floor((F.col("x") - x0) / dx), F.lit(cells - 1))
    j = F.least(F.floor((F.col("y") - y0) / dy), F.lit(cells - 1))
    top = df.groupBy(i.alias("i"), j.alias("j")).count().orderBy(F.desc("count"), "i", "j").first()
    return x0 + (top["i"] + 0.5) * dx, y0 + (top["j"] + 0.5) * dy


def ladder_views(df: DataFrame, fractions=(1.0, 0.5, 0.25, 0.125, 0.0625, 0.025)) -> list[tuple[float, float, float, float]]:
    """Views of shrinking side around the densest cell; fraction 1 is the widened extent."""
    box = extent(df)
    cx, cy = densest_cell(df)
    w, h = box[2] - box[0], box[3] - box[1]
    return [widened(box) if f >= 1 else (cx - f * w / 2, cy - f * h / 2, cx + f * w / 2, cy + f * h / 2) for f in fractions]


def zoom(view, factor: float):
    cx, cy, w, h = (view[0] + view[2]) / 2, (view[1] + view[3]) / 2, (view[2] - view[0]) / factor, (view[3] - view[1]) / factor
    return cx - w / 2, cy - h / 2, cx + w / 2, cy + h / 2


def pan(view, dx: float, dy: float):
    """Moves a view by shares of its own sides."""
    w, h = view[2] - view[0], view[3] - view[1]
    return view[0] + dx * w, view[1] + dy * h, view[2] + dx * w, view[3] + dy * h


def session_views(start, steps: int, seed: int = 1) -> list[tuple[float, float, float, float]]:
    """A repeatable walk of zooms and pans from a view."""
    out, state = [tuple(start)], seed
    while len(out) < steps:
        state = (state * 48271) % 2147483647
        move, last = state % 6, out[-1]
        out.append(tuple(zoom(last, 1.5) if move == 0 else zoom(last, 1 / 1.5) if move == 1 else pan(last, *((0.3, 0), (-0.3, 0), (0, 0.3), (0, -0.3))[move - 2])))
    return out


def cell_key(x: Column, y: Column, side_x: float, side_y: float) -> Column:
    """Grid cell as a struct (i, j)."""
    return F.struct(F.floor(x / side_x).cast("bigint").alias("i"), F.floor(y / side_y).cast("bigint").alias("j"))


def curve_key(x: Column, y: Column, box, bits: int = 16) -> Column:
    """Z-order key of a place inside an extent: bits of both coordinates taken in turn."""
    top = (1 << bits) - 1

    def scaled(v, lo, hi):
        return F.greatest(F.lit(0), F.least(F.lit(top), F.floor((v - lo) / ((hi - lo) or 1.0) * top))).cast("bigint")

    a, b = scaled(x, box[0], box[2]), scaled(y, box[1], box[3])
    key = F.lit(0).cast("bigint")
    for i in range(bits):
        key = key + F.shiftleft(F.shiftright(a, i).bitwiseAND(F.lit(1)), 2 * i) + F.shiftleft(F.shiftright(b, i).bitwiseAND(F.lit(1)), 2 * i + 1)
    return key
