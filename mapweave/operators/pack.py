"""Packing: which entries of a level share a node.

tile: near-equal vertical slices by x, near-equal runs by y inside a slice; every node of a level with more than M
entries gets at least M/2. curve: near-equal runs along a Z-order key. insert: the classic one-by-one R-tree with
least enlargement and quadratic splits, for small sets."""

from __future__ import annotations

from math import isqrt

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.operators.geometry import curve_key, extent
from mapweave.store import materialise, ship_package

INSERT_LIMIT = 200_000


def global_rank(df: DataFrame, keys: list, name: str = "rank") -> DataFrame:
    """Exact 0-based rank by ``keys`` without a one-partition window: rows are range-partitioned and sorted once, kept,
    and each partition's offset is the sum of the counts before it (one number per partition goes to the driver)."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    laid = df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id())
    kept = materialise(laid, "rank").withColumn("_p", F.shiftright("_at", 33)).withColumn("_s", F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)))
    sizes = dict(kept.groupBy("_p").count().collect())
    offsets, total = [], 0
    for p in sorted(sizes):
        offsets.append((p, total))
        total += sizes[p]
    side = df.sparkSession.createDataFrame(offsets or [(0, 0)], "_p bigint, _o bigint")
    return kept.join(F.broadcast(side), "_p").withColumn(name, F.col("_o") + F.col("_s")).drop("_p", "_s", "_o", "_at")


def slices_for(n: int, M: int) -> list[tuple[int, int, int, int]]:
    """(slice, first rank, size, first group) of every vertical slice."""
    groups = -(-n // M)
    count = isqrt(groups)
    count += count * count < groups
    out, group = [], 0
    for s in range(count):
        first, size = s * n // count, (s + 1) * n // count - s * n // count
        out.append((s, first, size, group))
        group += -(-size // M)
    return out


def tile(entries: DataFrame, n: int, M: int) -> DataFrame:
    """``entries`` (id, x, y and others) with the number of their group, in packing order."""
    if n <= M:
        return entries.withColumn("grp", F.lit(0).cast("bigint"))
    spark = entries.sparkSession
    table = slices_for(n, M)
    ranked = global_rank(entries, ["x", "id"], "_r1")
    # the slice of a rank, by the same integer division as the bounds of the slices
    sliced = ranked.withColumn("_slice", F.expr(f"cast(((_r1 + 1) * {len(table)} - 1) div {n} as int)")).drop("_r1")
    side = spark.createDataFrame(table, "_slice int, _first bigint, _size bigint, _group bigint")
    inner = global_rank(sliced, ["_slice", "y", "id"], "_r2").join(F.broadcast(side), "_slice")
    run = F.expr(f"((_r2 - _first + 1) * ((_size + {M - 1}) div {M}) - 1) div _size")
    return inner.withColumn("grp", (F.col("_group") + run).cast("bigint")).drop("_slice", "_first", "_size", "_group", "_r2")


def curve(entries: DataFrame, n: int, M: int) -> DataFrame:
    if n <= M:
        return entries.withColumn("grp", F.lit(0).cast("bigint"))
    box = extent(entries)
    groups = -(-n // M)
    ranked = global_rank(entries.withColumn("_z", curve_key(F.col("x"), F.col("y"), box)), ["_z", "id"], "_r")
    return ranked.withColumn("grp", F.expr(f"((_r + 1) * {groups} - 1) div {n}").cast("bigint")).drop("_r", "_z")


class _Box:
    __slots__ = ("entries", "rect", "leaf")

    def __init__(self, leaf: bool):
        self.entries: list = []  # (rect, child or id)
        self.leaf = leaf
        self.rect = None

    def fit(self) -> None:
        r = np.array([e[0] for e in self.entries])
        self.rect = (r[:, 0].min(), r[:, 1].min(), r[:, 2].max(), r[:, 3].max())


def _union(a, b):
    return (min(a[0], b[0]), min(a[1], b[1]), max(a[2], b[2]), max(a[3], b[3]))


def _area(r):
    return (r[2] - r[0]) * (r[3] - r[1])


def quadratic_split(entries: list, m: int) -> tuple[list, list]:
    """Two groups: seeds are the pair that wastes most area; others go where the rectangle grows least, and a group
    that needs all that is left to reach m gets it."""
    r = np.array([e[0] for e in entries])
    a = (r[:, 2] - r[:, 0]) * (r[:, 3] - r[:, 1])
    w = (np.maximum.outer(r[:, 2], r[:, 2]) - np.minimum.outer(r[:, 0], r[:, 0])) * (np.maximum.outer(r[:, 3], r[:, 3]) - np.minimum.outer(r[:, 1], r[:, 1])) - np.add.outer(a, a)
    np.fill_diagonal(w, -np.inf)
    i, j = divmod(int(w.argmax()), len(entries))
    groups, boxes = ([entries[i]], [entries[j]]), [entries[i][0], entries[j][0]]
    left = [e for x, e in enumerate(entries) if x not in (i, j)]
    while left:
        for g in (0, 1):
            if len(groups[g]) + len(left) <= m:
                groups[g].extend(left)
                return groups
        e = left.pop(0)
        grow = [_area(_union(boxes[g], e[0])) - _area(boxes[g]) for g in (0, 1)]
        g = 0 if (grow[0], len(groups[0])) <= (grow[1], len(groups[1])) else 1
        groups[g].append(e)
        boxes[g] = _union(boxes[g], e[0])
    return groups


def insertion_tree(points: list[tuple[int, float, float]], m: int, M: int) -> _Box:
    """One-by-one R-tree over (id, x, y)."""
    root = _Box(True)

    def add(node: _Box, entry) -> _Box | None:
        if node.leaf:
            node.entries.append(entry)
        else:
            best = min(range(len(node.entries)), key=lambda i: (_area(_union(node.entries[i][0], entry[0])) - _area(node.entries[i][0]), _area(node.entries[i][0]), i))
            child = node.entries[best][1]
            extra = add(child, entry)
            node.entries[best] = (child.rect, child)
            if extra:
                node.entries.append((extra.rect, extra))
        other = None
        if len(node.entries) > M:
            first, second = quadratic_split(node.entries, m)
            node.entries, other = list(first), _Box(node.leaf)
            other.entries = list(second)
            other.fit()
        node.fit()
        return other

    for i, x, y in points:
        extra = add(root, ((x, y, x, y), i))
        if extra:
            top = _Box(False)
            top.entries = [(root.rect, root), (extra.rect, extra)]
            top.fit()
            root = top
    return root


def insert(entries: DataFrame, n: int, m: int, M: int) -> DataFrame:
    """Leaf groups of an insertion-built tree, numbered depth-first. All places go through one worker: small sets only."""
    if n > INSERT_LIMIT:
        raise ValueError(f"insertion packing is limited to {INSERT_LIMIT} entries")
    ship_package(entries.sparkSession)

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("id")
        out, leaf, stack = [], 0, [insertion_tree(list(zip(rows["id"].tolist(), rows["x"].tolist(), rows["y"].tolist(), strict=True)), m, M)]
        while stack:
            node = stack.pop()
            if node.leaf:
                out += [(e[1], leaf) for e in node.entries]
                leaf += 1
            else:
                stack += [e[1] for e in reversed(node.entries)]
        return pd.DataFrame(out, columns=["id", "grp"])

    groups = entries.select("id", "x", "y", F.lit(0).alias("one")).groupBy("one").applyInPandas(work, "id bigint, grp bigint")
    return entries.join(groups, "id")


def pack(entries: DataFrame, n: int, how: str, m: int, M: int) -> DataFrame:
    if how == "tile":
        return tile(entries, n, M)
    if how == "curve":
        return curve(entries, n, M)
    return insert(entries, n, m, M)
