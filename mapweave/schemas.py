"""Row shapes and parameters."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import types as T

SERIES = T.ArrayType(T.DoubleType(), False)
#: A geolocated series: fixed-length values at a place.
GEOSERIES = T.StructType([T.StructField("series_id", T.LongType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType()), T.StructField("values", SERIES)])
VIEW = "view_id bigint, xlo double, ylo double, xhi double, yhi double"
RECT = ["xlo", "ylo", "xhi", "yhi"]
PARENT_RECT = ["pxlo", "pylo", "pxhi", "pyhi"]
#: Node ids are level * LEVEL_STEP + rank in packing order.
LEVEL_STEP = 1 << 40
#: A bundle of a node as a clustering point: node_id * BUNDLE_STEP + bundle, in 62 bits up to level 15.
BUNDLE_STEP = 1 << 18


@dataclass(frozen=True)
class TreeParams:
    """Build options. ``m``/``M`` entries per node (root exempt), ``k0`` bundles per node, ``rounds`` of clustering at
    most; ``packing`` tile, curve or insert; ``band_distance`` mid (mid-lines) or bounds (both bounding series);
    ``count_mode`` members (each series counted once) or contained (series inside the band); ``weight`` none or count;
    ``paa`` none, "halve" (resolution halves and bundles double by level) or a fixed number of segments."""

    m: int = 60
    M: int = 200
    k0: int = 5
    rounds: int = 20
    packing: str = "tile"
    band_distance: str = "mid"
    count_mode: str = "members"
    weight: str = "none"
    paa: object = None
    init: str = "rank"

    def __post_init__(self):
        if not 1 <= self.m <= self.M // 2 or self.k0 < 1:
            raise ValueError("need 1 <= m <= M/2 and k0 >= 1")
        if self.packing not in ("tile", "curve", "insert") or self.band_distance not in ("mid", "bounds") or self.count_mode not in ("members", "contained"):
            raise ValueError(f"unknown option in {self}")

    def level_k(self, level: int) -> int:
        k = self.k0 << level if self.paa == "halve" else self.k0
        if k > BUNDLE_STEP:
            raise ValueError(f"{k} bundles a node at level {level}: more than the key of a bundle holds")
        return k

    def level_resolution(self, level: int, w: int) -> int:
        if self.paa == "halve":
            return max(1, w >> level)
        return min(int(self.paa), w) if self.paa else w


SMALL = TreeParams(m=4, M=12, k0=3, rounds=5)
PAPER = TreeParams()
