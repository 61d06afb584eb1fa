"""Trees of the sets, built once per application, folder and parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from mapweave.operators.geometry import views_frame
from mapweave.operators.tree import Tree, build_tree, pack_levels
from mapweave.plans.sql import SHARES
from mapweave.schemas import SMALL, TreeParams
from mapweave.sources.series import SETS

_built: dict = {}


def stamp(spark: SparkSession, sf_dir: str) -> tuple:
    """Names, sizes and times of the files of the tables: tables that are written anew get trees anew."""
    path = spark._jvm.org.apache.hadoop.fs.Path
    files, out = path(sf_dir).getFileSystem(spark._jsc.hadoopConfiguration()), []
    for name in ("events", "lineitem", "orders", "part", "customer", "supplier", "embeddings"):
        table = path(f"{sf_dir}/{name}.parquet")
        if files.exists(table):
            out += [(s.getPath().toString(), s.getLen(), s.getModificationTime()) for s in files.listStatus(table)]
    return tuple(out)


def _key(spark: SparkSession, kind: str, sf_dir: str, *more):
    return (spark.sparkContext.applicationId, kind, sf_dir, stamp(spark, sf_dir), *more)


def tree_of(spark: SparkSession, sf_dir: str, name: str = "users_week", params: TreeParams = SMALL) -> Tree:
    key = _key(spark, "tree", sf_dir, name, params)
    if key not in _built:
        _built[key] = build_tree(SETS[name](spark, sf_dir), params)
    return _built[key]


def packed_of(spark: SparkSession, sf_dir: str, name: str = "parts_month", params: TreeParams = SMALL) -> Tree:
    """Nodes only: what the walk needs."""
    key = _key(spark, "packed", sf_dir, name, params)
    if key not in _built:
        placed, nodes, height, n = pack_levels(SETS[name](spark, sf_dir).select("series_id", "x", "y"), params)
        _built[key] = Tree(nodes, None, placed, params, height, n, 0)
    return _built[key]


def share_views(spark: SparkSession, tree: Tree, shares=SHARES) -> DataFrame:
    """Views given as shares of the extent of the tree."""
    r = tree.nodes.filter(f"level = {tree.height}").select("xlo", "ylo", "xhi", "yhi").first()
    x0, y0, x1, y1 = r
    return views_frame(spark, [(x0 + a * (x1 - x0), y0 + b * (y1 - y0), x0 + c * (x1 - x0), y0 + d * (y1 - y0)) for a, b, c, d in shares])
