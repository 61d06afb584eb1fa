"""What the tree is measured against: separate predicates, the exact summary, trees without bundles or counters, a grid."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.operators import band as B
from mapweave.operators.cluster import cluster_bands
from mapweave.operators.distance import dist_ts
from mapweave.operators.geometry import contains, overlaps, point_in, rect_cols, sent
from mapweave.operators.search import series_lit
from mapweave.operators.traverse import accessed_nodes
from mapweave.operators.tree import Tree
from mapweave.store import materialise

_V = ["vxlo", "vylo", "vxhi", "vyhi"]


def separate_series_first(df: DataFrame, view, query: list[float], theta: float) -> DataFrame:
    """Shape filter over everything, kept, then the view."""
    near = materialise(df.select("series_id", "x", "y", dist_ts(F.col("values"), series_lit(query)).alias("dist")).filter(F.col("dist") <= theta), "near")
    return near.filter(point_in(list(view), F.col("x"), F.col("y"))).select("series_id", "dist")


def separate_space_first(df: DataFrame, view, query: list[float], theta: float) -> DataFrame:
    inside = df.filter(point_in(list(view), F.col("x"), F.col("y")))
    return inside.select("series_id", dist_ts(F.col("values"), series_lit(query)).alias("dist")).filter(F.col("dist") <= theta)


def in_view(df: DataFrame, views: DataFrame) -> DataFrame:
    return df.join(sent(views), point_in([F.col(v) for v in _V], F.col("x"), F.col("y")))


def exact_summary(df: DataFrame, views: DataFrame, k: int, rounds: int = 20) -> DataFrame:
    """Clusters the raw series of each view: grp/kind rows as of ``cluster_bands``. The answer the tree approximates; a
    view's series must fit a worker (``kmeans_ml`` serves beyond)."""
    rows = in_view(df, views)
    points = rows.select(F.col("view_id").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("up"), F.col("values").alias("lo"), F.lit(1).cast("bigint").alias("cnt"))
    return cluster_bands(points, k, rounds, numbering="support")


def rtree_only_summary(tree: Tree, views: DataFrame, k: int, rounds: int = 20) -> DataFrame:
    """Rectangles only: nodes find the leaves, and the members of all of them in the view are read and clustered."""
    q = [F.col(v) for v in _V]
    leaves = tree.nodes.filter("level = 0").join(sent(views), overlaps(q, rect_cols())).select("view_id", F.col("node_id").alias("leaf_id"), *_V)
    rows = tree.members.join(leaves, "leaf_id").filter(point_in(q, F.col("x"), F.col("y")))
    points = rows.select(F.col("view_id").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("up"), F.col("values").alias("lo"), F.lit(1).cast("bigint").alias("cnt"))
    return cluster_bands(points, k, rounds, numbering="support")


def no_counter_counts(tree: Tree, views: DataFrame) -> DataFrame:
    """view_id, node_id, n: what counters would have said, counted from members of the emitted nodes' leaves."""
    from mapweave.operators.traverse import emitted_nodes
    from mapweave.operators.tree import ancestors

    hit = emitted_nodes(tree, views).select("view_id", "node_id")
    return tree.members.select("leaf_id").join(ancestors(tree), "leaf_id").join(hit, "node_id").groupBy("view_id", "node_id").agg(F.count(F.lit(1)).alias("n"))


def grid_cells(df: DataFrame, side_x: float, side_y: float) -> DataFrame:
    """i, j, cnt, up, lo of fixed cells: no tree."""
    cells = df.select(F.floor(F.col("x") / side_x).cast("bigint").alias("i"), F.floor(F.col("y") / side_y).cast("bigint").alias("j"), "values")
    return B.band(cells, ["i", "j"]).join(cells.groupBy("i", "j").agg(F.count(F.lit(1)).alias("cnt")), ["i", "j"])


def grid_summary(df: DataFrame, views: DataFrame, side_x: float, side_y: float, k: int, rounds: int = 20) -> DataFrame:
    """Clusters the cells that a view holds."""
    cells = grid_cells(df, side_x, side_y).withColumn("xlo", F.col("i") * side_x).withColumn("ylo", F.col("j") * side_y)
    held = cells.withColumn("xhi", F.col("xlo") + side_x).withColumn("yhi", F.col("ylo") + side_y).join(sent(views), contains([F.col(v) for v in _V], rect_cols()))
    return cluster_bands(held.select(F.col("view_id").alias("grp"), (F.shiftleft(F.col("i") + (1 << 30), 31) + F.col("j") + (1 << 30)).alias("pid"), "up", "lo", "cnt"), k, rounds, numbering="support")


def early_stop_cost(tree: Tree, views: DataFrame) -> DataFrame:
    """view_id, nodes taken with the early stop and without it (every overlapped node)."""
    with_stop = accessed_nodes(tree, views).groupBy("view_id").agg(F.count(F.lit(1)).alias("with_stop"))
    every = tree.nodes.join(sent(views), overlaps([F.col(v) for v in _V], rect_cols())).groupBy("view_id").agg(F.count(F.lit(1)).alias("without_stop"))
    return with_stop.join(every, "view_id", "left").withColumn("without_stop", F.coalesce("without_stop", F.lit(1).cast("bigint")))
