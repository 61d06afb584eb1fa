"""Hybrid search over place and shape. Nodes are pruned by rectangle, bundles by a lower bound on the distance to any
member; surviving leaves give their series for the exact test."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mapweave.operators import band as B
from mapweave.operators import reduce as R
from mapweave.operators.distance import dist_sp, dist_ts
from mapweave.operators.geometry import mindist, overlaps, point_in, rect_cols
from mapweave.operators.tree import Tree

#: Places of a grid cell that one part of a join holds.
CELL_ROWS = 2_000


def series_lit(values: list[float]) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def candidates(tree: Tree, query: list[float], theta: float, view=None, place=None, radius: float | None = None) -> DataFrame:
    """Members of leaf bundles that can hold an answer: leaf rectangle meets the view or circle, and the bundle's band
    is within ``theta`` of the query."""
    leaves = tree.nodes.filter("level = 0")
    if view is not None:
        leaves = leaves.filter(overlaps(list(view), rect_cols()))
    if place is not None:
        leaves = leaves.filter(mindist(F.lit(float(place[0])), F.lit(float(place[1])), rect_cols()) <= radius)
    near = tree.bundles.filter("level = 0").join(leaves.select("node_id"), "node_id").filter(B.dist_to_band(series_lit(query), F.col("up"), F.col("lo")) <= theta)
    return tree.members.join(near.select(F.col("node_id").alias("leaf_id"), F.col("bundle").alias("leaf_bundle")), ["leaf_id", "leaf_bundle"], "left_semi")


def search_rect_ts(tree: Tree, view, query: list[float], theta: float) -> DataFrame:
    """series_id, dist of series inside the view within ``theta`` of the query."""
    d = dist_ts(F.col("values"), series_lit(query))
    return candidates(tree, query, theta, view).filter(point_in(list(view), F.col("x"), F.col("y"))).select("series_id", d.alias("dist")).filter(F.col("dist") <= theta)


def search_radius_ts(tree: Tree, x: float, y: float, radius: float, query: list[float], theta: float) -> DataFrame:
    d = dist_ts(F.col("values"), series_lit(query))
    far = dist_sp(F.col("x"), F.col("y"), F.lit(float(x)), F.lit(float(y)))
    return candidates(tree, query, theta, place=(x, y), radius=radius).filter(far <= radius).select("series_id", d.alias("dist")).filter(F.col("dist") <= theta)


def topk_ts(tree: Tree, view, query: list[float], k: int) -> DataFrame:
    """The k series inside the view nearest to the query. A first probe of the leaf bundle nearest to the query gives a
    distance that the answer can't exceed; the second pass prunes with it."""
    q, d = series_lit(query), dist_ts(F.col("values"), series_lit(query))
    leaves = tree.nodes.filter((F.col("level") == 0) & overlaps(list(view), rect_cols())).select("node_id")
    near = tree.bundles.filter("level = 0").join(leaves, "node_id").select(F.col("node_id").alias("leaf_id"), F.col("bundle").alias("leaf_bundle"), B.dist_to_band(q, F.col("up"), F.col("lo")).alias("lb")).orderBy("lb", "leaf_id", "leaf_bundle").limit(8)
    probe = tree.members.join(F.broadcast(near), ["leaf_id", "leaf_bundle"], "left_semi").filter(point_in(list(view), F.col("x"), F.col("y"))).select(d.alias("dist")).orderBy("dist").limit(k).collect()
    theta = probe[-1]["dist"] if len(probe) == k else float("inf")
    rows = candidates(tree, query, theta, view).filter(point_in(list(view), F.col("x"), F.col("y"))).select("series_id", d.alias("dist"))
    return rows.orderBy("dist", "series_id").limit(k)


def topk_hybrid(tree: Tree, x: float, y: float, query: list[float], alpha: float, k: int, max_sp: float = 1.0, max_ts: float = 1.0) -> DataFrame:
    """The k series with the smallest alpha * spatial + (1 - alpha) * series distance, both normalised."""
    q = series_lit(query)
    bound = tree.bundles.filter("level = 0").join(tree.nodes.select("node_id", *[c for c in ("xlo", "ylo", "xhi", "yhi")]), "node_id").select(
        F.col("node_id").alias("leaf_id"), F.col("bundle").alias("leaf_bundle"),
        (alpha * mindist(F.lit(float(x)), F.lit(float(y)), rect_cols()) / max_sp + (1 - alpha) * B.dist_to_band(q, F.col("up"), F.col("lo")) / max_ts).alias("lb"))
    score = (alpha * dist_sp(F.col("x"), F.col("y"), F.lit(float(x)), F.lit(float(y)), max_sp) + (1 - alpha) * dist_ts(F.col("values"), q, max_ts)).alias("score")
    near = bound.orderBy("lb", "leaf_id", "leaf_bundle").limit(8)
    probe = tree.members.join(F.broadcast(near), ["leaf_id", "leaf_bundle"], "left_semi").select(score).orderBy("score").limit(k).collect()
    theta = probe[-1]["score"] if len(probe) == k else float("inf")
    rows = tree.members.join(bound.filter(F.col("lb") <= theta + 1e-12), ["leaf_id", "leaf_bundle"], "left_semi")
    return rows.select("series_id", score).orderBy("score", "series_id").limit(k)


def join_hybrid(df: DataFrame, eps_sp: float, theta: float) -> DataFrame:
    """a, b, dist (a < b) of pairs within ``eps_sp`` in place and ``theta`` in shape: equi-join of places on grid cells of
    side eps_sp, each place visiting its own cell and four neighbours (the other four visit it), then the test of the
    places; values are fetched for the pairs that pass it only. A cell of more than ``CELL_ROWS`` places is met in parts."""
    side = float(eps_sp)
    places = df.select("series_id", "x", "y", F.floor(F.col("x") / side).cast("bigint").alias("ci"), F.floor(F.col("y") / side).cast("bigint").alias("cj"))
    # a cell in this table has over CELL_ROWS places, so the table is that much smaller than the set
    full = places.groupBy("ci", "cj").agg(F.ceil(F.count(F.lit(1)) / CELL_ROWS).cast("int").alias("parts")).filter("parts > 1")
    steps = F.array(*[F.struct(F.lit(i).alias("di"), F.lit(j).alias("dj")) for i, j in ((0, 0), (0, 1), (1, -1), (1, 0), (1, 1))])
    left = places.join(full, ["ci", "cj"], "left").select(F.col("series_id").alias("p"), F.col("x").alias("px"), F.col("y").alias("py"), "ci", "cj", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)).alias("part"))
    visits = places.withColumn("s", F.explode(steps)).select(F.col("series_id").alias("q"), F.col("x").alias("qx"), F.col("y").alias("qy"), (F.col("ci") + F.col("s.di")).alias("ci"), (F.col("cj") + F.col("s.dj")).alias("cj"), ((F.col("s.di") == 0) & (F.col("s.dj") == 0)).alias("home"))
    right = visits.join(full, ["ci", "cj"], "left").withColumn("part", F.pmod(F.xxhash64("q"), F.coalesce("parts", F.lit(1))).cast("int")).drop("parts")
    near = left.join(right, ["ci", "cj", "part"]).filter((~F.col("home") | (F.col("p") < F.col("q"))) & (dist_sp(F.col("px"), F.col("py"), F.col("qx"), F.col("qy")) <= eps_sp))
    pairs = near.select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"))
    values = lambda n: df.select(F.col("series_id").alias(n), F.col("values").alias(f"{n}v"))
    return pairs.join(values("a"), "a").join(values("b"), "b").select("a", "b", dist_ts(F.col("av"), F.col("bv")).alias("dist")).filter(F.col("dist") <= theta)


def search_haar(df: DataFrame, view, query: list[float], theta: float, keep: int = 8) -> DataFrame:
    """series_id, dist, with a filter on the distance of Haar prefixes before the exact test."""
    w = len(query)
    pre = dist_ts(R.haar(F.col("values"), w, keep), R.haar(series_lit(query), w, keep))
    rows = df.filter(point_in(list(view), F.col("x"), F.col("y"))).filter(pre <= theta + 1e-9)
    return rows.select("series_id", dist_ts(F.col("values"), series_lit(query)).alias("dist")).filter(F.col("dist") <= theta)


def search_sax(df: DataFrame, view, query: list[float], theta: float, segments: int = 8, letters: int = 6) -> DataFrame:
    """series_id, dist between standardised series, with a filter on words before the exact test."""
    w = len(query)
    rows = df.filter(point_in(list(view), F.col("x"), F.col("y"))).withColumn("z", R.standardised(F.col("values"), w))
    zq = R.standardised(series_lit(query), w)
    word, wq = R.sax(R.paa(F.col("z"), w, segments), letters), R.sax(R.paa(zq, w, segments), letters)
    rows = rows.withColumn("word", word).withColumn("wq", wq).filter(R.sax_mindist(F.col("word"), F.col("wq"), w, segments, letters) <= theta + 1e-9)
    return rows.select("series_id", dist_ts(F.col("z"), zq).alias("dist")).filter(F.col("dist") <= theta)
