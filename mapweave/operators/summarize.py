"""Steps 2 and 3 of a view query, and what a map shows of the answer."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from mapweave.operators import band as B
from mapweave.operators.cluster import cluster_bands
from mapweave.operators.geometry import point_in, sent
from mapweave.operators.traverse import depth_for, point_id, traverse
from mapweave.operators.tree import Tree
from mapweave.schemas import BUNDLE_STEP, RECT
from mapweave.store import materialise


@dataclass(frozen=True)
class Summary:
    """bundles: view_id, bundle, up, lo, mid, support. regions: view_id, bundle, rectangle, cnt. labels: which emitted
    bundle went where: view_id, node_id, node_bundle, bundle."""

    bundles: DataFrame
    regions: DataFrame
    labels: DataFrame


def cluster_emitted(emitted: DataFrame, k: int, rounds: int = 20, weight: str = "none", init: str = "rank") -> Summary:
    """Clusters emitted bundles per view by their mid-lines; bands are merged and counters summed by rectangle."""
    kept = materialise(emitted, "emitted")
    points = kept.select(F.col("view_id").alias("grp"), point_id().alias("pid"), "up", "lo", "cnt")
    made = materialise(cluster_bands(points, k, rounds, "mid", weight, "support", init), "clustered")
    labels = made.filter("kind = 'm'").select(F.col("grp").alias("view_id"), F.expr(f"pid div {BUNDLE_STEP}").alias("node_id"), (F.col("pid") % BUNDLE_STEP).cast("int").alias("node_bundle"), F.col("label").alias("bundle"))
    bundles = made.filter("kind = 'b'").select(F.col("grp").alias("view_id"), F.col("label").alias("bundle"), "up", "lo", B.mid(F.col("up"), F.col("lo")).alias("mid"), F.col("cnt").alias("support"))
    rects = kept.select("view_id", "node_id", F.col("bundle").alias("node_bundle"), *RECT, "cnt")
    regions = rects.join(labels, ["view_id", "node_id", "node_bundle"]).groupBy("view_id", "bundle", *RECT).agg(F.sum("cnt").alias("cnt"))
    return Summary(bundles, regions, labels)


def summarize(tree: Tree, views: DataFrame, k: int = 5, rounds: int = 20, mode: str = "from_root", leaf_policy: str = "drop", early_stop: bool = True, max_depth=None, emit_root: bool = False, weight: str = "none", interval: tuple[int, int] | None = None) -> Summary:
    """At most k bundles per view with the rectangles and counts where each occurs. ``max_depth`` "auto" caps the depth
    so that a view's clustering stays bounded; ``interval`` summarises a stretch of the series only."""
    depth = depth_for(tree, views) if max_depth == "auto" else max_depth
    emitted = traverse(tree, views, mode, leaf_policy, early_stop, depth, emit_root)
    if tree.params.paa == "halve":
        # bundles of several levels have several resolutions; each is stretched to the finest
        stretch = lambda c: F.transform(F.sequence(F.lit(0), F.lit(tree.width - 1)), lambda t: F.element_at(F.col(c), F.floor(t * F.size(c) / tree.width).cast("int") + 1))
        emitted = emitted.withColumn("up", stretch("up")).withColumn("lo", stretch("lo"))
    if interval:
        emitted = B.time_slice(emitted, *interval, ("up", "lo"))
    return cluster_emitted(emitted, k, rounds, weight)


def flat_bands(summary: Summary) -> DataFrame:
    """view_id, bundle, t, up, lo, mid, support: the legend of a map."""
    return summary.bundles.select("view_id", "bundle", "support", F.posexplode(F.arrays_zip("up", "lo", "mid")).alias("t", "p")).select("view_id", "bundle", "t", "p.up", "p.lo", "p.mid", "support")


legend = flat_bands


def nested(summary: Summary) -> DataFrame:
    """One row per bundle with its list of regions."""
    lists = summary.regions.groupBy("view_id", "bundle").agg(F.array_sort(F.collect_list(F.struct(*RECT, "cnt"))).alias("regions"))
    return summary.bundles.join(lists, ["view_id", "bundle"])


def bundle_support(summary: Summary) -> DataFrame:
    """Series of each bundle and their share of the view."""
    total = F.sum("support").over(Window.partitionBy("view_id"))
    return summary.bundles.select("view_id", "bundle", "support", (F.col("support") / total).alias("share"))


def bundle_extent(regions: DataFrame) -> DataFrame:
    """Union rectangle, number of regions and count-weighted centroid of each bundle."""
    cx, cy = (F.col("xlo") + F.col("xhi")) / 2, (F.col("ylo") + F.col("yhi")) / 2
    return regions.groupBy("view_id", "bundle").agg(
        F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"),
        F.count(F.lit(1)).alias("n_regions"), F.sum("cnt").alias("cnt"), (F.sum(cx * F.col("cnt")) / F.sum("cnt")).alias("cx"), (F.sum(cy * F.col("cnt")) / F.sum("cnt")).alias("cy"),
    )


def select_bundle(summary: Summary, bundle: int) -> DataFrame:
    return summary.regions.filter(F.col("bundle") == bundle)


def density_class(regions: DataFrame, how: str = "quantile", cuts: tuple[float, float] | None = None) -> DataFrame:
    """Regions with a colour class by count: green, yellow, red. quantile: thirds of the view's regions by rank;
    fixed: below, between and from the two cuts on."""
    if how == "fixed":
        c = F.when(F.col("cnt") < cuts[0], "green").when(F.col("cnt") < cuts[1], "yellow").otherwise("red")
    else:
        third = F.ntile(3).over(Window.partitionBy("view_id").orderBy("cnt", "bundle", *RECT))
        c = F.element_at(F.array(F.lit("green"), F.lit("yellow"), F.lit("red")), third)
    return regions.withColumn("color", c)


def draw_mode(tree: Tree, views: DataFrame, max_items: int = 50) -> DataFrame:
    """view_id, n, mode: single series up to ``max_items`` in the view, aggregates beyond. Places stay where they are: the
    views are sent to them, counted there, and views without a series come back by an outer join of counts."""
    q = [F.col(f"v{c}") for c in RECT]
    inside = tree.members.select("x", "y").join(sent(views), point_in(q, F.col("x"), F.col("y")))
    found = inside.groupBy("view_id").agg(F.count(F.lit(1)).alias("n"))
    n = views.select("view_id").join(found, "view_id", "left").select("view_id", F.coalesce("n", F.lit(0).cast("bigint")).alias("n"))
    return n.withColumn("mode", F.when(F.col("n") <= max_items, "series").otherwise("aggregate"))


def pattern_centroids(tree: Tree, views: DataFrame, summary: Summary) -> DataFrame:
    """view_id, bundle, cnt, cx, cy: count and mean place of the series of each bundle, from members. ``bundle_extent`` gives
    the weighted centre of the rectangles, which needs no members."""
    rows = None
    for b in range(summary.bundles.agg(F.coalesce(F.max("bundle") + 1, F.lit(0))).first()[0]):
        one = bundle_members(tree, summary, b).select("view_id", F.lit(b).alias("bundle"), "x", "y")
        rows = one if rows is None else rows.unionByName(one)
    if rows is None:
        return summary.bundles.select("view_id", "bundle", F.col("support").alias("cnt"), F.lit(0.0).alias("cx"), F.lit(0.0).alias("cy"))
    return rows.groupBy("view_id", "bundle").agg(F.count(F.lit(1)).alias("cnt"), F.avg("x").alias("cx"), F.avg("y").alias("cy"))


def bundle_members(tree: Tree, summary: Summary, bundle: int) -> DataFrame:
    """view_id and series of one bundle: emitted bundles are followed down the parent_bundle links to the leaves."""
    now = summary.labels.filter(F.col("bundle") == bundle).select("view_id", "node_id", F.col("node_bundle").alias("b"))
    leaves = None
    links = tree.bundles.filter("parent_bundle is not null").join(tree.nodes.select("node_id", "parent_id"), "node_id").select(F.col("node_id").alias("child"), F.col("bundle").alias("cb"), "parent_id", "parent_bundle")
    for _ in range(tree.height + 1):
        here = now.filter(F.col("node_id") < F.lit(1 << 40))
        leaves = here if leaves is None else leaves.unionByName(here)
        now = now.join(links, (F.col("node_id") == F.col("parent_id")) & (F.col("b") == F.col("parent_bundle"))).select("view_id", F.col("child").alias("node_id"), F.col("cb").alias("b"))
    return tree.members.join(leaves, (F.col("leaf_id") == F.col("node_id")) & (F.col("leaf_bundle") == F.col("b"))).select("view_id", "series_id", "leaf_id", "x", "y", "values")


def drill_down(tree: Tree, views: DataFrame, summary: Summary, bundle: int, k: int, rounds: int = 20) -> DataFrame:
    """A new summary of one bundle's series only: view_id, bundle, up, lo, cnt."""
    rows = bundle_members(tree, summary, bundle)
    points = rows.select(F.col("view_id").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("up"), F.col("values").alias("lo"), F.lit(1).cast("bigint").alias("cnt"))
    made = cluster_bands(points, k, rounds, numbering="support").filter("kind = 'b'")
    return made.select(F.col("grp").alias("view_id"), F.col("label").alias("bundle"), "up", "lo", "cnt")


def profile(df: DataFrame, values: Column, key: list[str]) -> DataFrame:
    """Weekly series by their shape: weekday and weekend means, local peaks of the mean day, and its morning (before
    12) and evening (from 12) peak hours."""
    long = df.select(*key, F.posexplode(values).alias("t", "v"))
    sides = long.groupBy(*key).agg(F.avg(F.when(F.col("t") < 120, F.col("v"))).alias("weekday"), F.avg(F.when(F.col("t") >= 120, F.col("v"))).alias("weekend"))
    hours = long.groupBy(*key, (F.col("t") % 24).alias("hour")).agg(F.round(F.avg("v"), 9).alias("v"))
    w = Window.partitionBy(*key).orderBy("hour")
    peaks = hours.withColumn("b", F.lag("v").over(w)).withColumn("a", F.lead("v").over(w))
    top = peaks.groupBy(*key).agg(
        F.count(F.when((F.col("v") > F.coalesce("b", F.lit(-1e300))) & (F.col("v") > F.coalesce("a", F.lit(-1e300))), 1)).alias("peaks"),
        F.max(F.when(F.col("hour") < 12, F.struct("v", (-F.col("hour")).alias("h")))).alias("m"), F.max(F.when(F.col("hour") >= 12, F.struct("v", (-F.col("hour")).alias("h")))).alias("e"),
    )
    return sides.join(top, key).select(*key, "weekday", "weekend", "peaks", (-F.col("m.h")).alias("morning_peak"), (-F.col("e.h")).alias("evening_peak"))


def map_features(summary: Summary) -> DataFrame:
    """One GeoJSON-like line per region."""
    ring = F.array(F.array("xlo", "ylo"), F.array("xhi", "ylo"), F.array("xhi", "yhi"), F.array("xlo", "yhi"), F.array("xlo", "ylo"))
    body = F.struct(F.lit("Feature").alias("type"), F.struct(F.lit("Polygon").alias("type"), F.array(ring).alias("coordinates")).alias("geometry"), F.struct("view_id", "bundle", "cnt", "color").alias("properties"))
    return density_class(summary.regions).select(F.to_json(body).alias("value"))


def write_map(summary: Summary, path: str, fmt: str = "text") -> None:
    if fmt == "text":
        map_features(summary).write.mode("overwrite").text(path)
    else:
        nested(summary).write.mode("overwrite").format(fmt).save(path)
