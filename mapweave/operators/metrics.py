"""Cost and accuracy measures of the tree and of summaries."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from mapweave.operators import band as B
from mapweave.operators.baselines import in_view
from mapweave.operators.distance import dist_ts
from mapweave.operators.search import candidates
from mapweave.operators.summarize import Summary
from mapweave.operators.traverse import access_counts, emitted_nodes, traverse
from mapweave.operators.tree import Tree


def timed(make, repeats: int = 3) -> float:
    """Median seconds of evaluating a frame."""
    times = []
    for _ in range(repeats):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        times.append(time.perf_counter() - began)
    return sorted(times)[len(times) // 2]


def dataset_summary(df: DataFrame, name: str) -> DataFrame:
    """set, area of the extent, number of series, length."""
    return df.agg(F.lit(name).alias("set"), F.round((F.max("x") - F.min("x")) * (F.max("y") - F.min("y")), 4).alias("area"), F.count(F.lit(1)).alias("n_series"), F.max(F.size("values")).alias("w"))


def node_costs(tree: Tree, views: DataFrame, mode: str = "from_root") -> DataFrame:
    """view_id, accessed, opened, emitted nodes, emitted bundles."""
    out = emitted_nodes(tree, views, mode).groupBy("view_id").agg(F.count(F.lit(1)).alias("emitted"))
    rows = traverse(tree, views, mode).groupBy("view_id").agg(F.count(F.lit(1)).alias("emitted_bundles"))
    none = F.lit(0).cast("bigint")
    return access_counts(tree, views, mode).join(out, "view_id", "left").join(rows, "view_id", "left").select("view_id", "accessed", "opened", F.coalesce("emitted", none).alias("emitted"), F.coalesce("emitted_bundles", none).alias("emitted_bundles"))


def read_costs(tree: Tree, views: DataFrame) -> DataFrame:
    """view_id, node rows that a view's walk takes, bundle rows that it reads, and the bytes of both at 8 bytes a number
    (a node: its id, level, parent, counter and two rectangles; a bundle: its two series, id, number and counter)."""
    rows = traverse(tree, views).groupBy("view_id").agg(F.count(F.lit(1)).alias("bundles"))
    both = access_counts(tree, views).join(rows, "view_id", "left").select("view_id", F.col("accessed").alias("nodes"), F.coalesce("bundles", F.lit(0).cast("bigint")).alias("bundles"))
    return both.withColumn("bytes", F.col("nodes") * 96 + F.col("bundles") * (16 * tree.width + 24))


def coverage(tree: Tree, views: DataFrame, leaf_policy: str = "drop") -> DataFrame:
    """view_id, counted by the walk, truly in the view, and their ratio (1 for an empty view)."""
    counted = traverse(tree, views, leaf_policy=leaf_policy).groupBy("view_id").agg(F.sum("cnt").alias("counted"))
    true = in_view(tree.members.select("x", "y"), views).groupBy("view_id").agg(F.count(F.lit(1)).alias("in_view"))
    none = F.lit(0).cast("bigint")
    both = views.select("view_id").join(counted, "view_id", "left").join(true, "view_id", "left").select("view_id", F.coalesce("counted", none).alias("counted"), F.coalesce("in_view", none).alias("in_view"))
    return both.withColumn("coverage", F.when(F.col("in_view") > 0, F.col("counted") / F.col("in_view")).otherwise(F.lit(1.0)))


def band_soundness(tree: Tree, views: DataFrame, summary: Summary) -> DataFrame:
    """view_id, series in view, and how many of them lie inside a final band."""
    rows = in_view(tree.members.select("series_id", "x", "y", "values"), views).select("view_id", "series_id", "values")
    met = rows.join(F.broadcast(summary.bundles.select("view_id", "up", "lo")), "view_id", "left").withColumn("ok", F.coalesce(B.in_band(F.col("values"), F.col("up"), F.col("lo")), F.lit(False)))
    one = met.groupBy("view_id", "series_id").agg(F.max(F.col("ok").cast("int")).alias("ok"))
    return one.groupBy("view_id").agg(F.count(F.lit(1)).alias("in_view"), F.sum("ok").alias("inside"))


def band_width_ratio(summary: Summary, exact_rows: DataFrame) -> DataFrame:
    """view_id, support-weighted mean width of the tree's bands and of the exact ones, and their ratio."""
    wide = lambda df, n: df.groupBy("view_id").agg((F.sum(B.band_width(F.col("up"), F.col("lo")) * F.col("c")) / F.sum("c")).alias(n))
    ours = wide(summary.bundles.withColumn("c", F.col("support")), "tree_width")
    exact = wide(exact_rows.filter("kind = 'b'").select(F.col("grp").alias("view_id"), "up", "lo", F.col("cnt").alias("c")), "exact_width")
    return ours.join(exact, "view_id").withColumn("ratio", F.col("tree_width") / F.col("exact_width"))


def cluster_cost(rows: DataFrame) -> DataFrame:
    """Sum of squared distances to cluster means of (view_id, label, values) rows: view_id, cost."""
    means = rows.select("view_id", "label", F.posexplode("values").alias("t", "v")).groupBy("view_id", "label", "t").agg(F.avg("v").alias("m"), F.sum(F.col("v") * F.col("v")).alias("s2"), F.count(F.lit(1)).alias("n"))
    return means.groupBy("view_id").agg(F.sum(F.col("s2") - F.col("n") * F.col("m") * F.col("m")).alias("cost"))


def purity(rows: DataFrame, label: str, truth: str) -> DataFrame:
    """Share of rows whose true label is the commonest of their cluster."""
    n = rows.groupBy(label, truth).agg(F.count(F.lit(1)).alias("n"))
    return n.groupBy(label).agg(F.max("n").alias("top"), F.sum("n").alias("all")).agg(F.sum("top").alias("hits"), F.sum("all").alias("n"), (F.sum("top") / F.sum("all")).alias("purity"))


def pair_agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rand index of two labelings (id, label), from counts of label pairs; no pair of rows is formed."""
    both = a.select("id", F.col("label").alias("la")).join(b.select("id", F.col("label").alias("lb")), "id")
    pairs = lambda c: c * (c - 1) / 2
    cells = both.groupBy("la", "lb").agg(F.count(F.lit(1)).alias("n"))
    sa = cells.groupBy("la").agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("sa"))
    sb = cells.groupBy("lb").agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("sb"))
    total = cells.agg(F.sum(pairs(F.col("n"))).alias("s"), F.sum("n").alias("n"))
    return total.join(sa).join(sb).select(((pairs(F.col("n")) + 2 * F.col("s") - F.col("sa") - F.col("sb")) / pairs(F.col("n"))).alias("rand"))


def pruning_ratio(tree: Tree, view, query: list[float], theta: float) -> DataFrame:
    """n, candidates left for the exact test, and 1 - candidates/n."""
    left = candidates(tree, query, theta, view).agg(F.count(F.lit(1)).alias("candidates"))
    return left.select(F.lit(tree.n).cast("bigint").alias("n"), "candidates", (1 - F.col("candidates") / F.lit(tree.n)).alias("pruning_ratio"))


def regions_per_bundle(summary: Summary) -> DataFrame:
    return summary.regions.groupBy("view_id", "bundle").agg(F.count(F.lit(1)).alias("regions"), F.sum("cnt").alias("objects"), F.max("cnt").alias("largest"))


def index_bytes(spark, path: str) -> DataFrame:
    """part, files, bytes of a saved tree."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    out = []
    for part in ("nodes", "bundles", "members"):
        p = jvm.org.apache.hadoop.fs.Path(f"{path}/{part}")
        s = p.getFileSystem(conf).getContentSummary(p)
        out.append((part, s.getFileCount(), s.getLength()))
    return spark.createDataFrame(out, "part string, files bigint, bytes bigint")


def series_distance_to_summary(tree: Tree, views: DataFrame, summary: Summary) -> DataFrame:
    """view_id, mean distance of a series in view to the nearest final mid-line."""
    rows = in_view(tree.members.select("series_id", "x", "y", "values"), views).select("view_id", "series_id", "values")
    met = rows.join(F.broadcast(summary.bundles.select("view_id", "mid")), "view_id").select("view_id", "series_id", dist_ts(F.col("values"), F.col("mid")).alias("d"))
    best = met.withColumn("r", F.row_number().over(Window.partitionBy("view_id", "series_id").orderBy("d"))).filter("r = 1")
    return best.groupBy("view_id").agg(F.avg("d").alias("mean_dist"))
