"""The space-series tree as tables.

nodes     node_id, level (0 = leaf), parent_id, n_entries, n_series, rectangle, parent's rectangle
bundles   node_id, level, bundle, up, lo, cnt, parent_bundle
members   series_id, leaf_id, leaf_bundle, x, y, values

A node's bundles cluster what lies below it: a leaf's series, an inner node's child bundles. The root's children
carry an infinite parent rectangle, so the filter of a view needs no special case for them."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.operators import band as B
from mapweave.operators import reduce as R
from mapweave.operators.cluster import cluster_bands
from mapweave.operators.geometry import placed as usable
from mapweave.operators.geometry import whole_values
from mapweave.operators.pack import pack
from mapweave.schemas import BUNDLE_STEP, LEVEL_STEP, RECT, TreeParams
from mapweave.store import materialise

INF = float("inf")


@dataclass(frozen=True)
class Tree:
    nodes: DataFrame
    bundles: DataFrame
    members: DataFrame
    params: TreeParams
    height: int
    n: int
    width: int

    @property
    def root_id(self) -> int:
        return self.height * LEVEL_STEP

    def save(self, path: str) -> None:
        self.nodes.write.mode("overwrite").partitionBy("level").parquet(f"{path}/nodes")
        self.bundles.write.mode("overwrite").partitionBy("level").parquet(f"{path}/bundles")
        # members of a leaf lie together, leaves in packing order
        parts = max(1, int(self.nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        self.members.repartitionByRange(parts, "leaf_id").sortWithinPartitions("leaf_id", "series_id").write.mode("overwrite").parquet(f"{path}/members")
        p = self.params
        row = (p.m, p.M, p.k0, p.rounds, p.packing, p.band_distance, p.count_mode, p.weight, None if p.paa is None else str(p.paa), p.init, self.height, self.n, self.width)
        names = "m int, M_ int, k0 int, rounds int, packing string, band_distance string, count_mode string, weight string, paa string, init string, height int, n bigint, width int"
        self.nodes.sparkSession.createDataFrame([row], names).coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def load(spark: SparkSession, path: str) -> Tree:
    r = spark.read.parquet(f"{path}/meta").first()
    paa = r["paa"] if r["paa"] in (None, "halve") else int(r["paa"])
    params = TreeParams(r["m"], r["M_"], r["k0"], r["rounds"], r["packing"], r["band_distance"], r["count_mode"], r["weight"], paa, r["init"])
    return Tree(spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/bundles"), spark.read.parquet(f"{path}/members"), params, r["height"], r["n"], r["width"])


def pack_levels(df: DataFrame, params: TreeParams) -> tuple[DataFrame, DataFrame, int, int]:
    """(placed series, nodes, height, n): the spatial half of the build."""
    series = usable(df)
    # places are packed alone: values move once, with their leaf
    places = materialise(series.select(F.col("series_id").alias("id"), "x", "y"), "places")
    n = places.count()
    groups = pack(places, n, params.packing, params.m, params.M).select(F.col("id").alias("series_id"), F.col("grp").alias("leaf_id"))
    placed = materialise(series.join(groups, "series_id"), "placed")
    level, levels = 0, []
    current = placed.groupBy(F.col("leaf_id").alias("node_id")).agg(F.count(F.lit(1)).alias("n_entries"), F.count(F.lit(1)).alias("n_series"), F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"))
    current = materialise(current, "level0")
    count = current.count()
    while count > 1:
        centres = current.select(F.col("node_id").alias("id"), ((F.col("xlo") + F.col("xhi")) / 2).alias("x"), ((F.col("ylo") + F.col("yhi")) / 2).alias("y"))
        grouped = materialise(pack(centres, count, "tile" if params.packing == "insert" else params.packing, params.m, params.M).select(F.col("id").alias("node_id"), ((level + 1) * LEVEL_STEP + F.col("grp")).alias("parent_id")), "parents")
        levels.append(current.join(grouped, "node_id").withColumn("level", F.lit(level)))
        level += 1
        above = levels[-1].groupBy(F.col("parent_id").alias("node_id")).agg(F.count(F.lit(1)).alias("n_entries"), F.sum("n_series").alias("n_series"), F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"))
        current = materialise(above, f"level{level}")
        count = current.count()
    levels.append(current.withColumn("parent_id", F.lit(None).cast("bigint")).withColumn("level", F.lit(level)))
    nodes = levels[0]
    for more in levels[1:]:
        nodes = nodes.unionByName(more)
    parents = nodes.select(F.col("node_id").alias("parent_id"), *[F.col(c).alias(f"p{c}") for c in RECT])
    free = (F.col("level") >= level - 1)
    joined = nodes.join(parents, "parent_id", "left")
    for c, v in zip(RECT, (-INF, -INF, INF, INF), strict=True):
        joined = joined.withColumn(f"p{c}", F.when(free, F.lit(v)).otherwise(F.col(f"p{c}")))
    cols = ["node_id", "level", "parent_id", "n_entries", "n_series", *RECT, *[f"p{c}" for c in RECT]]
    return placed, materialise(joined.select(*cols), "nodes"), level, n


def build_tree(df: DataFrame, params: TreeParams = TreeParams()) -> Tree:
    """Packs the series, then bundles level by level from the leaves up; each level is written before the next. Series
    without a place or with a missing value are left out (``sources.series.rejected`` lists them); series of unequal
    lengths raise."""
    # sets are often computed, and are read three times here
    stored = materialise(df.select("series_id", "x", "y", "values"), "series")
    placed, nodes, height, n = pack_levels(stored.filter(whole_values()), params)
    least, w = placed.agg(F.coalesce(F.min(F.size("values")), F.lit(0)), F.coalesce(F.max(F.size("values")), F.lit(0))).first()
    if least != w:
        off = [r[0] for r in placed.filter(F.size("values") != w).select("series_id").orderBy("series_id").limit(5).collect()]
        raise ValueError(f"series of unequal length (expected {w}), for example {off}")
    size = params.level_resolution(0, w)
    values = F.col("values") if size == w else R.paa(F.col("values"), w, size)
    points = placed.select(F.col("leaf_id").alias("grp"), F.col("series_id").alias("pid"), values.alias("up"), values.alias("lo"), F.lit(1).cast("bigint").alias("cnt"))
    made = materialise(cluster_bands(points, params.level_k(0), params.rounds, params.band_distance, params.weight, "member", params.init), "bundles0")
    labels = made.filter("kind = 'm'").select(F.col("pid").alias("series_id"), F.col("label").alias("leaf_bundle"))
    members = materialise(placed.join(labels, "series_id").select("series_id", "leaf_id", "leaf_bundle", "x", "y", "values"), "members")
    below = made.filter("kind = 'b'").select(F.col("grp").alias("node_id"), F.col("label").alias("bundle"), "up", "lo", "cnt")
    done = []
    for level in range(1, height + 1):
        own = nodes.filter(F.col("level") == level - 1).select("node_id", "parent_id")
        before, after = params.level_resolution(level - 1, w), params.level_resolution(level, w)
        cut = (lambda c: F.col(c)) if after == before else (lambda c, b=before, a=after: R.paa_envelope(F.col("up"), F.col("lo"), b, a)[c == "lo"])
        points = below.join(own, "node_id").select(F.col("parent_id").alias("grp"), (F.col("node_id") * BUNDLE_STEP + F.col("bundle")).alias("pid"), cut("up").alias("up"), cut("lo").alias("lo"), "cnt")
        made = materialise(cluster_bands(points, params.level_k(level), params.rounds, params.band_distance, params.weight, "member", params.init), f"bundles{level}")
        took = made.filter("kind = 'm'").select("pid", F.col("label").alias("parent_bundle"))
        done.append(below.withColumn("pid", F.col("node_id") * BUNDLE_STEP + F.col("bundle")).join(took, "pid").drop("pid").withColumn("level", F.lit(level - 1)))
        below = made.filter("kind = 'b'").select(F.col("grp").alias("node_id"), F.col("label").alias("bundle"), "up", "lo", "cnt")
    done.append(below.withColumn("parent_bundle", F.lit(None).cast("int")).withColumn("level", F.lit(height)))
    bundles = done[0]
    for more in done[1:]:
        bundles = bundles.unionByName(more)
    tree = Tree(nodes, materialise(bundles.select("node_id", "level", "bundle", "up", "lo", "cnt", "parent_bundle"), "bundles"), members, params, height, n, w)
    if params.count_mode == "contained":
        found = contained_counts(tree).select("node_id", "bundle", F.col("contained").alias("cnt"))
        tree = replace(tree, bundles=materialise(tree.bundles.drop("cnt").join(found, ["node_id", "bundle"]).select("node_id", "level", "bundle", "up", "lo", "cnt", "parent_bundle"), "contained"))
    return tree


def ancestors(tree: Tree) -> DataFrame:
    """(leaf_id, node_id) of every leaf and all nodes over it, itself included."""
    up = tree.nodes.select("node_id", "parent_id")
    now = tree.nodes.filter("level = 0").select(F.col("node_id").alias("leaf_id"), "node_id")
    out = now
    for _ in range(tree.height):
        now = now.join(up, "node_id").select("leaf_id", F.col("parent_id").alias("node_id")).filter("node_id is not null")
        out = out.unionByName(now)
    return out


def contained_counts(tree: Tree) -> DataFrame:
    """node_id, bundle, cnt, contained: series below the node that lie inside the bundle's band. A series can lie in
    several bands, so contained is never under cnt (at full resolution)."""
    rows = tree.members.select("leaf_id", "values").join(ancestors(tree), "leaf_id").join(tree.bundles.select("node_id", "bundle", "up", "lo"), "node_id").filter(B.in_band(F.col("values"), F.col("up"), F.col("lo")))
    inside = rows.groupBy("node_id", "bundle").agg(F.count(F.lit(1)).alias("contained"))
    return tree.bundles.select("node_id", "bundle", "cnt").join(inside, ["node_id", "bundle"], "left").withColumn("contained", F.coalesce("contained", F.lit(0).cast("bigint")))


def validate(tree: Tree) -> DataFrame:
    """Broken invariants, one row each: counters, fills, nesting of rectangles and bands."""
    n, b, root = tree.nodes, tree.bundles, tree.height
    sums = b.groupBy("node_id").agg(F.sum("cnt").alias("c"), F.count(F.lit(1)).alias("k")).join(n, "node_id")
    bad = [
        sums.filter((F.col("c") != F.col("n_series")) & F.lit(tree.params.count_mode == "members")).select(F.lit("counters").alias("rule"), "node_id"),
        sums.filter(F.col("k") > F.lit(tree.params.level_k(tree.height))).select(F.lit("bundles").alias("rule"), "node_id"),
        n.filter((F.col("n_entries") > tree.params.M) | ((F.col("level") < root) & (F.col("n_entries") < tree.params.m))).select(F.lit("fill").alias("rule"), "node_id"),
        n.filter((F.col("level") < root - 1) & ~((F.col("xlo") >= F.col("pxlo")) & (F.col("ylo") >= F.col("pylo")) & (F.col("xhi") <= F.col("pxhi")) & (F.col("yhi") <= F.col("pyhi")))).select(F.lit("nesting").alias("rule"), "node_id"),
    ]
    bad.append(b.groupBy("node_id", "bundle").agg(F.count(F.lit(1)).alias("k")).filter("k > 1").select(F.lit("repeated").alias("rule"), "node_id"))
    bad.append(n.groupBy("node_id").agg(F.count(F.lit(1)).alias("k")).filter("k > 1").select(F.lit("repeated").alias("rule"), "node_id"))
    if tree.params.paa is None:
        over = b.filter("parent_bundle is not null").join(n.select("node_id", "parent_id"), "node_id").select("node_id", "parent_id", "parent_bundle", F.col("up").alias("u"), F.col("lo").alias("l"))
        pairs = over.join(b.select(F.col("node_id").alias("parent_id"), F.col("bundle").alias("parent_bundle"), "up", "lo"), ["parent_id", "parent_bundle"])
        bad.append(pairs.filter(~(B.in_band(F.col("u"), F.col("up"), F.col("lo")) & B.in_band(F.col("l"), F.col("up"), F.col("lo")))).select(F.lit("bands").alias("rule"), "node_id"))
        own = tree.members.join(b.select(F.col("node_id").alias("leaf_id"), F.col("bundle").alias("leaf_bundle"), "up", "lo"), ["leaf_id", "leaf_bundle"])
        bad.append(own.filter(~B.in_band(F.col("values"), F.col("up"), F.col("lo"))).select(F.lit("members").alias("rule"), F.col("leaf_id").alias("node_id")))
    out = bad[0]
    for more in bad[1:]:
        out = out.unionByName(more)
    return out
