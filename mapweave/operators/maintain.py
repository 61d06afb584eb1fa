"""Batches of inserts and deletes on a tree.

Inserts go to the leaf that grows least. A leaf over M entries is split where it is (quadratic split), its parent gets the
new leaf as a child, and a parent over M children is split in turn, up to the root, whose split adds a level. Deletes
drop members; a leaf under m entries dissolves and its series are inserted again. Only touched leaves are bundled anew;
rectangles, counters and bands of inner nodes follow level by level, on tables that are M times smaller each. An inner
node that has lost children stays as it is, even under m. A leaf that a batch fills past ``SPLIT_LIMIT`` makes the set be
packed again, as does the loss of all leaves: that is a bulk load. Trees of reduced resolution or with counters of
contained series are packed again too."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.operators.cluster import cluster_bands
from mapweave.operators.pack import quadratic_split
from mapweave.operators.tree import Tree, build_tree
from mapweave.schemas import BUNDLE_STEP, LEVEL_STEP, RECT
from mapweave.store import materialise, ship_package

#: Leaf rectangles sent to every worker when choosing leaves; above it upper levels choose first.
LEAF_LIMIT = 2_000_000
#: Entries of a node that a split holds in a worker.
SPLIT_LIMIT = 5_000


def choose_leaf(tree: Tree, df: DataFrame, gone: DataFrame | None = None) -> DataFrame:
    """``df`` with the leaf whose rectangle grows least (then the smaller area, then the smaller id), none of ``gone``."""
    ship_package(df.sparkSession)
    leaves = tree.nodes.filter("level = 0")
    if gone is not None:
        leaves = leaves.join(gone.select("node_id"), "node_id", "left_anti")
    if leaves.count() > LEAF_LIMIT:
        raise ValueError("too many leaves for one insert batch; insert by region")
    leaves = leaves.orderBy("node_id").select("node_id", *RECT).toPandas()
    ids, r = leaves["node_id"].to_numpy(), leaves[RECT].to_numpy()
    shared = df.sparkSession.sparkContext.broadcast((ids, r))

    @F.pandas_udf("bigint")
    def nearest(x: pd.Series, y: pd.Series) -> pd.Series:
        ids, r = shared.value
        area = (r[:, 2] - r[:, 0]) * (r[:, 3] - r[:, 1])
        out = []
        for a, b in zip(x, y, strict=True):
            grown = (np.maximum(r[:, 2], a) - np.minimum(r[:, 0], a)) * (np.maximum(r[:, 3], b) - np.minimum(r[:, 1], b)) - area
            out.append(int(ids[np.lexsort((ids, area, grown))[0]]))
        return pd.Series(out)

    return df.withColumn("leaf_id", nearest("x", "y"))


def rebuild(tree: Tree, members: DataFrame) -> Tree:
    """The whole tree over new members (series_id, x, y, values)."""
    return build_tree(members.select("series_id", "x", "y", "values"), tree.params)


_PLAIN = ["series_id", "x", "y", "values", "leaf_id"]


def insert(tree: Tree, df: DataFrame) -> Tree:
    """Adds series."""
    placed = materialise(choose_leaf(tree, df.select("series_id", "x", "y", "values")), "chosen")
    everyone = materialise(tree.members.select(*_PLAIN).unionByName(placed.select(*_PLAIN)), "grown")
    return _refresh(tree, everyone, placed.select("leaf_id").distinct(), tree.nodes.select("node_id", "level", "parent_id"))


def delete(tree: Tree, ids: DataFrame) -> Tree:
    """Removes series by id (a frame with series_id)."""
    wanted = ids.select("series_id").distinct()
    left = materialise(tree.members.select(*_PLAIN).join(wanted, "series_id", "left_anti"), "left")
    touched = tree.members.join(wanted, "series_id", "left_semi").select("leaf_id").distinct()
    links = tree.nodes.select("node_id", "level", "parent_id")
    sizes = left.groupBy(F.col("leaf_id").alias("node_id")).agg(F.count(F.lit(1)).alias("n"))
    small = materialise(links.filter("level = 0").join(sizes, "node_id", "left").filter(F.coalesce("n", F.lit(0)) < tree.params.m).select("node_id"), "small")
    lost, leaves = small.count(), links.filter("level = 0").count()
    if lost and leaves > 1:
        if lost == leaves:
            return rebuild(tree, left)
        own = small.withColumnRenamed("node_id", "leaf_id")
        again = materialise(choose_leaf(tree, left.join(own, "leaf_id", "left_semi").drop("leaf_id"), small), "again")
        left = materialise(left.join(own, "leaf_id", "left_anti").select(*_PLAIN).unionByName(again.select(*_PLAIN)), "moved")
        touched = touched.join(own, "leaf_id", "left_anti").unionByName(again.select("leaf_id")).distinct()
        links = links.join(small, "node_id", "left_anti")
    return _refresh(tree, left, touched, links)


def parts_of(entries: list, m: int, M: int) -> list[list]:
    """Entries (rectangle, id) in groups of m to M."""
    if len(entries) <= M:
        return [entries]
    return [p for half in quadratic_split(entries, m) for p in parts_of(list(half), m, M)]


def _split(entries: DataFrame, m: int, M: int) -> DataFrame:
    """owner, id, part of entries (owner, id, rectangle) of overfull nodes; part 0 stays with its owner."""
    ship_package(entries.sparkSession)

    def work(key, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("id")
        out = [(int(key[0]), i, part) for part, group in enumerate(parts_of(list(zip(rows[RECT].itertuples(index=False, name=None), rows["id"].tolist(), strict=True)), m, M)) for _, i in group]
        return pd.DataFrame(out, columns=["owner", "id", "part"])

    return entries.select("owner", "id", *RECT).groupBy("owner").applyInPandas(work, "owner bigint, id bigint, part int")


def _named(moved: DataFrame, links: DataFrame, level: int) -> tuple[DataFrame, DataFrame]:
    """(owner, id, new_owner) of entries that leave their owner, and the links of the new nodes of ``level``, which get the
    next free numbers there and their origin's parent. One row per new node reaches the driver."""
    free = (links.filter(F.col("level") == level).agg(F.max("node_id")).first()[0]) + 1
    fresh = sorted((r[0], r[1]) for r in moved.filter("part > 0").select("owner", "part").distinct().collect())
    names = moved.sparkSession.createDataFrame([(o, p, free + i) for i, (o, p) in enumerate(fresh)], "owner bigint, part int, new_owner bigint")
    more = names.join(links.select(F.col("node_id").alias("owner"), "parent_id"), "owner").select(F.col("new_owner").alias("node_id"), F.lit(level).alias("level"), "parent_id")
    return moved.join(names, ["owner", "part"]).select("owner", "id", "new_owner"), more


def update(tree: Tree, df: DataFrame) -> Tree:
    """New places or values of known series: delete and insert."""
    return insert(delete(tree, df.select("series_id")), df)


def _refresh(tree: Tree, members: DataFrame, touched: DataFrame, links: DataFrame) -> Tree:
    """The tree over ``members`` with their leaves: splits what is overfull, bundles ``touched`` leaves anew and brings
    rectangles, counters and bands up to the root."""
    p, height = tree.params, tree.height
    if p.paa is not None or p.count_mode != "members":
        return rebuild(tree, members)
    sizes = members.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > p.M)
    most = sizes.agg(F.max("n")).first()[0]
    if most:
        if most > SPLIT_LIMIT:
            return rebuild(tree, members)
        full = members.join(sizes.select("leaf_id"), "leaf_id", "left_semi")
        moved, more = _named(materialise(_split(full.select(F.col("leaf_id").alias("owner"), F.col("series_id").alias("id"), F.col("x").alias("xlo"), F.col("y").alias("ylo"), F.col("x").alias("xhi"), F.col("y").alias("yhi")), p.m, p.M), "split"), links, 0)
        members = materialise(members.join(moved.select(F.col("id").alias("series_id"), F.col("owner").alias("leaf_id"), "new_owner"), ["series_id", "leaf_id"], "left").withColumn("leaf_id", F.coalesce("new_owner", "leaf_id")).select(*_PLAIN), "split-members")
        touched = touched.unionByName(sizes.select("leaf_id")).unionByName(more.select(F.col("node_id").alias("leaf_id"))).distinct()
        links = links.unionByName(more)
    touched, links = materialise(touched, "touched"), materialise(links, "links")
    own = members.join(touched, "leaf_id", "left_semi")
    points = own.select(F.col("leaf_id").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("up"), F.col("values").alias("lo"), F.lit(1).cast("bigint").alias("cnt"))
    made = materialise(cluster_bands(points, p.k0, p.rounds, p.band_distance, p.weight, "member", p.init), "bundled")
    fresh = made.filter("kind = 'm'").select(F.col("pid").alias("series_id"), F.col("label").alias("leaf_bundle"))
    kept = tree.members.join(touched, "leaf_id", "left_anti").join(links.select(F.col("node_id").alias("leaf_id")), "leaf_id", "left_semi").select("series_id", "leaf_id", "leaf_bundle", "x", "y", "values")
    all_members = materialise(kept.unionByName(own.join(fresh, "series_id").select("series_id", "leaf_id", "leaf_bundle", "x", "y", "values")), "members")
    same = tree.bundles.filter("level = 0").join(touched.withColumnRenamed("leaf_id", "node_id"), "node_id", "left_anti").join(links.select("node_id"), "node_id", "left_semi").select("node_id", "bundle", "up", "lo", "cnt")
    below = materialise(same.unionByName(made.filter("kind = 'b'").select(F.col("grp").alias("node_id"), F.col("label").alias("bundle"), "up", "lo", "cnt")), "bands0")
    current = all_members.groupBy(F.col("leaf_id").alias("node_id")).agg(F.count(F.lit(1)).alias("n_entries"), F.count(F.lit(1)).alias("n_series"), F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"))
    nodes, bundles, level = None, None, 0
    while True:
        at = materialise(current.join(links.filter(F.col("level") == level), "node_id"), f"again{level}")
        if level == height and at.count() > 1:
            # the root was split: one above it
            height += 1
            root = tree.nodes.sparkSession.createDataFrame([(height * LEVEL_STEP, height, None)], "node_id bigint, level int, parent_id bigint")
            at = at.withColumn("parent_id", F.lit(height * LEVEL_STEP).cast("bigint"))
            links = links.unionByName(root)
        if level < height:
            full = at.groupBy("parent_id").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > p.M).select("parent_id")
            if full.limit(1).count():
                entries = at.join(full, "parent_id", "left_semi").select(F.col("parent_id").alias("owner"), F.col("node_id").alias("id"), *RECT)
                moved, more = _named(materialise(_split(entries, p.m, p.M), "split"), links, level + 1)
                at = materialise(at.join(moved.select(F.col("id").alias("node_id"), "new_owner"), "node_id", "left").withColumn("parent_id", F.coalesce("new_owner", "parent_id")).drop("new_owner"), f"parted{level}")
                links = materialise(links.unionByName(more), "links")
        nodes = at if nodes is None else nodes.unionByName(at)
        if level == height:
            top = below.withColumn("parent_bundle", F.lit(None).cast("int")).withColumn("level", F.lit(level))
            bundles = top if bundles is None else bundles.unionByName(top)
            break
        current = at.groupBy(F.col("parent_id").alias("node_id")).agg(F.count(F.lit(1)).alias("n_entries"), F.sum("n_series").alias("n_series"), F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"))
        points = below.join(at.select("node_id", "parent_id"), "node_id").select(F.col("parent_id").alias("grp"), (F.col("node_id") * BUNDLE_STEP + F.col("bundle")).alias("pid"), "up", "lo", "cnt")
        made = materialise(cluster_bands(points, p.level_k(level + 1), p.rounds, p.band_distance, p.weight, "member", p.init), f"rebundled{level}")
        took = made.filter("kind = 'm'").select("pid", F.col("label").alias("parent_bundle"))
        one = below.withColumn("pid", F.col("node_id") * BUNDLE_STEP + F.col("bundle")).join(took, "pid").drop("pid").withColumn("level", F.lit(level))
        bundles = one if bundles is None else bundles.unionByName(one)
        below = made.filter("kind = 'b'").select(F.col("grp").alias("node_id"), F.col("label").alias("bundle"), "up", "lo", "cnt")
        level += 1
    inf = float("inf")
    parents = nodes.select(F.col("node_id").alias("parent_id"), *[F.col(c).alias(f"p{c}") for c in RECT])
    joined = nodes.join(parents, "parent_id", "left")
    for c, v in zip(RECT, (-inf, -inf, inf, inf), strict=True):
        joined = joined.withColumn(f"p{c}", F.when(F.col("level") >= height - 1, F.lit(v)).otherwise(F.col(f"p{c}")))
    cols = ["node_id", "level", "parent_id", "n_entries", "n_series", *RECT, *[f"p{c}" for c in RECT]]
    return replace(tree, nodes=materialise(joined.select(*cols), "nodes"), bundles=materialise(bundles.select("node_id", "level", "bundle", "up", "lo", "cnt", "parent_bundle"), "bundles"), members=all_members, n=all_members.count(), height=height)
