"""Step 1 of a view query: which nodes a view gets.

The queue walk from the root is one predicate on a row: a node is emitted when the view holds it and does not hold its
parent (the root's children have an infinite parent rectangle). That filter reaches Parquet, needs no iteration and
serves any number of views. Two more readings of the walk are kept as modes, and a level-by-level walk checks them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mapweave.operators import geometry
from mapweave.operators.cluster import cluster_bands
from mapweave.operators.geometry import contains, overlaps, point_in, rect_cols
from mapweave.operators.tree import Tree
from mapweave.schemas import BUNDLE_STEP, LEVEL_STEP, PARENT_RECT, RECT

MODES = ("from_root", "prose_start", "as_printed")
POLICIES = ("drop", "whole", "refine")
_V = ["vxlo", "vylo", "vxhi", "vyhi"]
#: Side of the grid that serves more views than are sent to every worker.
GRID = 64


def _views(views: DataFrame) -> DataFrame:
    return views.select("view_id", *[F.col(c).alias(v) for c, v in zip(RECT, _V, strict=True)])


def _levels(tree: Tree) -> Column:
    return F.lit(tree.height) - F.col("level")  # depth: the root is 0


def _with_grandparents(tree: Tree) -> DataFrame:
    """Nodes with the rectangles of their grandparent (infinite where there is none of even depth >= 2)."""
    up = tree.nodes.select(F.col("node_id").alias("parent_id"), *[F.col(c).alias(f"g{c}") for c in PARENT_RECT])
    joined = tree.nodes.join(up, "parent_id", "left")
    inf = float("inf")
    for c, v in zip(PARENT_RECT, (-inf, -inf, inf, inf), strict=True):
        joined = joined.withColumn(f"g{c}", F.when(_levels(tree) <= 2, F.lit(v)).otherwise(F.col(f"g{c}")))
    return joined


def _emit_rule(tree: Tree, mode: str, early_stop: bool) -> Column:
    q = [F.col(v) for v in _V]
    held = contains(q, rect_cols())
    if not early_stop:
        return held & (F.col("level") == 0) & (F.lit(tree.height) > 0)
    if mode == "from_root":
        return held & (F.col("level") < tree.height) & ~contains(q, rect_cols(PARENT_RECT))
    if mode == "prose_start":
        depth = _levels(tree)
        return held & (depth >= 2) & ((depth == 2) | ~contains(q, rect_cols(PARENT_RECT)))
    if mode == "as_printed":
        depth = _levels(tree)
        return held & (depth >= 2) & (depth % 2 == 0) & ~contains(q, [F.col(f"g{c}") for c in PARENT_RECT])
    raise ValueError(f"unknown mode {mode}")


def _met(tree: Tree, views: DataFrame, mode: str) -> DataFrame:
    """Nodes that views overlap. Views are sent to all workers up to ``VIEW_LIMIT`` of them (checked); beyond, nodes and
    views meet by the cells of a grid over the extent, a pair in the cell of the lower corner of its intersection."""
    nodes = _with_grandparents(tree) if mode == "as_printed" else tree.nodes
    q = [F.col(v) for v in _V]
    if views.count() <= geometry.VIEW_LIMIT:
        return nodes.join(F.broadcast(_views(views)), overlaps(q, rect_cols()))
    x0, y0, x1, y1 = tree.nodes.filter(F.col("level") == tree.height).select(*RECT).first()
    wide, high = (x1 - x0) / GRID or 1.0, (y1 - y0) / GRID or 1.0
    cell = lambda c, start, step: F.floor(F.least(F.greatest((c - start) / step, F.lit(0.0)), F.lit(GRID - 1.0))).cast("int")
    spread = lambda df, r: df.withColumn("_i", F.explode(F.sequence(cell(r[0], x0, wide), cell(r[2], x0, wide)))).withColumn("_j", F.explode(F.sequence(cell(r[1], y0, high), cell(r[3], y0, high))))
    both = spread(nodes, rect_cols()).join(spread(_views(views), q), ["_i", "_j"]).filter(overlaps(q, rect_cols()))
    own = (F.col("_i") == cell(F.greatest(F.col("xlo"), q[0]), x0, wide)) & (F.col("_j") == cell(F.greatest(F.col("ylo"), q[1]), y0, high))
    return both.filter(own).drop("_i", "_j")


def emitted_nodes(tree: Tree, views: DataFrame, mode: str = "from_root", early_stop: bool = True, max_depth: int | None = None) -> DataFrame:
    """view_id and node columns of the nodes that a walk hands on. ``max_depth`` ends the walk at a depth."""
    out = _met(tree, views, mode).filter(_emit_rule(tree, mode, early_stop))
    if max_depth is not None:
        out = out.filter(_levels(tree) <= max_depth)
    return out.select("view_id", "node_id", "level", "parent_id", "n_series", *RECT)


def boundary_leaves(tree: Tree, views: DataFrame, max_depth: int | None = None) -> DataFrame:
    """Nodes where the walk ends without holding them: overlapped leaves, or overlapped nodes at the depth cap."""
    q = [F.col(v) for v in _V]
    level = 0 if max_depth is None else max(0, tree.height - max_depth)
    return _met(tree, views, "from_root").filter((F.col("level") == level) & ~contains(q, rect_cols())).select("view_id", "node_id", "level", "parent_id", "n_series", *RECT, *_V)


def accessed_nodes(tree: Tree, views: DataFrame, mode: str = "from_root") -> DataFrame:
    """view_id, node_id, level of every node taken from the queue (the root and overlapped nodes that aren't held)."""
    q = [F.col(v) for v in _V]
    all_met = tree.nodes.crossJoin(F.broadcast(_views(views))) if mode != "from_root" else None
    held, over = contains(q, rect_cols()), overlaps(q, rect_cols())
    if mode == "from_root":
        top = tree.nodes.filter(F.col("level") == tree.height).crossJoin(F.broadcast(_views(views)))
        rest = _met(tree, views, mode).filter((F.col("level") < tree.height) & ~held)
        return top.select("view_id", "node_id", "level").unionByName(rest.select("view_id", "node_id", "level"))
    depth = _levels(tree)
    if mode == "prose_start":
        return all_met.filter((depth == 1) | ((depth >= 2) & over & ~held)).select("view_id", "node_id", "level")
    parent = rect_cols(PARENT_RECT)
    return all_met.filter((depth == 1) | ((depth >= 3) & (depth % 2 == 1) & overlaps(q, parent) & ~contains(q, parent))).select("view_id", "node_id", "level")


def access_counts(tree: Tree, views: DataFrame, mode: str = "from_root") -> DataFrame:
    """view_id, accessed (leaves included), opened (inner nodes only)."""
    rows = accessed_nodes(tree, views, mode)
    return rows.groupBy("view_id").agg(F.count(F.lit(1)).alias("accessed"), F.count(F.when(F.col("level") > 0, 1)).alias("opened"))


def frontier_walk(tree: Tree, views: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(emitted, accessed) by walking level by level from the root: the reference for the predicate."""
    q = [F.col(v) for v in _V]
    held, over = contains(q, rect_cols()), overlaps(q, rect_cols())
    nodes = tree.nodes.select("node_id", "level", "parent_id", *RECT)
    front = nodes.filter(F.col("level") == tree.height).crossJoin(F.broadcast(_views(views)))
    accessed, emitted = front.select("view_id", "node_id", "level"), None
    for _ in range(tree.height):
        tested = nodes.join(front.select("view_id", *_V, F.col("node_id").alias("parent_id")), "parent_id").filter(over)
        hit = tested.filter(held).select("view_id", "node_id", "level")
        emitted = hit if emitted is None else emitted.unionByName(hit)
        front = tested.filter(~held).select("node_id", "level", "parent_id", *RECT, "view_id", *_V)
        accessed = accessed.unionByName(front.select("view_id", "node_id", "level"))
    if emitted is None:
        emitted = accessed.limit(0)
    return emitted, accessed


def traverse(tree: Tree, views: DataFrame, mode: str = "from_root", leaf_policy: str = "drop", early_stop: bool = True, max_depth: int | None = None, emit_root: bool = False) -> DataFrame:
    """One row per view, node and bundle: view_id, node_id, bundle, rectangle, up, lo, cnt.

    Leaf policies for nodes that the view only cuts: drop (as the walk does), whole (all their bundles), refine (their
    series inside the view, bundled anew, with the rectangle of those series). ``emit_root``: a view that holds the
    root is answered by the root's own bundles."""
    if leaf_policy not in POLICIES or mode not in MODES:
        raise ValueError("unknown leaf policy or mode")
    found = emitted_nodes(tree, views, mode, early_stop, max_depth).select("view_id", "node_id", *RECT)
    if emit_root:
        q = [F.col(v) for v in _V]
        whole = tree.nodes.filter(F.col("level") == tree.height).join(F.broadcast(_views(views)), contains(q, rect_cols())).select("view_id", "node_id", *RECT)
        found = found.join(whole.select("view_id"), "view_id", "left_anti").unionByName(whole)
    # when the root is a leaf the view can hold it, yet the walk never emits the root
    lone = None
    if tree.height == 0 and leaf_policy != "drop":
        q = [F.col(v) for v in _V]
        lone = tree.nodes.join(F.broadcast(_views(views)), overlaps(q, rect_cols())).select("view_id", "node_id", "n_series", *RECT, *_V)
    cut = lone if lone is not None else boundary_leaves(tree, views, max_depth)
    if leaf_policy == "whole":
        found = found.unionByName(cut.select("view_id", "node_id", *RECT))
    out = tree.bundles.select("node_id", "bundle", "up", "lo", "cnt").join(found, "node_id").select("view_id", "node_id", "bundle", *RECT, "up", "lo", "cnt")
    if leaf_policy == "refine" and max_depth is None:
        inside = tree.members.join(cut.select("view_id", F.col("node_id").alias("leaf_id"), *_V), "leaf_id").filter(point_in([F.col(v) for v in _V], F.col("x"), F.col("y")))
        # one clustering per (view, leaf): both numbers in one key
        key = F.col("view_id") * LEVEL_STEP + F.col("leaf_id")  # up to 2^23 views
        made = cluster_bands(inside.select(key.alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("up"), F.col("values").alias("lo"), F.lit(1).cast("bigint").alias("cnt")), tree.params.k0, tree.params.rounds, tree.params.band_distance).filter("kind = 'b'")
        boxes = inside.groupBy("view_id", "leaf_id").agg(F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"))
        fine = made.withColumn("view_id", F.expr(f"grp div {LEVEL_STEP}")).withColumn("leaf_id", F.col("grp") % LEVEL_STEP).join(boxes, ["view_id", "leaf_id"])
        out = out.unionByName(fine.select("view_id", F.col("leaf_id").alias("node_id"), F.col("label").alias("bundle"), *RECT, "up", "lo", "cnt"))
    return out


def depth_for(tree: Tree, views: DataFrame, max_points: int = 200_000) -> int | None:
    """Largest depth cap whose emitted bundles stay within ``max_points`` for every view, from counts on the narrow
    node table; None when no cap is needed."""
    per = emitted_nodes(tree, views).groupBy("view_id", (F.lit(tree.height) - F.col("level")).alias("d")).agg((F.count(F.lit(1)) * tree.params.k0).alias("p")).collect()
    for depth in range(tree.height, 0, -1):
        totals: dict[int, int] = {}
        for r in per:
            if r["d"] <= depth:
                totals[r["view_id"]] = totals.get(r["view_id"], 0) + r["p"]
        if max(totals.values(), default=0) <= max_points:
            return None if depth == tree.height else depth
    return 1


def point_id() -> Column:
    """Clustering id of an emitted bundle."""
    return F.col("node_id") * BUNDLE_STEP + F.col("bundle")
