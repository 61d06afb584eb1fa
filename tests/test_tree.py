"""Invariants of trees, and the walk as a predicate against a queue walk in Python."""

import random

import numpy as np
import pytest

from mapweave.operators import geometry, maintain, metrics, search, summarize, traverse
from mapweave.operators import reduce as R
from mapweave.operators.cluster import cluster_bands, kmeans_relational, lloyd
from mapweave.operators.distance import hull
from mapweave.operators.geometry import extent, session_views, views_frame, widened
from mapweave.operators.pack import insertion_tree, quadratic_split, slices_for
from mapweave.operators.tree import build_tree, contained_counts, load, validate
from mapweave.plans.serve import UpperCache
from mapweave.schemas import GEOSERIES, SMALL, TreeParams
from mapweave.streaming import feeds
from pyspark.sql import functions as F


def make_set(spark, n, w=6, seed=1):
    rng = np.random.default_rng(seed)
    xy, v = rng.random((n, 2)).round(3) * 100, rng.random((n, w)).round(3)
    return spark.createDataFrame([(i, float(xy[i, 0]), float(xy[i, 1]), v[i].tolist()) for i in range(n)], GEOSERIES)


@pytest.fixture(scope="module")
def tree(spark):
    return build_tree(make_set(spark, 400), SMALL)


def py_walk(nodes, root, view, mode):
    kids = {}
    for n in nodes.values():
        kids.setdefault(n["parent_id"], []).append(n)

    def held(n):
        return n["xlo"] >= view[0] and n["ylo"] >= view[1] and n["xhi"] <= view[2] and n["yhi"] <= view[3]

    def over(n):
        return n["xlo"] <= view[2] and n["xhi"] >= view[0] and n["ylo"] <= view[3] and n["yhi"] >= view[1]

    queue = [root] if mode == "from_root" else [c["node_id"] for c in kids.get(root, [])]
    taken, out = [], []
    while queue:
        at = queue.pop(0)
        taken.append(at)
        for c in kids.get(at, []):
            if held(c):
                out.append(c["node_id"])
            elif over(c):
                queue += [g["node_id"] for g in kids.get(c["node_id"], [])] if mode == "as_printed" else [c["node_id"]]
    return sorted(out), sorted(taken)


@pytest.mark.parametrize("mode", traverse.MODES)
def test_predicate_is_the_walk(spark, tree, mode):
    rng = random.Random(3)
    rects = [widened(extent(tree.members))]
    for _ in range(12):
        x, y, w, h = rng.uniform(0, 80), rng.uniform(0, 80), rng.uniform(1, 70), rng.uniform(1, 70)
        rects.append((x, y, x + w, y + h))
    views = views_frame(spark, rects)
    nodes = {r["node_id"]: r for r in tree.nodes.collect()}
    got, took = {}, {}
    for r in traverse.emitted_nodes(tree, views, mode).collect():
        got.setdefault(r["view_id"], []).append(r["node_id"])
    for r in traverse.accessed_nodes(tree, views, mode).collect():
        took.setdefault(r["view_id"], []).append(r["node_id"])
    for i, rect in enumerate(rects):
        out, taken = py_walk(nodes, tree.root_id, rect, mode)
        assert sorted(got.get(i, [])) == out and sorted(took.get(i, [])) == taken


def test_invariants(spark, tree):
    assert tree.height == 2 and validate(tree).count() == 0
    assert tree.nodes.filter(f"level = {tree.height}").first()["n_series"] == 400
    assert tree.members.select("series_id").distinct().count() == 400
    assert contained_counts(tree).filter("contained < cnt").count() == 0


def test_policies_and_soundness(spark, tree):
    views = views_frame(spark, session_views(widened(extent(tree.members)), 6))
    by = {p: {r["view_id"]: (r["counted"], r["in_view"]) for r in metrics.coverage(tree, views, p).collect()} for p in traverse.POLICIES}
    for v in by["drop"]:
        assert by["drop"][v][0] <= by["drop"][v][1] <= by["whole"][v][0]
        assert by["refine"][v][0] == by["refine"][v][1]
    s = summarize.summarize(tree, views, 4, leaf_policy="refine")
    assert all(r["in_view"] == r["inside"] for r in metrics.band_soundness(tree, views, s).collect())
    sums = {r[0]: r[1] for r in s.regions.groupBy("view_id").sum("cnt").collect()}
    assert sums == {r[0]: r[1] for r in s.bundles.groupBy("view_id").sum("support").collect()}
    assert summarize.nested(s).count() == s.bundles.count()
    capped = summarize.summarize(tree, views, 4, max_depth="auto")
    assert capped.bundles.count() > 0


def test_cache_agrees(spark, tree):
    view = widened(extent(tree.members))
    s = summarize.summarize(tree, views_frame(spark, [view]), 3)
    cached = UpperCache(tree).summarize(view, 3)
    assert [b["support"] for b in cached] == [r["support"] for r in s.bundles.orderBy("bundle").collect()]
    assert sum(len(b["regions"]) for b in cached) == s.regions.count()


def test_save_load(spark, tree, tmp_path):
    tree.save(str(tmp_path / "t"))
    back = load(spark, str(tmp_path / "t"))
    assert back.params == tree.params and back.nodes.count() == tree.nodes.count() and validate(back).count() == 0


@pytest.mark.parametrize("options", [{"packing": "curve"}, {"packing": "insert"}, {"band_distance": "bounds"}, {"weight": "count"}, {"count_mode": "contained"}, {"paa": "halve"}, {"paa": 3}, {"init": "farthest"}, {"init": "plusplus"}, {"k0": 1}])
def test_variants(spark, options):
    p = TreeParams(**({"m": 4, "M": 12, "k0": 2, "rounds": 5} | options))
    t = build_tree(make_set(spark, 90, 8), p)
    assert t.nodes.filter(f"level = {t.height}").first()["n_series"] == 90
    bad = [r["rule"] for r in validate(t).collect()]
    assert not [b for b in bad if b != "fill"]
    views = views_frame(spark, [widened(extent(t.members))])
    assert summarize.summarize(t, views, 2).bundles.count() >= 1


def test_insert_delete(spark, tree):
    more = make_set(spark, 5, seed=9).withColumn("series_id", F.col("series_id") + 1000)
    grown = maintain.insert(tree, more)
    assert grown.n == 405 and validate(grown).count() == 0
    back = maintain.delete(grown, more.select("series_id"))
    assert back.n == 400 and validate(back).count() == 0
    assert {r[0] for r in back.members.select("series_id").collect()} == set(range(400))
    moved = maintain.update(tree, make_set(spark, 3, seed=4))
    assert moved.n == 400


def test_overfull_leaves_split_where_they_are(spark, tree):
    """Sixty series at one corner: leaves there split, inner nodes follow, all other leaves keep their numbers and members."""
    rng = np.random.default_rng(3)
    more = spark.createDataFrame([(2000 + i, float(rng.random()), float(rng.random()), rng.random(6).round(3).tolist()) for i in range(60)], GEOSERIES)
    grown = maintain.insert(tree, more)
    assert grown.n == 460 and validate(grown).count() == 0
    assert grown.nodes.filter("level = 0").count() > tree.nodes.filter("level = 0").count()
    before = {r["series_id"]: r["leaf_id"] for r in tree.members.collect()}
    after = {r["series_id"]: r["leaf_id"] for r in grown.members.collect()}
    old = {r[0] for r in tree.nodes.filter("level = 0").select("node_id").collect()}
    moved = {before[i] for i in before if before[i] != after[i]}
    assert len(moved) < 5 and all(after[i] not in old for i in before if before[i] != after[i])
    sums = {r[0]: r[1] for r in grown.bundles.groupBy("level").sum("cnt").collect()}
    assert set(sums.values()) == {460}


def test_root_splits_and_leaves_dissolve(spark):
    small = build_tree(make_set(spark, 12), SMALL)
    assert small.height == 0
    grown = small
    for i in range(4):
        grown = maintain.insert(grown, make_set(spark, 60, seed=20 + i).withColumn("series_id", F.col("series_id") + 1000 * (i + 1)))
        assert validate(grown).count() == 0 and grown.n == 12 + 60 * (i + 1)
    assert grown.height >= 2 and grown.nodes.filter("parent_id is null").count() == 1 and grown.nodes.filter("parent_id is null").first()["node_id"] == grown.root_id
    left = maintain.delete(grown, grown.members.filter("x < 60").select("series_id"))
    assert left.n == grown.members.filter("x >= 60").count() and left.nodes.filter(f"level = 0 and n_entries < {SMALL.m}").count() == 0
    assert [r for r in validate(left).collect() if r["rule"] != "fill"] == []
    views = views_frame(spark, [(50.0, 20.0, 95.0, 80.0), (-1.0, -1.0, 101.0, 101.0)])
    walked, _ = traverse.frontier_walk(left, views)
    key = lambda df: sorted((r["view_id"], r["node_id"]) for r in df.collect())
    assert key(walked) == key(traverse.emitted_nodes(left, views))


def test_many_views_meet_nodes_by_cells(spark, tree, monkeypatch):
    views = views_frame(spark, [(10.0, 10.0, 60.0, 45.0), (-5.0, -5.0, 200.0, 200.0), (30.0, 30.0, 30.0, 30.0), (90.0, 0.0, 99.0, 99.0), (300.0, 300.0, 310.0, 310.0)])
    key = lambda df: sorted((r["view_id"], r["node_id"]) for r in df.collect())
    plain = [key(f(tree, views)) for f in (traverse.emitted_nodes, traverse.accessed_nodes, traverse.boundary_leaves)]
    monkeypatch.setattr(geometry, "VIEW_LIMIT", 0)
    monkeypatch.setattr(traverse, "GRID", 7)
    assert plain == [key(f(tree, views)) for f in (traverse.emitted_nodes, traverse.accessed_nodes, traverse.boundary_leaves)]
    with pytest.raises(ValueError):
        summarize.draw_mode(tree, views)


def test_join_hybrid_in_parts(spark, tree, monkeypatch):
    rows = tree.members.select("series_id", "x", "y", "values")
    pdf = rows.toPandas()
    xy, v = pdf[["x", "y"]].to_numpy(), np.stack(pdf["values"].to_list())
    want = set()
    for i in range(len(pdf)):
        for j in range(len(pdf)):
            a, b = int(pdf["series_id"][i]), int(pdf["series_id"][j])
            if a < b and np.hypot(*(xy[i] - xy[j])) <= 9.0 and np.sqrt(((v[i] - v[j]) ** 2).sum()) <= 0.9:
                want.add((a, b))
    for size in (2_000, 2):
        monkeypatch.setattr(search, "CELL_ROWS", size)
        got = [(r["a"], r["b"]) for r in search.join_hybrid(rows, 9.0, 0.9).collect()]
        assert len(got) == len(set(got)) and set(got) == want and want


def test_halved_trees_keep_their_counters(spark):
    t = build_tree(make_set(spark, 600, 16), TreeParams(m=2, M=4, k0=5, rounds=3, paa="halve"))
    assert t.height >= 4 and {r[0] for r in t.bundles.groupBy("level").agg(F.sum("cnt")).select("sum(cnt)").collect()} == {600}
    assert [r for r in validate(t).collect() if r["rule"] not in ("fill",)] == []


@pytest.mark.parametrize("limit", [2_000_000_000, 60_000, 9_000, 0])
def test_cache_is_whole_at_any_size(spark, tree, limit):
    """Whatever part of the tree is in memory, answers are those of the engine."""
    cache = UpperCache(tree, limit)
    for policy in ("drop", "refine"):
        for view in [(12.0, 15.0, 71.0, 64.0), (40.0, 40.0, 44.0, 44.5), widened(extent(tree.members))]:
            s = summarize.summarize(tree, views_frame(spark, [view]), 3, leaf_policy=policy)
            mine = cache.summarize(view, 3, leaf_policy=policy)
            theirs = {r["bundle"]: r for r in s.bundles.collect()}
            assert {b["bundle"]: b["support"] for b in mine} == {b: r["support"] for b, r in theirs.items()}
            assert all(np.allclose(b["up"], theirs[b["bundle"]]["up"]) and np.allclose(b["lo"], theirs[b["bundle"]]["lo"]) for b in mine)
            assert sum(len(b["regions"]) for b in mine) == s.regions.count()


def test_unusable_series_stay_out_of_a_tree(spark):
    good = make_set(spark, 30)
    bad = spark.createDataFrame([(None, 1.0, 1.0, [1.0] * 6), (91, None, 1.0, [1.0] * 6), (92, float("nan"), 1.0, [1.0] * 6), (93, 1.0, float("inf"), [1.0] * 6), (94, 1.0, 1.0, None)], GEOSERIES)
    t = build_tree(good.unionByName(bad), SMALL)
    assert t.n == 30 and validate(t).count() == 0
    with pytest.raises(ValueError):
        build_tree(good.unionByName(spark.createDataFrame([(95, 1.0, 1.0, [1.0] * 5)], GEOSERIES)), SMALL)


def test_stream_upkeep_survives_a_restart(spark, tmp_path):
    source, state = str(tmp_path / "in"), str(tmp_path / "state")
    start = build_tree(make_set(spark, 40), SMALL)
    seen = []

    def feed():
        stream = spark.readStream.schema(GEOSERIES).option("maxFilesPerTrigger", 1).parquet(source)
        return feeds.keep_tree(spark, start, stream, state, lambda t, number: seen.append((number, t.n)))

    for i in range(2):
        make_set(spark, 5, seed=30 + i).withColumn("series_id", F.col("series_id") + 100 * (i + 1)).coalesce(1).write.mode("append").parquet(source)
        grown = feed()  # the second call knows nothing of the first but what is stored
        assert grown.n == 45 + 5 * i and validate(grown).count() == 0
    assert [n for _, n in seen] == [45, 50] and feed().n == 50


def test_late_rows_by_mode(spark, sf_dir):
    append = {r["hour"]: r["n"] for r in feeds.late_hours(spark, sf_dir, "append").collect()}
    update = {r["hour"]: r["n"] for r in feeds.late_hours(spark, sf_dir, "update").collect()}
    assert append and append.items() <= update.items() and sum(update.values()) < spark.read.parquet(f"{sf_dir}/events.parquet").count()


def test_kmeans_twins(spark):
    rng = np.random.default_rng(5)
    pts = rng.random((40, 4)).round(3)
    rows = spark.createDataFrame([(i % 2, i, pts[i].tolist()) for i in range(40)], "grp bigint, pid bigint, point array<double>")
    labels = {(r["grp"], r["pid"]): r["label"] for r in kmeans_relational(rows, 3, 4).collect()}
    for g in (0, 1):
        ids = np.arange(g, 40, 2)
        mine = lloyd(pts[ids], ids, 3, 4)
        pairs = {(labels[(g, int(i))], int(m)) for i, m in zip(ids, mine, strict=True)}
        assert len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs})
    made = cluster_bands(rows.select("grp", "pid", F.col("point").alias("up"), F.col("point").alias("lo"), F.lit(1).cast("bigint").alias("cnt")), 3, 4)
    assert made.filter("kind = 'b'").agg(F.sum("cnt")).first()[0] == 40


def test_lower_bounds(spark):
    rng = np.random.default_rng(2)
    a, b = rng.random(20), rng.random(20)
    row = spark.createDataFrame([(a.tolist(), b.tolist())], "a array<double>, b array<double>")
    true = float(np.sqrt(((a - b) ** 2).sum()))
    ha, hb = row.select(R.haar(F.col("a"), 20, 8), R.haar(F.col("b"), 20, 8)).first()
    assert np.sqrt(((np.array(ha) - np.array(hb)) ** 2).sum()) <= true + 1e-9
    pa, pb = row.select(R.paa(F.col("a"), 20, 6), R.paa(F.col("b"), 20, 6)).first()
    assert np.sqrt(20 / 6 * ((np.array(pa) - np.array(pb)) ** 2).sum()) <= true + 1e-9
    za, zb = R.standardised(F.col("a"), 20), R.standardised(F.col("b"), 20)
    words = row.select(R.sax(R.paa(za, 20, 5), 6).alias("wa"), R.sax(R.paa(zb, 20, 5), 6).alias("wb"), za.alias("za"), zb.alias("zb"))
    r = words.select("za", "zb", R.sax_mindist(F.col("wa"), F.col("wb"), 20, 5, 6).alias("m")).first()
    assert r["m"] <= np.sqrt(((np.array(r["za"]) - np.array(r["zb"])) ** 2).sum()) + 1e-9


def test_packing_fill():
    for M in (4, 12, 200):
        for n in range(M + 1, 40 * M, max(1, M // 3)):
            for _, _, size, _ in slices_for(n, M):
                runs = -(-size // M)
                assert size // runs >= M // 2 and -(-size // runs) <= M


def test_insertion_tree_and_hull():
    rng = random.Random(1)
    pts = [(i, rng.random(), rng.random()) for i in range(300)]
    stack, leaves = [insertion_tree(pts, 3, 8)], []
    while stack:
        node = stack.pop()
        assert len(node.entries) <= 8
        if node.leaf:
            leaves += [e[1] for e in node.entries]
        else:
            stack += [e[1] for e in node.entries]
    assert sorted(leaves) == list(range(300))
    a, b = quadratic_split([((x, y, x, y), i) for i, x, y in pts[:9]], 3)
    assert min(len(a), len(b)) >= 3
    xy = [(x, y) for _, x, y in pts]
    far = max((p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2 for p in xy for q in xy)
    h = hull(xy)
    assert far == max((p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2 for p in h for q in h)
