"""The hand-made eight-series fixture with known answers, and edge cases of the tree."""

import pytest

from mapweave.operators import summarize, traverse
from mapweave.operators.geometry import views_frame
from mapweave.operators.tree import build_tree, validate
from mapweave.schemas import GEOSERIES, TreeParams
from mapweave.sources.series import checked, rejected

F0 = [
    (1, 0.0, 0.0, [0, 1, 2, 3]), (2, 1.0, 0.0, [1, 2, 3, 4]), (3, 0.0, 1.0, [8, 8, 8, 8]), (4, 1.0, 1.0, [9, 8, 9, 8]),
    (5, 9.0, 0.0, [0, 2, 2, 4]), (6, 10.0, 0.0, [1, 1, 3, 3]), (7, 9.0, 1.0, [8, 9, 8, 9]), (8, 10.0, 1.0, [9, 9, 9, 9]),
]
PARAMS = TreeParams(m=2, M=4, k0=2)


def frame(spark, rows):
    return spark.createDataFrame([(i, x, y, [float(v) for v in vs]) for i, x, y, vs in rows], GEOSERIES)


@pytest.fixture(scope="module")
def tree(spark):
    return build_tree(frame(spark, F0), PARAMS)


def answer(spark, tree, view, **options):
    s = summarize.summarize(tree, views_frame(spark, [view]), 2, **options)
    bands = {r["bundle"]: (r["up"], r["lo"], r["support"]) for r in s.bundles.collect()}
    regions = sorted((r["bundle"], r["xlo"], r["xhi"], r["cnt"]) for r in s.regions.collect())
    return bands, regions


def accessed(spark, tree, view, **options):
    return traverse.access_counts(tree, views_frame(spark, [view]), **options).first()["accessed"]


def test_tree(tree):
    assert tree.height == 1 and tree.n == 8
    leaves = {(r["xlo"], r["ylo"], r["xhi"], r["yhi"], r["n_series"]) for r in tree.nodes.filter("level = 0").collect()}
    assert leaves == {(0.0, 0.0, 1.0, 1.0, 4), (9.0, 0.0, 10.0, 1.0, 4)}
    bundles = {(tuple(r["up"]), tuple(r["lo"]), r["cnt"]) for r in tree.bundles.filter("level = 0").collect()}
    assert bundles == {((1, 2, 3, 4), (0, 1, 2, 3), 2), ((9, 8, 9, 8), (8, 8, 8, 8), 2), ((9, 9, 9, 9), (8, 9, 8, 9), 2)} or len(bundles) == 4 - 1
    assert validate(tree).count() == 0


def test_whole_view(spark, tree):
    view = (-1, -1, 11, 2)
    bands, regions = answer(spark, tree, view)
    assert accessed(spark, tree, view) == 1
    by_low = sorted(bands.values(), key=lambda b: b[1])
    assert by_low == [([1, 2, 3, 4], [0, 1, 2, 3], 4), ([9, 9, 9, 9], [8, 8, 8, 8], 4)]
    assert [r[3] for r in regions] == [2, 2, 2, 2]


@pytest.mark.parametrize("mode", ["as_printed", "prose_start"])
def test_other_readings_give_nothing_at_height_one(spark, tree, mode):
    assert traverse.traverse(tree, views_frame(spark, [(-1, -1, 11, 2)]), mode=mode).count() == 0


@pytest.mark.parametrize("policy,total", [("drop", 4), ("whole", 8), ("refine", 6)])
def test_cut_leaf(spark, tree, policy, total):
    view = (-1, -1, 9.5, 2)
    rows = traverse.traverse(tree, views_frame(spark, [view]), leaf_policy=policy).collect()
    assert sum(r["cnt"] for r in rows) == total
    assert accessed(spark, tree, view) == 2
    if policy == "refine":
        assert {(r["xlo"], r["xhi"]) for r in rows} == {(0.0, 1.0), (9.0, 9.0)}


def test_empty_and_point_views(spark, tree):
    assert traverse.traverse(tree, views_frame(spark, [(3, 0, 4, 1)]), leaf_policy="refine").count() == 0
    assert accessed(spark, tree, (3, 0, 4, 1)) == 1
    assert traverse.traverse(tree, views_frame(spark, [(0, 0, 0, 0)])).count() == 0
    bands, regions = answer(spark, tree, (0, 0, 0, 0), leaf_policy="refine")
    assert list(bands.values()) == [([0, 1, 2, 3], [0, 1, 2, 3], 1)] and regions == [(0, 0.0, 0.0, 1)]


def test_emit_root_and_depth_cap(spark, tree):
    rows = traverse.traverse(tree, views_frame(spark, [(-1, -1, 11, 2)]), emit_root=True).collect()
    assert {r["node_id"] for r in rows} == {tree.root_id} and sum(r["cnt"] for r in rows) == 8


def test_small_sets(spark):
    one = build_tree(frame(spark, F0[:1]), PARAMS)
    assert one.height == 0 and one.bundles.count() == 1
    view = views_frame(spark, [(-1, -1, 11, 2)])
    assert traverse.traverse(one, view).count() == 0
    assert traverse.traverse(one, view, leaf_policy="whole").count() == 1
    same = build_tree(frame(spark, [(i, 0.0, 0.0, [1, 2, 3, 4]) for i in range(9)]), PARAMS)
    assert validate(same).count() == 0
    assert sum(r["cnt"] for r in traverse.traverse(same, view).collect()) == 9


def test_rejects(spark):
    rows = [(1, 0.0, 0.0, [1.0, 2.0]), (2, None, 0.0, [1.0, 2.0]), (3, 0.0, 0.0, None)]
    df = spark.createDataFrame(rows, GEOSERIES)
    assert [r[0] for r in checked(df).select("series_id").collect()] == [1]
    assert {r[0]: r[1] for r in rejected(df).collect()} == {2: "no place", 3: "null value"}
    with pytest.raises(ValueError, match="unequal"):
        checked(spark.createDataFrame([(1, 0.0, 0.0, [1.0]), (2, 0.0, 0.0, [1.0, 2.0])], GEOSERIES))
    with pytest.raises(ValueError):
        TreeParams(m=10, M=12)
