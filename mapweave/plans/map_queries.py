"""Queries of the methods, variants, baselines and measures, each with the SQL that recomputes it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.operators import band as B
from mapweave.operators import baselines, cluster, maintain, metrics, search, summarize, traverse
from mapweave.operators import reduce as R
from mapweave.operators.distance import dist_sp, dist_ts, max_dist_sp, max_dist_ts, ts_pairs
from mapweave.operators.geometry import views_frame
from mapweave.operators.tree import contained_counts
from mapweave.plans import sql as S
from mapweave.plans.trees import packed_of, share_views, stamp, tree_of
from mapweave.schemas import RECT, SMALL, TreeParams
from mapweave.sources import series

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
M, K0, K, ROUNDS = SMALL.M, SMALL.k0, 3, SMALL.rounds


def registered(text: str | None = None, name: str | None = None):
    def take(f):
        QUERIES[name or f.__name__] = f
        if text:
            SQL[name or f.__name__] = text
        return f

    return take


def flat(df: DataFrame, keys: list[str], cols: list[str]) -> DataFrame:
    return df.select(*keys, F.posexplode(F.arrays_zip(*cols)).alias("t", "p")).select(*keys, "t", *[F.round(f"p.{c}", 6).alias(c) for c in cols])


def r6(*names: str) -> list:
    return [F.round(n, 6).alias(n) for n in names]


# --- sets


def _set_query(name: str, make, ctes: list[str]) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = make(spark, sf_dir).select("series_id", "x", "y", F.size("values").alias("w"), F.posexplode("values").alias("t", "v"))
        return rows.filter("v <> 0").select("series_id", *r6("x", "y"), "w", "t", *r6("v"))

    base = name if name != "vectors_series" else "vectors"
    rows = f"SELECT series_id, round(x, 6) AS x, round(y, 6) AS y, CAST(len(vals) AS INTEGER) AS w, CAST(generate_subscripts(vals, 1) - 1 AS INTEGER) AS t, unnest(vals) AS raw FROM {base}"
    QUERIES[name], SQL[name] = run, S.query(ctes, f"SELECT series_id, x, y, w, t, round(raw, 6) AS v FROM ({rows}) WHERE raw <> 0")


for _n, _f in (("users_week", series.users_week), ("cells_week", series.cells_week), ("cells_month_dow", series.cells_month_dow), ("parts_month", series.parts_month), ("customers_month", series.customers_month), ("suppliers_month", series.suppliers_month)):
    _set_query(_n, _f, S.SETS[_n]())
_set_query("vectors_series", series.vectors_series, S.vectors())
_set_query("inflated", lambda s, d: series.inflated(s, d, 5), S.inflated(5))

_SUMMED = ("users_week", "cells_week", "cells_month_dow", "parts_month", "customers_month", "suppliers_month")


@registered(S.query([c for n in _SUMMED for c in S.SETS[n]()], " UNION ALL ".join(f"SELECT '{n}' AS set, round((max(x) - min(x)) * (max(y) - min(y)), 4) AS area, count(*) AS n_series, CAST(max(len(vals)) AS INTEGER) AS w FROM {n}" for n in _SUMMED)))
def dataset_summary(spark, sf_dir):
    """Extent, number of series and length of every set."""
    out = None
    for n in _SUMMED:
        one = metrics.dataset_summary(series.SETS[n](spark, sf_dir), n)
        out = one if out is None else out.unionByName(one)
    return out


_GRID = "SELECT p.series_id, g.t, s.v FROM users_week_p p CROSS JOIN (SELECT unnest(range(168)) AS t) g LEFT JOIN users_week_s s ON s.series_id = p.series_id AND s.slot = g.t"


def _fill_query(how: str, value: str) -> None:
    def run(spark, sf_dir):
        rows = series.users_week(spark, sf_dir, how).select("series_id", F.posexplode("values").alias("t", "v"))
        # means that lie half way between two roundings differ in their last bits by the order of summing
        return rows.select("series_id", "t", F.round(F.round("v", 9), 6).alias("v"))

    QUERIES[f"series_fill_{how}"] = run
    SQL[f"series_fill_{how}"] = S.query([*S.users_week()[:3], f"grid AS ({_GRID})"], f"SELECT series_id, CAST(t AS INTEGER) AS t, round(round({value}, 9), 6) AS v FROM grid")


_fill_query("zero", "coalesce(v, 0.0)")
_fill_query("mean", "coalesce(v, avg(v) OVER (PARTITION BY series_id))")
_fill_query("carry", "coalesce(last_value(v IGNORE NULLS) OVER (PARTITION BY series_id ORDER BY t), first_value(v IGNORE NULLS) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING))")


# --- distances, bands, reduction


@registered(S.query(S.suppliers_month(), "SELECT a.series_id AS a, b.series_id AS b, round(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)), 6) AS dist FROM suppliers_month a JOIN suppliers_month b ON a.series_id < b.series_id"))
def dist_sp_pairs(spark, sf_dir):
    s = series.suppliers_month(spark, sf_dir).select("series_id", "x", "y")
    return s.alias("p").join(s.alias("q"), F.col("p.series_id") < F.col("q.series_id")).select(F.col("p.series_id").alias("a"), F.col("q.series_id").alias("b"), F.round(dist_sp(F.col("p.x"), F.col("p.y"), F.col("q.x"), F.col("q.y")), 6).alias("dist"))


@registered(S.query(S.suppliers_month(), f"SELECT a.series_id AS a, b.series_id AS b, round({S.distance('a.vals', 'b.vals')}, 6) AS dist FROM suppliers_month a JOIN suppliers_month b ON a.series_id < b.series_id"))
def dist_ts_pairs(spark, sf_dir):
    return ts_pairs(series.suppliers_month(spark, sf_dir))


@registered(S.query(S.users_week(), "SELECT round((SELECT max(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) FROM users_week a, users_week b), 6) AS exact, round(sqrt((max(x) - min(x)) ** 2 + (max(y) - min(y)) ** 2), 6) AS bound FROM users_week"), "max_dist_sp")
def max_dist_sp_query(spark, sf_dir):
    s = series.users_week(spark, sf_dir)
    return spark.createDataFrame([(max_dist_sp(s), max_dist_sp(s, "bound"))], "exact double, bound double").select(*r6("exact", "bound"))


@registered(S.query([*S.suppliers_month(), "w AS (SELECT t, max(v) - min(v) AS d FROM (SELECT unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM suppliers_month) GROUP BY t)"], f"SELECT round((SELECT max({S.distance('a.vals', 'b.vals')}) FROM suppliers_month a JOIN suppliers_month b ON a.series_id < b.series_id), 6) AS exact, round(sqrt(sum(d * d)), 6) AS bound FROM w"), "max_dist_ts")
def max_dist_ts_query(spark, sf_dir):
    s = series.suppliers_month(spark, sf_dir)
    return spark.createDataFrame([(max_dist_ts(s, "exact"), max_dist_ts(s))], "exact double, bound double").select(*r6("exact", "bound"))


def _band_sql(source: str, by: str, value: str = "vals") -> str:
    return f"SELECT {by}, CAST(t - 1 AS INTEGER) AS t, round(max(v), 6) AS up, round(min(v), 6) AS lo FROM (SELECT *, unnest({value}) AS v, generate_subscripts({value}, 1) AS t FROM {source}) GROUP BY ALL"


@registered(S.query(S.users_week(), "SELECT t, up, lo FROM (" + _band_sql("users_week", "1 AS one") + ")"))
def set_band(spark, sf_dir):
    return B.band_long(series.users_week(spark, sf_dir), []).select("t", *r6("up", "lo"))


@registered(S.query(S.customers_month(), _band_sql("customers_month", "CAST(x AS INTEGER) AS nation")))
def band_by_nation(spark, sf_dir):
    return B.band_long(series.customers_month(spark, sf_dir).withColumn("nation", F.col("x").cast("int")), ["nation"]).select("nation", "t", *r6("up", "lo"))


@registered(S.query(S.customers_month(), "SELECT nation, t, round((u + l) / 2, 6) AS mid FROM (SELECT nation, CAST(t - 1 AS INTEGER) AS t, max(v) AS u, min(v) AS l FROM (SELECT CAST(x AS INTEGER) AS nation, unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM customers_month) GROUP BY ALL)"))
def mid_line(spark, sf_dir):
    b = B.band(series.customers_month(spark, sf_dir).withColumn("nation", F.col("x").cast("int")), ["nation"])
    return flat(b.withColumn("mid", B.mid(F.col("up"), F.col("lo"))), ["nation"], ["mid"])


@registered(S.query(S.customers_month(), "SELECT CAST(x AS INTEGER) AS nation, CAST(t - 1 AS INTEGER) AS t, CAST(floor(avg(v)) AS BIGINT) AS mean FROM (SELECT x, unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM customers_month) GROUP BY ALL"))
def mean_line(spark, sf_dir):
    return B.mean_series(series.customers_month(spark, sf_dir).withColumn("nation", F.col("x").cast("int")), ["nation"]).select("nation", "t", F.floor("mean").alias("mean"))


_EVEN = [*S.suppliers_month(), "eb AS MATERIALIZED (SELECT list(u ORDER BY t) AS up, list(l ORDER BY t) AS lo FROM (SELECT t, max(v) AS u, min(v) AS l FROM (SELECT unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM suppliers_month WHERE series_id % 2 = 0) GROUP BY t))"]
_Z = "list_zip(vals, up, lo)"


def _against_even(spark, sf_dir):
    s = series.suppliers_month(spark, sf_dir)
    return s.join(F.broadcast(B.band(s.filter("series_id % 2 = 0"), [])))


@registered(S.query(_EVEN, f"SELECT series_id, len(list_filter({_Z}, lambda z: z[1] > z[2] OR z[1] < z[3])) = 0 AS inside FROM suppliers_month, eb"))
def in_band(spark, sf_dir):
    return _against_even(spark, sf_dir).select("series_id", B.in_band(F.col("values"), F.col("up"), F.col("lo")).alias("inside"))


@registered(S.query(_EVEN, f"SELECT series_id, round(sqrt(list_sum(list_transform({_Z}, lambda z: greatest(z[1] - z[2], z[3] - z[1], 0.0) ** 2))), 6) AS dist FROM suppliers_month, eb"))
def dist_to_band(spark, sf_dir):
    return _against_even(spark, sf_dir).select("series_id", F.round(B.dist_to_band(F.col("values"), F.col("up"), F.col("lo")), 6).alias("dist"))


@registered(S.query(S.customers_month(), "SELECT nation, round(avg(d), 6) AS mean_width, round(sqrt(sum(d * d)), 6) AS norm_width FROM (SELECT nation, t, max(v) - min(v) AS d FROM (SELECT CAST(x AS INTEGER) AS nation, unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM customers_month) GROUP BY ALL) GROUP BY nation"))
def band_width(spark, sf_dir):
    b = B.band(series.customers_month(spark, sf_dir).withColumn("nation", F.col("x").cast("int")), ["nation"])
    return b.select("nation", F.round(B.band_width(F.col("up"), F.col("lo")), 6).alias("mean_width"), F.round(B.band_width(F.col("up"), F.col("lo"), "norm"), 6).alias("norm_width"))


@registered(S.query(S.suppliers_month(), "SELECT series_id, CAST(i AS INTEGER) AS t, round(list_avg(vals[i * 7 + 1:i * 7 + 7]), 6) AS v FROM suppliers_month, (SELECT unnest(range(12)) AS i)"))
def paa(spark, sf_dir):
    s = series.suppliers_month(spark, sf_dir).withColumn("v", R.paa(F.col("values"), 84, 12))
    return flat(s, ["series_id"], ["v"])


@registered(S.query([*S.users_week(), "b AS (SELECT list(u ORDER BY t) AS up, list(l ORDER BY t) AS lo FROM (SELECT t, max(v) AS u, min(v) AS l FROM (SELECT unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM users_week) GROUP BY t))"], "SELECT CAST(i AS INTEGER) AS t, round(list_max(up[i * 7 + 1:i * 7 + 7]), 6) AS up, round(list_min(lo[i * 7 + 1:i * 7 + 7]), 6) AS lo FROM b, (SELECT unnest(range(24)) AS i)"))
def paa_envelope(spark, sf_dir):
    up, lo = R.paa_envelope(F.col("up"), F.col("lo"), 168, 24)
    return flat(B.band(series.users_week(spark, sf_dir), []).select(up.alias("up"), lo.alias("lo")), [], ["up", "lo"])


def _haar_sql() -> str:
    def part(a: int, b: int) -> str:
        return f"coalesce(list_sum(z[{a + 1}:{b}]), 0)"

    out, size = [f"{part(0, 128)} / sqrt(128.0)"], 128
    while len(out) < 8:
        half = size // 2
        for s in range(0, 128, size):
            out.append(f"({part(s, s + half)} - {part(s + half, s + size)}) / sqrt({float(size)})")
        size = half
    return "[" + ", ".join(out[:8]) + "]"


_PADDED = "(SELECT series_id, list_concat(vals, list_transform(range(44), lambda i: 0.0)) AS z FROM suppliers_month)"


@registered(S.query([*S.suppliers_month(), f"h AS (SELECT series_id, {_haar_sql()} AS c FROM {_PADDED})"], "SELECT series_id, CAST(generate_subscripts(c, 1) - 1 AS INTEGER) AS t, round(unnest(c), 6) AS c FROM h"))
def haar(spark, sf_dir):
    return flat(series.suppliers_month(spark, sf_dir).withColumn("c", R.haar(F.col("values"), 84, 8)), ["series_id"], ["c"])


_Z84 = [
    *S.suppliers_month(),
    "zz AS MATERIALIZED (SELECT series_id, x, y, list_transform(vals, lambda v: CASE WHEN list_stddev_pop(vals) > 1e-12 THEN (v - list_avg(vals)) / list_stddev_pop(vals) ELSE 0.0 END) AS vals FROM suppliers_month)",
]


@registered(S.query([*_Z84, "p AS (SELECT series_id, i, list_avg(vals[i * 7 + 1:i * 7 + 7]) AS v FROM zz, (SELECT unnest(range(12)) AS i))"], "SELECT series_id, string_agg(CASE " + " ".join(f"WHEN v < {c!r} THEN '{chr(97 + i)}'" for i, c in enumerate(R.breakpoints(6))) + " ELSE 'f' END, '' ORDER BY i) AS word FROM p GROUP BY series_id"))
def sax_words(spark, sf_dir):
    z = R.standardised(F.col("values"), 84)
    s = series.suppliers_month(spark, sf_dir).select("series_id", z.alias("z")).select("series_id", R.paa(F.col("z"), 84, 12).alias("m"))
    return s.select("series_id", R.sax(F.col("m"), 6).alias("word"))


# --- packing and the tree


_PARTS = S.nodes("parts_month", M)
_PARTS_SQL = [*S.places("parts_month"), *_PARTS]


@registered(S.query([*S.places("parts_month"), *S.tiles("leaf", "(SELECT series_id AS id, x, y FROM parts_month)", M)], "SELECT id AS series_id, grp AS leaf_id FROM leaf"))
def pack_tile(spark, sf_dir):
    return packed_of(spark, sf_dir).members.select("series_id", "leaf_id")


@registered(S.query(_PARTS_SQL, "SELECT node_id, CAST(level AS INTEGER) AS level, coalesce(parent_id, -1) AS parent_id, n_entries, n_series, xlo, ylo, xhi, yhi FROM nodes"))
def nodes_rect(spark, sf_dir):
    return packed_of(spark, sf_dir).nodes.select("node_id", "level", F.coalesce("parent_id", F.lit(-1)).alias("parent_id"), "n_entries", "n_series", *RECT)


@registered(S.query(_PARTS_SQL, "SELECT CAST(level AS INTEGER) AS level, count(*) AS nodes, min(n_entries) AS least, max(n_entries) AS most, CAST(sum(n_series) AS BIGINT) AS series FROM nodes GROUP BY level"))
def nodes_fill(spark, sf_dir):
    return packed_of(spark, sf_dir).nodes.groupBy("level").agg(F.count(F.lit(1)).alias("nodes"), F.min("n_entries").alias("least"), F.max("n_entries").alias("most"), F.sum("n_series").alias("series"))


_TREE = [*S.users_week(), *S.bundles("users_week", M, K0, ROUNDS)]


def _flat_bundles(df: DataFrame) -> DataFrame:
    return flat(df, ["node_id", "bundle", "cnt"], ["up", "lo"])


_FLAT_BUNDLES = "SELECT node_id, CAST(bundle AS INTEGER) AS bundle, cnt, CAST(generate_subscripts(up, 1) - 1 AS INTEGER) AS t, round(unnest(up), 6) AS up, round(unnest(lo), 6) AS lo FROM bundles WHERE "


@registered(S.query(_TREE, _FLAT_BUNDLES + "level = 0"))
def leaf_bundles(spark, sf_dir):
    return _flat_bundles(tree_of(spark, sf_dir).bundles.filter("level = 0"))


@registered(S.query(_TREE, _FLAT_BUNDLES + "level > 0"))
def inner_bundles(spark, sf_dir):
    return _flat_bundles(tree_of(spark, sf_dir).bundles.filter("level > 0"))


@registered(S.query(_TREE, "SELECT n.node_id, n.n_series, count(*) AS bundles, CAST(sum(cnt) AS BIGINT) AS counted FROM nodes n JOIN bundles b ON b.node_id = n.node_id GROUP BY ALL"))
def bundle_counts(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return t.nodes.select("node_id", "n_series").join(t.bundles.groupBy("node_id").agg(F.count(F.lit(1)).alias("bundles"), F.sum("cnt").alias("counted")), "node_id")


_UNDER = "under AS (SELECT node_id AS leaf_id, node_id FROM nodes WHERE level = 0 UNION ALL SELECT u.leaf_id, n.parent_id FROM under u JOIN nodes n ON n.node_id = u.node_id WHERE n.parent_id IS NOT NULL)"


@registered(S.query([*_TREE, _UNDER, "ins AS (SELECT b.node_id, b.bundle, count(*) AS c FROM leaf l JOIN users_week u ON u.series_id = l.id JOIN under a ON a.leaf_id = l.grp JOIN bundles b ON b.node_id = a.node_id WHERE len(list_filter(list_zip(u.vals, b.up, b.lo), lambda z: z[1] > z[2] OR z[1] < z[3])) = 0 GROUP BY ALL)"], "SELECT b.node_id, CAST(b.bundle AS INTEGER) AS bundle, b.cnt, coalesce(i.c, 0) AS contained FROM bundles b LEFT JOIN ins i ON i.node_id = b.node_id AND i.bundle = b.bundle"), "contained_counts")
def contained_counts_query(spark, sf_dir):
    return contained_counts(tree_of(spark, sf_dir))


# --- traversal


_VIEWS = S.views("parts_month")
_NODES_OUT = "SELECT view_id, node_id, CAST(level AS INTEGER) AS level FROM "


def _emitted(spark, sf_dir, **options):
    t = packed_of(spark, sf_dir)
    return traverse.emitted_nodes(t, share_views(spark, t), **options).select("view_id", "node_id", "level")


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK], _NODES_OUT + "emitted"))
def traverse_from_root(spark, sf_dir):
    return _emitted(spark, sf_dir)


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK_PROSE], _NODES_OUT + "emitted"))
def traverse_prose_start(spark, sf_dir):
    return _emitted(spark, sf_dir, mode="prose_start")


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK_PRINTED], _NODES_OUT + "emitted"))
def traverse_as_printed(spark, sf_dir):
    return _emitted(spark, sf_dir, mode="as_printed")


@registered(S.query([*_PARTS_SQL, *_VIEWS], f"SELECT v.view_id, n.node_id, CAST(n.level AS INTEGER) AS level FROM nodes n, views v WHERE n.level = 0 AND {S.HELD}"))
def traverse_no_early_stop(spark, sf_dir):
    return _emitted(spark, sf_dir, early_stop=False)


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK], _NODES_OUT + "taken"))
def traverse_frontier(spark, sf_dir):
    t = packed_of(spark, sf_dir)
    return traverse.frontier_walk(t, share_views(spark, t))[1]


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK], "SELECT view_id, node_id, CAST(level AS INTEGER) AS level FROM emitted WHERE level >= (SELECT h FROM top) - 2"))
def traverse_depth_cap(spark, sf_dir):
    return _emitted(spark, sf_dir, max_depth=2)


_COUNTS = "SELECT view_id, count(*) AS accessed, count(CASE WHEN level > 0 THEN 1 END) AS opened FROM taken GROUP BY view_id"


def _accesses(spark, sf_dir, mode):
    t = packed_of(spark, sf_dir)
    return traverse.access_counts(t, share_views(spark, t), mode)


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK], _COUNTS))
def nodes_accessed(spark, sf_dir):
    return _accesses(spark, sf_dir, "from_root")


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK_PROSE], _COUNTS))
def nodes_accessed_prose(spark, sf_dir):
    return _accesses(spark, sf_dir, "prose_start")


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK_PRINTED], _COUNTS))
def nodes_accessed_printed(spark, sf_dir):
    return _accesses(spark, sf_dir, "as_printed")


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK], f"SELECT a.view_id, a.n AS with_stop, coalesce(b.n, 1) AS without_stop FROM (SELECT view_id, count(*) AS n FROM taken GROUP BY ALL) a LEFT JOIN (SELECT v.view_id, count(*) AS n FROM nodes n, views v WHERE {S.OVER} GROUP BY ALL) b ON a.view_id = b.view_id"))
def early_stop_cost(spark, sf_dir):
    t = packed_of(spark, sf_dir)
    return baselines.early_stop_cost(t, share_views(spark, t))


@registered(S.query([*_PARTS_SQL, *S.views("parts_month", S.MANY_SHARES), *S.WALK], "SELECT v.view_id, (SELECT count(*) FROM emitted e WHERE e.view_id = v.view_id) AS emitted, (SELECT count(*) FROM taken a WHERE a.view_id = v.view_id) AS accessed FROM views v"))
def batch_views(spark, sf_dir):
    t = packed_of(spark, sf_dir)
    views = share_views(spark, t, S.MANY_SHARES)
    emitted = traverse.emitted_nodes(t, views).groupBy("view_id").agg(F.count(F.lit(1)).alias("emitted"))
    return traverse.access_counts(t, views).join(emitted, "view_id", "left").select("view_id", F.coalesce("emitted", F.lit(0)).alias("emitted"), "accessed")


_FRACTIONS = (1.0, 0.5, 0.25, 0.125, 0.0625, 0.025)
_LADDER = [
    "box AS MATERIALIZED (SELECT min(x) AS x0, min(y) AS y0, max(x) AS x1, max(y) AS y1 FROM parts_month)",
    "cell AS MATERIALIZED (SELECT least(floor((x - x0) / ((x1 - x0) / 20)), 19) AS i, least(floor((y - y0) / ((y1 - y0) / 20)), 19) AS j, count(*) AS n FROM parts_month, box GROUP BY ALL ORDER BY n DESC, i, j LIMIT 1)",
    "mid AS MATERIALIZED (SELECT x0 + (i + 0.5) * ((x1 - x0) / 20) AS cx, y0 + (j + 0.5) * ((y1 - y0) / 20) AS cy FROM cell, box)",
    "views AS MATERIALIZED (SELECT CAST(i AS BIGINT) AS view_id, CASE WHEN f >= 1 THEN x0 - (x1 - x0) * 0.01 ELSE cx - f * (x1 - x0) / 2 END AS vxlo, CASE WHEN f >= 1 THEN y0 - (y1 - y0) * 0.01 ELSE cy - f * (y1 - y0) / 2 END AS vylo, CASE WHEN f >= 1 THEN x1 + (x1 - x0) * 0.01 ELSE cx + f * (x1 - x0) / 2 END AS vxhi, CASE WHEN f >= 1 THEN y1 + (y1 - y0) * 0.01 ELSE cy + f * (y1 - y0) / 2 END AS vyhi FROM box, mid, (VALUES "
    + ", ".join(f"({i}, {f!r}::DOUBLE)" for i, f in enumerate(_FRACTIONS)) + ") s(i, f))",
]


@registered(S.query([*_PARTS_SQL, *_LADDER, *S.WALK], _COUNTS))
def zoom_ladder_accesses(spark, sf_dir):
    from mapweave.operators.geometry import ladder_views

    t = packed_of(spark, sf_dir)
    return traverse.access_counts(t, views_frame(spark, ladder_views(t.members, _FRACTIONS)))


_UVIEWS = S.views("users_week")
_WHOLE = f"SELECT view_id, n_series FROM emitted e JOIN nodes n ON n.node_id = e.node_id UNION ALL SELECT v.view_id, n.n_series FROM nodes n, views v WHERE n.level = 0 AND {S.OVER} AND NOT ({S.HELD})"


def _counted(spark, sf_dir, policy):
    t = tree_of(spark, sf_dir)
    return traverse.traverse(t, share_views(spark, t), leaf_policy=policy).groupBy("view_id").agg(F.sum("cnt").alias("counted"))


_UNODES = [*S.users_week(), *S.nodes("users_week", M), *_UVIEWS, *S.WALK]


@registered(S.query(_UNODES, "SELECT view_id, CAST(sum(n_series) AS BIGINT) AS counted FROM emitted e JOIN nodes n ON n.node_id = e.node_id GROUP BY view_id"))
def leaf_policy_drop(spark, sf_dir):
    return _counted(spark, sf_dir, "drop")


@registered(S.query(_UNODES, f"SELECT view_id, CAST(sum(n_series) AS BIGINT) AS counted FROM ({_WHOLE}) GROUP BY view_id"))
def leaf_policy_whole(spark, sf_dir):
    return _counted(spark, sf_dir, "whole")


@registered(S.query([*S.users_week(), *_UVIEWS], "SELECT view_id, count(*) AS counted FROM users_week u, views v WHERE x >= vxlo AND x <= vxhi AND y >= vylo AND y <= vyhi GROUP BY view_id"))
def leaf_policy_refine(spark, sf_dir):
    return _counted(spark, sf_dir, "refine")


@registered(S.query([*S.users_week(), *S.nodes("users_week", M)], "SELECT count(*) AS bundles_nodes, CAST(max(level) AS INTEGER) AS height, min(n_series) FILTER (WHERE parent_id IS NULL) AS root_series FROM nodes"))
def tree_shape(spark, sf_dir):
    n = tree_of(spark, sf_dir).nodes
    return n.agg(F.count(F.lit(1)).alias("bundles_nodes"), F.max("level").alias("height"), F.min(F.when(F.col("parent_id").isNull(), F.col("n_series"))).alias("root_series"))


# --- summary


_SUM = [*S.users_week(), *S.summary("users_week", M, K0, K, ROUNDS)]


def _summary(spark, sf_dir, **options):
    """The answer to the views, computed anew for every query from the stored tree: only the tree is kept."""
    t = tree_of(spark, sf_dir)
    return summarize.summarize(t, share_views(spark, t), K, ROUNDS, **options)


@registered(S.query(_SUM, f"SELECT grp AS view_id, pid // {S.KEY} AS node_id, CAST(pid % {S.KEY} AS INTEGER) AS node_bundle, CAST(bundle AS INTEGER) AS bundle FROM final_m"))
def cluster_bundles(spark, sf_dir):
    return _summary(spark, sf_dir).labels.select("view_id", "node_id", "node_bundle", "bundle")


_LEGEND = "SELECT grp AS view_id, CAST(bundle AS INTEGER) AS bundle, cnt AS support, CAST(generate_subscripts(up, 1) - 1 AS INTEGER) AS t, round(unnest(up), 6) AS up, round(unnest(lo), 6) AS lo FROM final"


@registered(S.query(_SUM, _LEGEND))
def final_bands(spark, sf_dir):
    return flat(_summary(spark, sf_dir).bundles, ["view_id", "bundle", "support"], ["up", "lo"])


@registered(S.query(_SUM, f"SELECT view_id, bundle, support, t, up, lo, round((u + l) / 2, 7) AS mid FROM (SELECT grp AS view_id, CAST(bundle AS INTEGER) AS bundle, cnt AS support, CAST(generate_subscripts(up, 1) - 1 AS INTEGER) AS t, unnest(up) AS u, unnest(lo) AS l, round(unnest(up), 6) AS up, round(unnest(lo), 6) AS lo FROM final)"))
def legend(spark, sf_dir):
    return summarize.legend(_summary(spark, sf_dir)).select("view_id", "bundle", "support", "t", *r6("up", "lo"), F.round("mid", 7).alias("mid"))


@registered(S.query(_SUM, "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, xlo, ylo, xhi, yhi, cnt FROM regions"))
def final_regions(spark, sf_dir):
    return _summary(spark, sf_dir).regions.select("view_id", "bundle", *RECT, "cnt")


@registered(S.query(_SUM, "SELECT grp AS view_id, CAST(bundle AS INTEGER) AS bundle, cnt AS support, round(cnt / sum(cnt) OVER (PARTITION BY grp), 6) AS share FROM final"))
def bundle_support(spark, sf_dir):
    return summarize.bundle_support(_summary(spark, sf_dir)).select("view_id", "bundle", "support", *r6("share"))


@registered(S.query(_SUM, "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, min(xlo) AS xlo, min(ylo) AS ylo, max(xhi) AS xhi, max(yhi) AS yhi, count(*) AS n_regions, CAST(sum(cnt) AS BIGINT) AS cnt, round(sum((xlo + xhi) / 2 * cnt) / sum(cnt), 6) AS cx, round(sum((ylo + yhi) / 2 * cnt) / sum(cnt), 6) AS cy FROM regions GROUP BY ALL"))
def bundle_extent(spark, sf_dir):
    return summarize.bundle_extent(_summary(spark, sf_dir).regions).select("view_id", "bundle", *RECT, "n_regions", "cnt", *r6("cx", "cy"))


@registered(S.query(_SUM, "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, xlo, ylo, xhi, yhi, cnt, ['green', 'yellow', 'red'][ntile(3) OVER (PARTITION BY view_id ORDER BY cnt, bundle, xlo, ylo, xhi, yhi)] AS color FROM regions"))
def density_class(spark, sf_dir):
    return summarize.density_class(_summary(spark, sf_dir).regions).select("view_id", "bundle", *RECT, "cnt", "color")


@registered(S.query(_SUM, "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, xlo, ylo, xhi, yhi, cnt, CASE WHEN cnt < 3 THEN 'green' WHEN cnt < 6 THEN 'yellow' ELSE 'red' END AS color FROM regions"))
def density_class_fixed(spark, sf_dir):
    return summarize.density_class(_summary(spark, sf_dir).regions, "fixed", (3, 6)).select("view_id", "bundle", *RECT, "cnt", "color")


@registered(S.query(_SUM, "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, xlo, ylo, xhi, yhi, cnt FROM regions WHERE bundle = 1"))
def select_bundle(spark, sf_dir):
    return summarize.select_bundle(_summary(spark, sf_dir), 1).select("view_id", "bundle", *RECT, "cnt")


@registered(S.query(_SUM, "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, count(*) AS regions, CAST(sum(cnt) AS BIGINT) AS objects, max(cnt) AS largest FROM regions GROUP BY ALL"))
def regions_per_bundle(spark, sf_dir):
    return metrics.regions_per_bundle(_summary(spark, sf_dir))


_IN = "x >= vxlo AND x <= vxhi AND y >= vylo AND y <= vyhi"


@registered(S.query([*S.users_week(), *_UVIEWS], f"SELECT view_id, count(series_id) AS n, CASE WHEN count(series_id) <= 50 THEN 'series' ELSE 'aggregate' END AS mode FROM views LEFT JOIN users_week ON {_IN} GROUP BY view_id"))
def draw_mode(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return summarize.draw_mode(t, share_views(spark, t), 50)


_DRILL = [
    *_SUM,
    "down AS (SELECT m.grp AS view_id, m.pid FROM final_m m WHERE m.bundle = 0 UNION ALL SELECT d.view_id, l.pid FROM down d JOIN (" + " UNION ALL ".join(f"SELECT grp * {S.KEY} + bundle AS parent, pid FROM b{i}_m" for i in range(1, 4)) + ") l ON l.parent = d.pid)",
    f"dk_s AS MATERIALIZED (SELECT d.view_id AS grp, u.series_id AS pid, u.vals AS up, u.vals AS lo, u.vals AS arr, 1 AS cnt FROM down d JOIN b0_m m ON m.grp * {S.KEY} + m.bundle = d.pid JOIN users_week u ON u.series_id = m.pid)",
    *S.kmeans("dk", "dk_s", 2, ROUNDS),
    *S.banded("dd", "dk_s", "dk", "support"),
]


@registered(S.query(_DRILL, S.flat("dd", "grp AS view_id, CAST(bundle AS INTEGER) AS bundle, cnt")))
def drill_down(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    out = summarize.drill_down(t, share_views(spark, t), _summary(spark, sf_dir), 0, 2, ROUNDS)
    return flat(out, ["view_id", "bundle", "cnt"], ["up", "lo"])


_SLICED = [*S.users_week(), *S.bundles("users_week", M, K0, ROUNDS), *_UVIEWS, *S.WALK, f"em AS MATERIALIZED (SELECT grp, pid, up, lo, {S.MID} AS arr, cnt FROM (SELECT w.view_id AS grp, b.node_id * {S.KEY} + b.bundle AS pid, b.up[1:24] AS up, b.lo[1:24] AS lo, b.cnt FROM emitted w JOIN bundles b ON b.node_id = w.node_id))", *S.kmeans("fk", "em", K, ROUNDS), *S.banded("final", "em", "fk", "support")]


@registered(S.query(_SLICED, _LEGEND))
def time_slice(spark, sf_dir):
    """The map of Mondays only."""
    return flat(_summary(spark, sf_dir, interval=(0, 23)).bundles, ["view_id", "bundle", "support"], ["up", "lo"])


@registered(S.query([
    *S.users_week(), "l AS MATERIALIZED (SELECT series_id, unnest(vals) AS v, generate_subscripts(vals, 1) - 1 AS t FROM users_week)",
    "h AS MATERIALIZED (SELECT series_id, t % 24 AS hour, round(avg(v), 9) AS v FROM l GROUP BY ALL)",
    "n AS (SELECT *, lag(v) OVER w AS b, lead(v) OVER w AS a FROM h WINDOW w AS (PARTITION BY series_id ORDER BY hour))",
    "s AS (SELECT series_id, avg(v) FILTER (WHERE t < 120) AS weekday, avg(v) FILTER (WHERE t >= 120) AS weekend FROM l GROUP BY ALL)",
], "SELECT s.series_id, round(any_value(weekday), 6) AS weekday, round(any_value(weekend), 6) AS weekend, count(CASE WHEN v > coalesce(b, -1e300) AND v > coalesce(a, -1e300) THEN 1 END) AS peaks, CAST(arg_max(hour, (v, -hour)) FILTER (WHERE hour < 12) AS INTEGER) AS morning_peak, CAST(arg_max(hour, (v, -hour)) FILTER (WHERE hour >= 12) AS INTEGER) AS evening_peak FROM n JOIN s ON s.series_id = n.series_id GROUP BY s.series_id"))
def profile_peaks(spark, sf_dir):
    p = summarize.profile(series.users_week(spark, sf_dir), F.col("values"), ["series_id"])
    return p.select("series_id", *r6("weekday", "weekend"), "peaks", "morning_peak", "evening_peak")


# --- baselines and search


_RAW = [*S.users_week(), *_UVIEWS, f"raw AS MATERIALIZED (SELECT view_id AS grp, series_id AS pid, vals AS up, vals AS lo, vals AS arr, 1 AS cnt FROM users_week, views WHERE {_IN})", *S.kmeans("xk", "raw", K, ROUNDS), *S.banded("final", "raw", "xk", "support")]


def _exact(rows: DataFrame) -> DataFrame:
    return flat(rows.filter("kind = 'b'").select(F.col("grp").alias("view_id"), F.col("label").alias("bundle"), F.col("cnt").alias("support"), "up", "lo"), ["view_id", "bundle", "support"], ["up", "lo"])


@registered(S.query(_RAW, _LEGEND))
def exact_summary(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return _exact(baselines.exact_summary(series.users_week(spark, sf_dir), share_views(spark, t), K, ROUNDS))


@registered(S.query(_RAW, _LEGEND))
def rtree_only(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return _exact(baselines.rtree_only_summary(t, share_views(spark, t), K, ROUNDS))


@registered(S.query([*_UNODES], "SELECT view_id, e.node_id, n_series AS n FROM emitted e JOIN nodes n ON n.node_id = e.node_id"))
def no_counter(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return baselines.no_counter_counts(t, share_views(spark, t))


@registered(S.query([*S.users_week(), "c AS MATERIALIZED (SELECT CAST(floor(x / 20.0) AS BIGINT) AS i, CAST(floor(y / 50.0) AS BIGINT) AS j, vals FROM users_week)", "k AS (SELECT i, j, count(*) AS cnt FROM c GROUP BY ALL)"], "SELECT z.i, z.j, k.cnt, z.t, z.up, z.lo FROM (" + _band_sql("c", "i, j") + ") z JOIN k ON k.i = z.i AND k.j = z.j"))
def grid_summary(spark, sf_dir):
    return flat(baselines.grid_cells(series.users_week(spark, sf_dir), 20.0, 50.0), ["i", "j", "cnt"], ["up", "lo"])


_QUERY = [*S.users_week(), "box AS MATERIALIZED (SELECT min(x) AS x0, min(y) AS y0, max(x) AS x1, max(y) AS y1 FROM users_week)", "q AS MATERIALIZED (SELECT vals AS qv, x AS qx, y AS qy FROM users_week ORDER BY series_id LIMIT 1)", f"d AS MATERIALIZED (SELECT series_id, x, y, vals, {S.distance('vals', 'qv')} AS dist FROM users_week, q)", "th AS MATERIALIZED (SELECT round(quantile_cont(dist, 0.4), 3) AS theta FROM d)", "inside AS MATERIALIZED (SELECT d.* FROM d, box WHERE x >= x0 + 0.1 * (x1 - x0) AND x <= x0 + 0.8 * (x1 - x0) AND y >= y0 AND y <= y0 + 0.6 * (y1 - y0))"]


_questions: dict = {}


def _question(spark, sf_dir):
    """Query series (the smallest id's), its place, the view, and a threshold at the 0.4 quantile of its distances."""
    key = (spark.sparkContext.applicationId, stamp(spark, sf_dir), "question")
    if key not in _questions:
        s = series.users_week(spark, sf_dir)
        first = s.orderBy("series_id").first()
        q = [float(v) for v in first["values"]]
        x0, y0, x1, y1 = s.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
        theta = s.select(dist_ts(F.col("values"), search.series_lit(q)).alias("d")).agg(F.round(F.percentile("d", 0.4), 3)).first()[0]
        _questions[key] = q, (first["x"], first["y"]), (x0 + 0.1 * (x1 - x0), y0, x0 + 0.8 * (x1 - x0), y0 + 0.6 * (y1 - y0)), theta
    return _questions[key]


_FOUND = "SELECT series_id, round(dist, 6) AS dist FROM inside, th WHERE dist <= theta"


def _rounded(df: DataFrame, col: str = "dist") -> DataFrame:
    return df.select("series_id", F.round(col, 6).alias(col))


@registered(S.query(_QUERY, _FOUND))
def separate_series_first(spark, sf_dir):
    q, _, view, theta = _question(spark, sf_dir)
    return _rounded(baselines.separate_series_first(series.users_week(spark, sf_dir), view, q, theta))


@registered(S.query(_QUERY, _FOUND))
def separate_space_first(spark, sf_dir):
    q, _, view, theta = _question(spark, sf_dir)
    return _rounded(baselines.separate_space_first(series.users_week(spark, sf_dir), view, q, theta))


@registered(S.query(_QUERY, _FOUND))
def search_rect_ts(spark, sf_dir):
    q, _, view, theta = _question(spark, sf_dir)
    return _rounded(search.search_rect_ts(tree_of(spark, sf_dir), view, q, theta))


@registered(S.query(_QUERY, _FOUND))
def search_haar(spark, sf_dir):
    q, _, view, theta = _question(spark, sf_dir)
    return _rounded(search.search_haar(series.users_week(spark, sf_dir), view, q, theta))


@registered(S.query(_QUERY, "SELECT series_id, round(dist, 6) AS dist FROM d, th, q WHERE dist <= theta AND sqrt((x - qx) ** 2 + (y - qy) ** 2) <= 120"))
def search_radius_ts(spark, sf_dir):
    q, (x, y), _, theta = _question(spark, sf_dir)
    return _rounded(search.search_radius_ts(tree_of(spark, sf_dir), x, y, 120.0, q, theta))


@registered(S.query(_QUERY, "SELECT series_id, round(dist, 6) AS dist FROM inside ORDER BY dist, series_id LIMIT 10"))
def topk_ts(spark, sf_dir):
    q, _, view, _ = _question(spark, sf_dir)
    return _rounded(search.topk_ts(tree_of(spark, sf_dir), view, q, 10))


@registered(S.query(_QUERY, "SELECT series_id, round(0.5 * sqrt((x - qx) ** 2 + (y - qy) ** 2) / 400.0 + 0.5 * dist / 2000.0, 6) AS score FROM d, q ORDER BY 0.5 * sqrt((x - qx) ** 2 + (y - qy) ** 2) / 400.0 + 0.5 * dist / 2000.0, series_id LIMIT 10"))
def topk_hybrid(spark, sf_dir):
    q, (x, y), _, _ = _question(spark, sf_dir)
    return _rounded(search.topk_hybrid(tree_of(spark, sf_dir), x, y, q, 0.5, 10, 400.0, 2000.0), "score")


_SAX_SQL = [*_Z84, "q AS MATERIALIZED (SELECT vals AS qv FROM zz ORDER BY series_id LIMIT 1)"]


@registered(S.query(_SAX_SQL, f"SELECT series_id, round({S.distance('vals', 'qv')}, 6) AS dist FROM zz, q WHERE {S.distance('vals', 'qv')} <= 13.0 AND x >= 0 AND x <= 20"))
def search_sax(spark, sf_dir):
    s = series.suppliers_month(spark, sf_dir)
    q = [float(v) for v in s.orderBy("series_id").first()["values"]]
    return _rounded(search.search_sax(s, (0.0, -1e9, 20.0, 1e9), q, 13.0, 12, 6))


@registered(S.query(S.users_week(), f"SELECT a.series_id AS a, b.series_id AS b, round({S.distance('a.vals', 'b.vals')}, 6) AS dist FROM users_week a JOIN users_week b ON a.series_id < b.series_id WHERE sqrt((a.x - b.x) ** 2 + (a.y - b.y) ** 2) <= 15 AND {S.distance('a.vals', 'b.vals')} <= 700"))
def join_hybrid(spark, sf_dir):
    return search.join_hybrid(series.users_week(spark, sf_dir), 15.0, 700.0).select("a", "b", F.round("dist", 6).alias("dist"))


# --- measures and maintenance


@registered(S.query(_UNODES, f"SELECT view_id, counted, in_view, round(CASE WHEN in_view > 0 THEN counted / in_view ELSE 1.0 END, 6) AS coverage FROM (SELECT v.view_id, coalesce((SELECT CAST(sum(n_series) AS BIGINT) FROM emitted e JOIN nodes n ON n.node_id = e.node_id WHERE e.view_id = v.view_id), 0) AS counted, (SELECT count(*) FROM users_week WHERE {_IN}) AS in_view FROM views v)"))
def coverage(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return metrics.coverage(t, share_views(spark, t)).select("view_id", "counted", "in_view", *r6("coverage"))


@registered(S.query([*S.users_week(), *_UVIEWS], f"SELECT view_id, count(*) AS in_view, count(*) AS inside FROM users_week, views WHERE {_IN} GROUP BY view_id"))
def band_soundness(spark, sf_dir):
    """With refined leaves every series of a view lies inside a final band: the SQL says so without any band."""
    t = tree_of(spark, sf_dir)
    return metrics.band_soundness(t, share_views(spark, t), _summary(spark, sf_dir, leaf_policy="refine"))


@registered(S.query([*S.vectors(), "vk_s AS MATERIALIZED (SELECT 0 AS grp, series_id AS pid, vals AS arr FROM vectors)", *S.kmeans("vk", "vk_s", 10, 3)], "SELECT CAST(sum(top) AS BIGINT) AS hits, CAST(sum(n) AS BIGINT) AS n, round(sum(top) / sum(n), 6) AS purity FROM (SELECT label, max(n) AS top, sum(n) AS n FROM (SELECT k.label, v.label AS truth, count(*) AS n FROM vk k JOIN vectors v ON v.series_id = k.pid GROUP BY ALL) GROUP BY label)"))
def purity(spark, sf_dir):
    """Clusters of embeddings against their labels, with the relational clustering."""
    rows = series.vectors_series(spark, sf_dir).select(F.lit(0).cast("bigint").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("point"))
    labels = cluster.kmeans_relational(rows, 10, 3)
    truth = series.table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("pid"), F.col("label").alias("truth"))
    return metrics.purity(labels.join(truth, "pid"), "label", "truth").select("hits", "n", *r6("purity"))


@registered(S.query([*_QUERY, *S.bundles("users_week", M, K0, ROUNDS)], f"SELECT (SELECT count(*) FROM users_week) AS n, CAST(coalesce(sum(b.cnt), 0) AS BIGINT) AS candidates, round(1 - coalesce(sum(b.cnt), 0) / (SELECT count(*) FROM users_week), 6) AS pruning_ratio FROM bundles b JOIN nodes n ON n.node_id = b.node_id, box, q, th WHERE b.level = 0 AND n.xlo <= x0 + 0.8 * (x1 - x0) AND n.xhi >= x0 + 0.1 * (x1 - x0) AND n.ylo <= y0 + 0.6 * (y1 - y0) AND n.yhi >= y0 AND sqrt(list_sum(list_transform(list_zip(qv, b.up, b.lo), lambda z: greatest(z[1] - z[2], z[3] - z[1], 0.0) ** 2))) <= theta"))
def pruning_ratio(spark, sf_dir):
    q, _, view, theta = _question(spark, sf_dir)
    return metrics.pruning_ratio(tree_of(spark, sf_dir), view, q, theta).select("n", "candidates", *r6("pruning_ratio"))


@registered(S.query(_UNODES, f"SELECT v.view_id, (SELECT count(*) FROM taken t WHERE t.view_id = v.view_id) AS accessed, (SELECT count(*) FROM taken t WHERE t.view_id = v.view_id AND level > 0) AS opened, (SELECT count(*) FROM emitted t WHERE t.view_id = v.view_id) AS emitted FROM views v"))
def node_costs(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return metrics.node_costs(t, share_views(spark, t)).drop("emitted_bundles")


@registered(S.query(_SUM, "SELECT v.view_id, n.n AS nodes, coalesce(b.n, 0) AS bundles, n.n * 96 + coalesce(b.n, 0) * (16 * 168 + 24) AS bytes FROM views v JOIN (SELECT view_id, count(*) AS n FROM taken GROUP BY ALL) n ON n.view_id = v.view_id LEFT JOIN (SELECT grp, count(*) AS n FROM em GROUP BY ALL) b ON b.grp = v.view_id"))
def read_costs(spark, sf_dir):
    """Rows and bytes that each view reads."""
    t = tree_of(spark, sf_dir)
    return metrics.read_costs(t, share_views(spark, t))


def _root_band(tree) -> DataFrame:
    top = tree.bundles.filter(f"level = {tree.height}")
    n = top.agg(F.sum("cnt").alias("n"))
    return B.band_long(top, [], "up", "lo").join(F.broadcast(n)).select("n", "t", *r6("up", "lo"))


@registered(S.query([*S.users_week(), "x2 AS (SELECT vals FROM users_week UNION ALL SELECT list_transform(vals, lambda v: v * 1.5) FROM users_week WHERE series_id % 10 = 0)", "n AS (SELECT CAST(count(*) AS BIGINT) AS n FROM x2)"], "SELECT n.n, z.t, z.up, z.lo FROM (" + _band_sql("x2", "1 AS one") + ") z, n"))
def insert_batch(spark, sf_dir):
    """Root counters and band after a tenth of the series is inserted again, moved and scaled."""
    t = tree_of(spark, sf_dir)
    more = t.members.filter("series_id % 10 = 0").select((F.col("series_id") + 10_000_000).alias("series_id"), (F.col("x") + 1.5).alias("x"), (F.col("y") + 0.5).alias("y"), F.transform("values", lambda v: v * 1.5).alias("values"))
    return _root_band(maintain.insert(t, more))


@registered(S.query([*S.users_week(), "x2 AS (SELECT vals FROM users_week WHERE series_id % 7 <> 0)", "n AS (SELECT CAST(count(*) AS BIGINT) AS n FROM x2)"], "SELECT n.n, z.t, z.up, z.lo FROM (" + _band_sql("x2", "1 AS one") + ") z, n"))
def delete_batch(spark, sf_dir):
    t = tree_of(spark, sf_dir)
    return _root_band(maintain.delete(t, t.members.filter("series_id % 7 = 0").select("series_id")))


@registered(S.query([*S.users_week(), *S.bundles("users_week", M, K0, ROUNDS, halve=True)], S.flat("bundles", "node_id, CAST(level AS INTEGER) AS level, CAST(bundle AS INTEGER) AS bundle, cnt")))
def bundles_halved(spark, sf_dir):
    """All bundles of the variant whose resolution halves and whose bundles double from level to level."""
    t = tree_of(spark, sf_dir, "users_week", TreeParams(m=SMALL.m, M=M, k0=K0, rounds=ROUNDS, paa="halve"))
    return flat(t.bundles, ["node_id", "level", "bundle", "cnt"], ["up", "lo"])


_CELLS = [
    *S.users_week(), *_UVIEWS,
    "c AS MATERIALIZED (SELECT CAST(floor(x / 20.0) AS BIGINT) AS i, CAST(floor(y / 50.0) AS BIGINT) AS j, vals FROM users_week)",
    "k AS MATERIALIZED (SELECT z.i, z.j, any_value(n.cnt) AS cnt, list(z.up ORDER BY z.t) AS up, list(z.lo ORDER BY z.t) AS lo FROM (SELECT i, j, t, max(v) AS up, min(v) AS lo FROM (SELECT i, j, unnest(vals) AS v, generate_subscripts(vals, 1) AS t FROM c) GROUP BY ALL) z JOIN (SELECT i, j, count(*) AS cnt FROM c GROUP BY ALL) n ON n.i = z.i AND n.j = z.j GROUP BY z.i, z.j)",
    f"gs AS MATERIALIZED (SELECT view_id AS grp, (i + 1073741824) * 2147483648 + j + 1073741824 AS pid, up, lo, {S.MID} AS arr, cnt FROM k, views WHERE i * 20.0 >= vxlo AND j * 50.0 >= vylo AND i * 20.0 + 20.0 <= vxhi AND j * 50.0 + 50.0 <= vyhi)",
    *S.kmeans("gk", "gs", K, ROUNDS), *S.banded("final", "gs", "gk", "support"),
]


@registered(S.query(_CELLS, _LEGEND))
def grid_clusters(spark, sf_dir):
    """The grid baseline whole: the fixed cells that a view holds, clustered."""
    t = tree_of(spark, sf_dir)
    return _exact(baselines.grid_summary(series.users_week(spark, sf_dir), share_views(spark, t), 20.0, 50.0, K, ROUNDS))


@registered(S.query([*_SUM, "down AS (SELECT m.grp AS view_id, m.bundle, m.pid FROM final_m m UNION ALL SELECT d.view_id, d.bundle, l.pid FROM down d JOIN (" + " UNION ALL ".join(f"SELECT grp * {S.KEY} + bundle AS parent, pid FROM b{i}_m" for i in range(1, 4)) + ") l ON l.parent = d.pid)"], f"SELECT d.view_id, CAST(d.bundle AS INTEGER) AS bundle, count(*) AS cnt, round(avg(u.x), 6) AS cx, round(avg(u.y), 6) AS cy FROM down d JOIN b0_m m ON m.grp * {S.KEY} + m.bundle = d.pid JOIN users_week u ON u.series_id = m.pid GROUP BY ALL"))
def pattern_centroids(spark, sf_dir):
    """Count and mean place of the series behind every final bundle."""
    t = tree_of(spark, sf_dir)
    return summarize.pattern_centroids(t, share_views(spark, t), _summary(spark, sf_dir)).select("view_id", "bundle", "cnt", *r6("cx", "cy"))


def _embedding_labels(spark, sf_dir):
    rows = series.vectors_series(spark, sf_dir).select(F.lit(0).cast("bigint").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("point"))
    return rows, cluster.kmeans_relational(rows, 10, 3)


_VK = [*S.vectors(), "vk_s AS MATERIALIZED (SELECT 0 AS grp, series_id AS pid, vals AS arr FROM vectors)", *S.kmeans("vk", "vk_s", 10, 3)]


@registered(S.query([*_VK, "n AS (SELECT k.label, v.label AS truth, count(*) AS n FROM vk k JOIN vectors v ON v.series_id = k.pid GROUP BY ALL)", "s AS (SELECT sum(n) AS n, sum(n * (n - 1) / 2) AS s, (SELECT sum(t * (t - 1) / 2) FROM (SELECT sum(n) AS t FROM n GROUP BY label)) AS sa, (SELECT sum(t * (t - 1) / 2) FROM (SELECT sum(n) AS t FROM n GROUP BY truth)) AS sb FROM n)"], "SELECT round((n * (n - 1) / 2 + 2 * s - sa - sb) / (n * (n - 1) / 2), 6) AS rand FROM s"))
def rand_agreement(spark, sf_dir):
    """Share of pairs of embeddings that clusters and labels put alike."""
    _, labels = _embedding_labels(spark, sf_dir)
    truth = series.table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), "label")
    return metrics.pair_agreement(labels.select(F.col("pid").alias("id"), "label"), truth).select(*r6("rand"))


@registered(S.query(_VK, "SELECT CAST(0 AS BIGINT) AS view_id, round(sum((v - m) * (v - m)), 4) AS cost FROM (SELECT v, avg(v) OVER (PARTITION BY label, t) AS m FROM (SELECT label, unnest(arr) AS v, generate_subscripts(arr, 1) AS t FROM vk JOIN vk_s ON vk.pid = vk_s.pid))"))
def cluster_cost(spark, sf_dir):
    """Sum of squared distances to the means of the clusters of embeddings."""
    rows, labels = _embedding_labels(spark, sf_dir)
    both = rows.join(labels.select("pid", "label"), "pid").select(F.lit(0).cast("bigint").alias("view_id"), "label", F.col("point").alias("values"))
    return metrics.cluster_cost(both).select("view_id", F.round("cost", 4).alias("cost"))


@registered()
def cost_ratio(spark, sf_dir):
    """Per view the cluster cost of the tree's answer (series behind its bundles) over that of the exact summary of the
    same series: 1 is as tight, more is looser."""
    t = tree_of(spark, sf_dir)
    s = _summary(spark, sf_dir)
    ours = None
    for b in range(K):
        one = summarize.bundle_members(t, s, b).select("view_id", "series_id", F.lit(b).alias("label"), "values")
        ours = one if ours is None else ours.unionByName(one)
    points = ours.select(F.col("view_id").alias("grp"), F.col("series_id").alias("pid"), F.col("values").alias("up"), F.col("values").alias("lo"), F.lit(1).cast("bigint").alias("cnt"))
    exact = cluster.cluster_bands(points, K, ROUNDS).filter("kind = 'm'").select(F.col("grp").alias("view_id"), F.col("pid").alias("series_id"), "label")
    best = metrics.cluster_cost(ours.drop("label").join(exact, ["view_id", "series_id"])).withColumnRenamed("cost", "exact")
    return metrics.cluster_cost(ours).join(best, "view_id").select("view_id", *r6("cost", "exact"), F.round(F.when(F.col("exact") > 0, F.col("cost") / F.col("exact")).otherwise(1.0), 6).alias("ratio"))


@registered()
def init_variants(spark, sf_dir):
    """Cost of the clusters of embeddings by the rule that picks the first centres."""
    rows, _ = _embedding_labels(spark, sf_dir)
    out = None
    for init in ("rank", "farthest", "plusplus", "random"):
        made = cluster.cluster_bands(rows.select("grp", "pid", F.col("point").alias("up"), F.col("point").alias("lo"), F.lit(1).cast("bigint").alias("cnt")), 10, 20, init=init).filter("kind = 'm'")
        cost = metrics.cluster_cost(rows.join(made.select("pid", "label"), "pid").select(F.lit(0).alias("view_id"), "label", F.col("point").alias("values")))
        one = cost.select(F.lit(init).alias("init"), F.round("cost", 4).alias("cost"))
        out = one if out is None else out.unionByName(one)
    return out


@registered()
def packing_curve(spark, sf_dir):
    """Nodes by level and their least and most entries, packed along a curve."""
    return packed_of(spark, sf_dir, "parts_month", TreeParams(m=4, M=12, k0=3, rounds=5, packing="curve")).nodes.groupBy("level").agg(F.count(F.lit(1)).alias("nodes"), F.min("n_entries").alias("least"), F.max("n_entries").alias("most"))


@registered()
def packing_insert(spark, sf_dir):
    """Nodes by level and their least and most entries, leaves built by insertion."""
    return packed_of(spark, sf_dir, "users_week", TreeParams(m=4, M=12, k0=3, rounds=5, packing="insert")).nodes.groupBy("level").agg(F.count(F.lit(1)).alias("nodes"), F.min("n_entries").alias("least"), F.max("n_entries").alias("most"))


@registered()
def kmeans_ml(spark, sf_dir):
    rows = series.suppliers_month(spark, sf_dir).select(F.col("series_id").alias("pid"), F.col("values").alias("point"))
    return cluster.kmeans_ml(rows, 3)


@registered()
def summary_quality(spark, sf_dir):
    """Per view: mean distance to the nearest final mid-line and the width ratio against the exact bands."""
    t = tree_of(spark, sf_dir)
    views, s = share_views(spark, t), _summary(spark, sf_dir, leaf_policy="refine")
    wide = metrics.band_width_ratio(s, baselines.exact_summary(series.users_week(spark, sf_dir), views, K, ROUNDS))
    return metrics.series_distance_to_summary(t, views, s).join(wide, "view_id").select("view_id", *r6("mean_dist", "tree_width", "exact_width", "ratio"))
