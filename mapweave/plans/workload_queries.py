"""Experiment workloads: maps, zoom ladders, sessions, growth, ablation, live feed; and joins of streams."""

from __future__ import annotations

from pyspark.sql import functions as F

from mapweave.operators import maintain, metrics, summarize, traverse
from mapweave.operators.geometry import ladder_views, session_views, views_frame
from mapweave.operators.tree import build_tree
from mapweave.plans import sql as S
from mapweave.plans.map_queries import _PARTS_SQL, _VIEWS, _band_sql, _root_band, _summary, registered
from mapweave.plans.trees import packed_of, share_views, tree_of
from mapweave.schemas import PAPER, RECT, SMALL, TreeParams
from mapweave.sources import series

_E = [S.EVENTS]


@registered(S.query([*_PARTS_SQL, *_VIEWS, *S.WALK], "SELECT view_id, node_id, CAST(level AS INTEGER) AS level FROM emitted"))
def traverse_recursive_sql(spark, sf_dir):
    """The walk as recursive SQL inside the engine: the third form beside the predicate and the level loop."""
    t = packed_of(spark, sf_dir)
    t.nodes.select("node_id", "level", "parent_id", *RECT).createOrReplaceTempView("_walk_nodes")
    share_views(spark, t).createOrReplaceTempView("_walk_views")
    held = "n.xlo >= v.xlo AND n.ylo >= v.ylo AND n.xhi <= v.xhi AND n.yhi <= v.yhi"
    over = "n.xlo <= v.xhi AND n.xhi >= v.xlo AND n.ylo <= v.yhi AND n.yhi >= v.ylo"
    return spark.sql(f"""
        WITH RECURSIVE walk(view_id, node_id, level, held) AS (
          SELECT v.view_id, n.node_id, n.level, false FROM _walk_nodes n CROSS JOIN _walk_views v WHERE n.level = {t.height}
          UNION ALL
          SELECT w.view_id, n.node_id, n.level, {held} FROM walk w JOIN _walk_nodes n ON n.parent_id = w.node_id JOIN _walk_views v ON v.view_id = w.view_id WHERE NOT w.held AND {over})
        SELECT view_id, node_id, level FROM walk WHERE held""")


@registered(S.query([*S.users_week(), *S.bundles("users_week", SMALL.M, SMALL.k0, SMALL.rounds)], "SELECT CAST(0 AS BIGINT) AS view_id, node_id, CAST(bundle AS INTEGER) AS bundle, cnt FROM bundles WHERE level = (SELECT h FROM top)"))
def traverse_emit_root(spark, sf_dir):
    """A view of everything answered by the root's own bundles."""
    t = tree_of(spark, sf_dir)
    whole = share_views(spark, t, S.SHARES[:1])
    return traverse.traverse(t, whole, emit_root=True).select("view_id", "node_id", "bundle", "cnt")


@registered()
def zoom_ladder(spark, sf_dir):
    """Cost and coverage per zoom step around the densest cell: three sets, trees with the published parameters."""
    out = None
    for name in ("users_week", "cells_week", "inflated"):
        t = tree_of(spark, sf_dir, name, PAPER)
        views = views_frame(spark, ladder_views(t.members))
        one = metrics.node_costs(t, views).join(metrics.coverage(t, views), "view_id").select(F.lit(name).alias("set"), F.lit(t.n).alias("series"), F.lit(t.height).alias("height"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@registered()
def map_dense(spark, sf_dir):
    """Map of the dense centre with the regions of one bundle, coloured by count."""
    t = tree_of(spark, sf_dir)
    view = ladder_views(t.members, (0.5,))
    s = summarize.summarize(t, views_frame(spark, view), 5, leaf_policy="refine")
    return summarize.density_class(summarize.select_bundle(s, 3))


_QUIET = [
    *S.cells_week(), *S.summary("cells_week", SMALL.M, SMALL.k0, 5, SMALL.rounds, S.SHARES[:1]),
    f"one AS MATERIALIZED (SELECT bundle, cnt, list_max(up) AS largest, {S.MID} AS mid FROM final ORDER BY largest, bundle LIMIT 1)",
    "l AS MATERIALIZED (SELECT unnest(mid) AS v, generate_subscripts(mid, 1) - 1 AS t FROM one)",
    "h AS MATERIALIZED (SELECT t % 24 AS hour, round(avg(v), 9) AS v FROM l GROUP BY ALL)",
]


@registered(S.query(_QUIET, "SELECT CAST(bundle AS INTEGER) AS bundle, cnt AS support, round(largest, 6) AS largest, (SELECT round(avg(v), 6) FROM l WHERE t < 120) AS weekday, (SELECT round(avg(v), 6) FROM l WHERE t >= 120) AS weekend, (SELECT CAST(arg_max(hour, (v, -hour)) AS INTEGER) FROM h WHERE hour < 12) AS morning_peak, (SELECT CAST(arg_max(hour, (v, -hour)) AS INTEGER) FROM h WHERE hour >= 12) AS evening_peak FROM one"))
def map_wide(spark, sf_dir):
    """The quietest bundle of a wide map over grid cells: the largest value of its band and its daily profile."""
    t = tree_of(spark, sf_dir, "cells_week")
    s = summarize.summarize(t, share_views(spark, t, S.SHARES[:1]), 5, SMALL.rounds)
    tops = s.bundles.select("view_id", "bundle", "support", F.array_max("up").alias("largest"), "mid").orderBy("largest", "bundle").limit(1)
    p = summarize.profile(tops, F.col("mid"), ["bundle", "support", "largest"])
    return p.select("bundle", "support", *[F.round(c, 6).alias(c) for c in ("largest", "weekday", "weekend")], "morning_peak", "evening_peak")


_SESSION = session_views(S.SHARES[0], 30)


@registered(S.query([*S.users_week(), *S.summary("users_week", SMALL.M, SMALL.k0, 5, SMALL.rounds, _SESSION)], "SELECT grp AS view_id, CAST(bundle AS INTEGER) AS bundle, cnt AS support, round(cnt / sum(cnt) OVER (PARTITION BY grp), 6) AS share FROM final"))
def session(spark, sf_dir):
    """A scripted walk of zooms and pans from the whole map, as one batch of views."""
    t = tree_of(spark, sf_dir)
    s = summarize.summarize(t, share_views(spark, t, _SESSION), 5, SMALL.rounds)
    return summarize.bundle_support(s).select("view_id", "bundle", "support", F.round("share", 6).alias("share"))


@registered()
def scalability(spark, sf_dir):
    """Size of the set against nodes, height and accesses of a half-side view."""
    out = None
    for copies in (1, 10, 100):
        t = build_tree(series.inflated(spark, sf_dir, copies), PAPER)
        views = views_frame(spark, ladder_views(t.members, (0.5,)))
        one = metrics.node_costs(t, views).select(F.lit(copies).alias("copies"), F.lit(t.n).alias("series"), F.lit(t.height).alias("height"), "accessed", "opened", "emitted")
        out = one if out is None else out.unionByName(one)
    return out


@registered()
def ablation(spark, sf_dir):
    """Tightness of the leaf bands against bundles per node, node size, resolution and packing."""
    out = None
    for name, p in {"k0=1": TreeParams(4, 12, 1, 5), "k0=3": SMALL, "M=40": TreeParams(12, 40, 3, 5), "paa": TreeParams(4, 12, 3, 5, paa=24), "curve": TreeParams(4, 12, 3, 5, packing="curve")}.items():
        t = tree_of(spark, sf_dir, "users_week", p)
        one = t.bundles.filter("level = 0").agg(F.lit(name).alias("setting"), F.count(F.lit(1)).alias("bundles"), F.round(F.avg(F.aggregate(F.zip_with("up", "lo", lambda a, b: a - b), F.lit(0.0), lambda s, v: s + v) / F.size("up")), 6).alias("mean_width"))
        out = one if out is None else out.unionByName(one)
    return out


@registered(S.query([*S.users_week(), "n AS (SELECT count(*) AS n FROM users_week)"], "SELECT n.n, z.t, z.up, z.lo FROM (" + _band_sql("users_week", "1 AS one") + ") z, n"))
def live_feed(spark, sf_dir):
    """Half of the users arrive as a stream of series and are inserted batch by batch; root counters and band after it."""
    import uuid

    from mapweave.schemas import GEOSERIES
    from mapweave.store import shared_dir
    from mapweave.streaming.feeds import keep_tree

    base = f"{shared_dir(spark)}/mapweave/live-{uuid.uuid4().hex}"
    users = series.users_week(spark, sf_dir)
    users.filter("series_id % 2 = 1").repartition(2).write.parquet(f"{base}/in")
    start = build_tree(users.filter("series_id % 2 = 0"), SMALL)
    feed = spark.readStream.schema(GEOSERIES).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    tree = keep_tree(spark, start, feed, f"{base}/state", lambda tree, number: None)
    return _root_band(tree)


@registered(S.query([*S.users_week(), "x2 AS (SELECT vals FROM users_week WHERE series_id % 9 <> 0 UNION ALL SELECT list_transform(vals, lambda v: v + 1) FROM users_week WHERE series_id % 9 = 0)", "n AS (SELECT count(*) AS n FROM x2)"], "SELECT n.n, z.t, z.up, z.lo FROM (" + _band_sql("x2", "1 AS one") + ") z, n"))
def update_batch(spark, sf_dir):
    """New values for a ninth of the series, by delete and insert: root counters and band after it."""
    t = tree_of(spark, sf_dir)
    changed = t.members.filter("series_id % 9 = 0").select("series_id", "x", "y", F.transform("values", lambda v: v + 1).alias("values"))
    return _root_band(maintain.update(t, changed))


@registered(S.query(_E, "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, count(*) AS n FROM e, (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM e WHERE event_id % 2 = 0) WHERE event_id % 2 = 0 OR date_trunc('hour', ts) + INTERVAL 1 HOUR > mark GROUP BY ALL"))
def late_data(spark, sf_dir):
    """Readings by hour where half of them come late: only those of hours that the watermark has not passed count."""
    from mapweave.streaming.feeds import late_hours

    return late_hours(spark, sf_dir, "update").select(F.date_format("hour", "yyyy-MM-dd HH:mm:ss").alias("hour"), "n")


@registered(S.query(_E, "SELECT CAST(k // 5 AS BIGINT) AS cell, count(*) AS n FROM e WHERE k // 5 % 2 = 0 GROUP BY ALL"))
def stream_static_join(spark, sf_dir):
    """Readings joined with a static map of watched cells."""
    from mapweave.streaming.feeds import replay

    watched = spark.range(0, 20, 2).select(F.col("id").alias("cell"))
    return replay(spark, sf_dir, lambda e: e.withColumn("cell", F.floor(F.col("k") / 5)).join(F.broadcast(watched), "cell").groupBy("cell").agg(F.count(F.lit(1)).alias("n")), "complete")


@registered(S.query(_E, "SELECT a.event_id AS click_id, b.event_id AS error_id FROM e a JOIN e b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'error' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR"))
def stream_stream_join(spark, sf_dir):
    """Errors of a user within an hour after a click: two streams with watermarks and an interval."""
    from mapweave.streaming.feeds import replay

    def pairs(e):
        a = e.filter("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("ts").alias("at"))
        b = e.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u2"), F.col("ts").alias("ts2"))
        return a.join(b, F.expr("user_id = u2 AND ts2 >= at AND ts2 <= at + INTERVAL 1 HOUR")).select("click_id", "error_id")

    return replay(spark, sf_dir, pairs, "append")


@registered(S.query([*S.users_week(), *S.summary("users_week", SMALL.M, SMALL.k0, 3, SMALL.rounds)], "SELECT view_id, CAST(bundle AS INTEGER) AS bundle, xlo, ylo, xhi, yhi, cnt FROM (SELECT *, row_number() OVER (PARTITION BY view_id, bundle ORDER BY cnt DESC, xlo, ylo, xhi, yhi) AS r FROM regions) WHERE r <= 2"))
def lateral_regions(spark, sf_dir):
    """The two fullest regions of every bundle, by a lateral join of the regions' list."""
    nested = summarize.nested(_summary(spark, sf_dir))
    nested.select("view_id", "bundle", "regions").createOrReplaceTempView("_nested")
    return spark.sql("SELECT n.view_id, n.bundle, r.xlo, r.ylo, r.xhi, r.yhi, r.cnt FROM _nested n, LATERAL (SELECT col.* FROM explode(n.regions) ORDER BY col.cnt DESC, col.xlo, col.ylo, col.xhi, col.yhi LIMIT 2) r")
