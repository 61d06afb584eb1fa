"""Relational operators around the methods, each applied to the sets: joins, aggregates, windows, set operations."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from mapweave.plans import sql as S
from mapweave.plans.map_queries import QUERIES, SQL, r6, registered  # noqa: F401
from mapweave.sources import series
from mapweave.sources.series import event_points, hour_of_week, table

_E = [S.EVENTS]


def as_text(ts):
    return F.date_format(ts, "yyyy-MM-dd HH:mm:ss.SSSSSS")


def _carried(e, steps):
    """Last reading of each user at or before each step: readings and steps in one order per user, last non-null value
    carried; no pair of reading and step is formed."""
    grid = e.select("user_id").distinct().crossJoin(F.broadcast(steps)).select("user_id", "ts", F.lit(None).cast("bigint").alias("event_id"), F.lit(None).cast("double").alias("value"), F.lit(1).alias("step"))
    both = e.withColumn("step", F.lit(0)).unionByName(grid)
    w = Window.partitionBy("user_id").orderBy("ts", "step", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("v", F.last("value", True).over(w)).filter("step = 1 and v is not null").select("user_id", as_text(F.col("ts")).alias("hour"), F.round("v", 6).alias("value"))


@registered(S.query(_E, "SELECT s.user_id, strftime(s.h, '%Y-%m-%d %H:%M:%S.%f') AS hour, round(r.value, 6) AS value FROM (SELECT user_id, h FROM (SELECT DISTINCT user_id FROM e) CROSS JOIN (SELECT unnest(generate_series(date_trunc('hour', min(ts)), max(ts) + INTERVAL 1 HOUR - INTERVAL 1 MICROSECOND, INTERVAL 1 HOUR)) AS h FROM e)) s ASOF JOIN (SELECT user_id, ts, arg_max(value, event_id) AS value FROM e WHERE value IS NOT NULL GROUP BY ALL) r ON s.user_id = r.user_id AND s.h >= r.ts"))
def asof_fill(spark, sf_dir):
    """Last reading of each user at or before each full hour, from the first reading of the table to the hour that ends
    after its last one."""
    e = event_points(spark, sf_dir).select("user_id", "ts", "event_id", "value")
    ends = e.agg(F.to_date(F.min("ts")).cast("timestamp_ntz").alias("lo"), (F.max("ts") + F.expr("make_dt_interval(0, 0, 59, 59.999999)")).alias("hi"))
    return _carried(e, ends.select(F.explode(F.sequence("lo", "hi", F.expr("interval 1 hour"))).alias("ts")))


_WINDOWS = "(SELECT i AS window_id, TIMESTAMP '2024-01-03' + i * INTERVAL 4 DAY AS lo, TIMESTAMP '2024-01-03' + i * INTERVAL 4 DAY + INTERVAL 30 HOUR AS hi FROM (SELECT unnest(range(6)) AS i))"


@registered(S.query(_E, f"SELECT w.window_id, count(*) AS n, round(avg(value), 6) AS mean FROM e JOIN {_WINDOWS} w ON e.ts >= w.lo AND e.ts < w.hi GROUP BY ALL"))
def interval_join(spark, sf_dir):
    """Readings inside maintenance windows: equi-join on the day, exact bounds after it."""
    w = spark.range(6).select(F.col("id").alias("window_id"), F.expr("timestamp_ntz '2024-01-03 00:00:00' + make_dt_interval(cast(id as int) * 4)").alias("lo")).withColumn("hi", F.expr("lo + make_dt_interval(0, 30)"))
    days = w.withColumn("day", F.explode(F.sequence(F.to_date("lo"), F.to_date("hi"))))
    e = event_points(spark, sf_dir).select("ts", "value", F.to_date("ts").alias("day"))
    return e.join(days, "day").filter((F.col("ts") >= F.col("lo")) & (F.col("ts") < F.col("hi"))).groupBy("window_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("value"), 6).alias("mean"))


@registered("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def semi_join(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey").join(table(spark, sf_dir, "orders").filter("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi")


@registered("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def anti_join(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey").join(table(spark, sf_dir, "orders").filter("o_totalprice > 300000"), F.col("o_custkey") == F.col("c_custkey"), "left_anti")


@registered("SELECT coalesce(a.nation, b.nation) AS nation, a.customers, b.suppliers FROM (SELECT c_nationkey AS nation, count(*) AS customers FROM customer WHERE c_acctbal > 9000 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS nation, count(*) AS suppliers FROM supplier GROUP BY 1) b ON a.nation = b.nation")
def full_outer_join(spark, sf_dir):
    a = table(spark, sf_dir, "customer").filter("c_acctbal > 9000").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("customers"))
    b = table(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("suppliers"))
    return a.join(b, "nation", "full")


@registered("SELECT r_name AS region, n_name AS nation, count(*) AS customers, round(avg(c_acctbal), 6) AS balance FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")
def broadcast_dims(spark, sf_dir):
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    return table(spark, sf_dir, "customer").join(F.broadcast(n), F.col("n_nationkey") == F.col("c_nationkey")).join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey")).groupBy(F.col("r_name").alias("region"), F.col("n_name").alias("nation")).agg(F.count(F.lit(1)).alias("customers"), F.round(F.avg("c_acctbal"), 6).alias("balance"))


@registered(S.query(S.users_week(), "SELECT CAST(v AS BIGINT) AS view_id, count(*) AS n FROM users_week, (SELECT unnest(range(30)) AS v) WHERE x >= v * 3 AND x <= v * 3 + 12 AND y >= v * 2 AND y <= v * 2 + 60 GROUP BY ALL"))
def range_join(spark, sf_dir):
    """Series in many views at once: equi-join on grid cells of side 20 that a view covers, then the exact test."""
    v = spark.range(30).select(F.col("id").alias("view_id"), (F.col("id") * 3.0).alias("xlo"), (F.col("id") * 2.0).alias("ylo"))
    v = v.withColumn("xhi", F.col("xlo") + 12).withColumn("yhi", F.col("ylo") + 60)
    cells = v.withColumn("ci", F.explode(F.sequence(F.floor(F.col("xlo") / 20), F.floor(F.col("xhi") / 20)))).withColumn("cj", F.explode(F.sequence(F.floor(F.col("ylo") / 20), F.floor(F.col("yhi") / 20))))
    s = series.users_week(spark, sf_dir).select("x", "y", F.floor(F.col("x") / 20).alias("ci"), F.floor(F.col("y") / 20).alias("cj"))
    return s.join(cells, ["ci", "cj"]).filter("x >= xlo and x <= xhi and y >= ylo and y <= yhi").groupBy("view_id").agg(F.count(F.lit(1)).alias("n"))


@registered("SELECT n_nationkey AS nation, c_custkey, round(c_acctbal, 6) AS balance FROM nation JOIN LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3) t ON true")
def lateral_top(spark, sf_dir):
    """Three places with the largest balance of each nation."""
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, sf_dir, "customer").withColumn("r", F.row_number().over(w)).filter("r <= 3").select(F.col("c_nationkey").alias("nation"), "c_custkey", F.round("c_acctbal", 6).alias("balance"))


_AGG = "count(*) AS n, round(sum(value), 4) AS total"


def _by_time(spark, sf_dir):
    return event_points(spark, sf_dir).select("event_type", F.weekday("ts").alias("dow"), F.hour("ts").alias("hour"), "value")


@registered(S.query(_E, f"SELECT coalesce(event_type, 'all') AS event_type, coalesce(dow, -1) AS dow, n, total FROM (SELECT event_type, CAST(isodow(ts) - 1 AS INTEGER) AS dow, {_AGG} FROM e GROUP BY ROLLUP (event_type, CAST(isodow(ts) - 1 AS INTEGER)))"))
def rollup_counts(spark, sf_dir):
    return _by_time(spark, sf_dir).rollup("event_type", "dow").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("dow", F.lit(-1)).alias("dow"), "n", "total")


@registered(S.query(_E, f"SELECT coalesce(event_type, 'all') AS event_type, coalesce(dow, -1) AS dow, n, total FROM (SELECT event_type, CAST(isodow(ts) - 1 AS INTEGER) AS dow, {_AGG} FROM e GROUP BY CUBE (event_type, CAST(isodow(ts) - 1 AS INTEGER)))"))
def cube_counts(spark, sf_dir):
    return _by_time(spark, sf_dir).cube("event_type", "dow").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("dow", F.lit(-1)).alias("dow"), "n", "total")


@registered(S.query(_E, f"SELECT coalesce(event_type, 'all') AS event_type, coalesce(dow, -1) AS dow, coalesce(hour, -1) AS hour, n, total FROM (SELECT event_type, CAST(isodow(ts) - 1 AS INTEGER) AS dow, CAST(hour(ts) AS INTEGER) AS hour, {_AGG} FROM e GROUP BY GROUPING SETS ((event_type), (CAST(isodow(ts) - 1 AS INTEGER), CAST(hour(ts) AS INTEGER))))"))
def grouping_sets(spark, sf_dir):
    d = _by_time(spark, sf_dir)
    return d.groupingSets([["event_type"], ["dow", "hour"]], "event_type", "dow", "hour").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("dow", F.lit(-1)).alias("dow"), F.coalesce("hour", F.lit(-1)).alias("hour"), "n", "total")


@registered(S.query(_E, "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE isodow(ts) = {i + 1}) AS d{i}" for i in range(7)) + " FROM e GROUP BY user_id"))
def pivot_days(spark, sf_dir):
    e = event_points(spark, sf_dir).select("user_id", F.concat(F.lit("d"), F.weekday("ts")).alias("d"))
    return e.groupBy("user_id").pivot("d", [f"d{i}" for i in range(7)]).agg(F.count(F.lit(1))).na.fill(0)


@registered("SELECT l_orderkey, l_linenumber, measure, round(v, 6) AS v FROM (SELECT l_orderkey, l_linenumber, l_quantity AS quantity, l_extendedprice AS price, l_discount AS discount FROM lineitem) UNPIVOT INCLUDE NULLS (v FOR measure IN (quantity, price, discount))")
def unpivot_measures(spark, sf_dir):
    """One row per line item and measure, of the whole table."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"), F.col("l_discount").alias("discount"))
    return items.unpivot(["l_orderkey", "l_linenumber"], ["quantity", "price", "discount"], "measure", "v").withColumn("v", F.round("v", 6))


@registered("SELECT c_custkey, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS INTEGER) AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal)")
def ranking_windows(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal")
    return table(spark, sf_dir, "customer").select("c_custkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@registered(S.query(S.suppliers_month(), "SELECT series_id, CAST(t AS INTEGER) AS t, round(avg(v) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving, round(sum(v) OVER (PARTITION BY series_id ORDER BY t), 6) AS running FROM (SELECT series_id, unnest(vals) AS v, generate_subscripts(vals, 1) - 1 AS t FROM suppliers_month)"))
def frames_rows(spark, sf_dir):
    long = series.suppliers_month(spark, sf_dir).select("series_id", F.posexplode("values").alias("t", "v"))
    w = Window.partitionBy("series_id").orderBy("t")
    return long.select("series_id", "t", F.round(F.avg("v").over(w.rowsBetween(-2, 0)), 6).alias("moving"), F.round(F.sum("v").over(w.rowsBetween(Window.unboundedPreceding, 0)), 6).alias("running"))


@registered(S.query(_E, "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS last_day FROM e"))
def frames_range(spark, sf_dir):
    """Readings of the same user in the trailing day."""
    e = event_points(spark, sf_dir).select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("s"))
    return e.select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("last_day"))


@registered(S.query(_E, "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90, round(stddev_pop(value), 6) AS dev, count(DISTINCT user_id) AS users FROM e GROUP BY ALL"))
def percentiles(spark, sf_dir):
    return event_points(spark, sf_dir).groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90"), F.round(F.stddev_pop("value"), 6).alias("dev"), F.count_distinct("user_id").alias("users"))


@registered()
def approx_measures(spark, sf_dir):
    """Sketches where exact answers cost a shuffle of the values."""
    return event_points(spark, sf_dir).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", F.array(F.lit(0.5), F.lit(0.9))).alias("quantiles"))


@registered(S.query(S.users_week(), "SELECT 'gone' AS side, series_id FROM (SELECT series_id FROM users_week WHERE x <= 60 EXCEPT SELECT series_id FROM users_week WHERE x >= 30) UNION ALL SELECT 'kept', series_id FROM (SELECT series_id FROM users_week WHERE x <= 60 INTERSECT SELECT series_id FROM users_week WHERE x >= 30) UNION ALL SELECT 'new', series_id FROM (SELECT series_id FROM users_week WHERE x >= 30 EXCEPT SELECT series_id FROM users_week WHERE x <= 60)"))
def set_operations(spark, sf_dir):
    """What a pan removes, keeps and brings."""
    s = series.users_week(spark, sf_dir).select("series_id", "x")
    a, b = s.filter("x <= 60").select("series_id"), s.filter("x >= 30").select("series_id")
    tag = lambda df, side: df.select(F.lit(side).alias("side"), "series_id")
    return tag(a.exceptAll(b), "gone").unionByName(tag(a.intersect(b), "kept")).unionByName(tag(b.exceptAll(a), "new"))


@registered("SELECT p_partkey, round(p_retailprice, 6) AS price FROM part p WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part q WHERE q.p_size = p.p_size) AND EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 49)")
def exists_subquery(spark, sf_dir):
    p = table(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice")
    mean = p.groupBy("p_size").agg(F.avg("p_retailprice").alias("m"))
    busy = table(spark, sf_dir, "lineitem").filter("l_quantity >= 49").select(F.col("l_partkey").alias("p_partkey"))
    return p.join(mean, "p_size").filter("p_retailprice > m").join(busy, "p_partkey", "left_semi").select("p_partkey", F.round("p_retailprice", 6).alias("price"))


@registered(S.query(_E, "SELECT k, event_type, count(*) AS n FROM e GROUP BY ALL"))
def json_props(spark, sf_dir):
    return event_points(spark, sf_dir).groupBy("k", "event_type").agg(F.count(F.lit(1)).alias("n"))


@registered("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages")
def url_parts(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"))


@registered(S.query(_E, f"SELECT CAST({S.SLOT} AS INTEGER) AS slot, count(*) AS n, round(avg(value) FILTER (WHERE event_type = 'purchase'), 6) AS mean_purchase FROM e GROUP BY ALL"))
def filtered_aggregates(spark, sf_dir):
    e = event_points(spark, sf_dir)
    return e.groupBy(hour_of_week(F.col("ts")).alias("slot")).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.when(F.col("event_type") == "purchase", F.col("value"))), 6).alias("mean_purchase"))


@registered(S.query([*S.places("parts_month"), *S.nodes("parts_month", 12)], "SELECT a.node_id, a.parent_id, coalesce(b.parent_id, -1) AS grandparent_id FROM nodes a JOIN nodes b ON b.node_id = a.parent_id"))
def parent_links(spark, sf_dir):
    from mapweave.plans.trees import packed_of

    n = packed_of(spark, sf_dir).nodes.select("node_id", "parent_id")
    return n.join(n.select(F.col("node_id").alias("parent_id"), F.col("parent_id").alias("grandparent_id")), "parent_id").select("node_id", "parent_id", F.coalesce("grandparent_id", F.lit(-1)).alias("grandparent_id"))


# --- streams: a file source replayed to the end, written per batch, read back


@registered(S.query(_E, "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S.%f') AS hour, CAST(k // 5 AS BIGINT) AS cell, count(*) AS n, round(avg(value), 6) AS mean FROM e GROUP BY ALL"))
def stream_tumbling(spark, sf_dir):
    from mapweave.streaming.feeds import hourly_cells, replay

    return replay(spark, sf_dir, lambda e: hourly_cells(e).select(as_text(F.col("window.start")).alias("hour"), "cell", "n", F.round("mean", 6).alias("mean")), "complete")


@registered(S.query(_E, "SELECT strftime(date_trunc('hour', ts) - i * INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S.%f') AS start, count(*) AS n FROM e, (SELECT unnest(range(24)) AS i) GROUP BY ALL"))
def stream_sliding(spark, sf_dir):
    from mapweave.streaming.feeds import replay

    return replay(spark, sf_dir, lambda e: e.groupBy(F.window("ts", "24 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(as_text(F.col("window.start")).alias("start"), "n"), "complete")


@registered(S.query([*_E, "g AS (SELECT *, CASE WHEN epoch(ts) - epoch(lag(ts) OVER w) < 21600 THEN 0 ELSE 1 END AS fresh FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))", "s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM g)"], "SELECT user_id, strftime(start, '%Y-%m-%d %H:%M:%S.%f') AS start, n FROM (SELECT user_id, sid, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, sid)"))
def stream_session(spark, sf_dir):
    """Bursts of a user with gaps under six hours."""
    from mapweave.streaming.feeds import replay

    return replay(spark, sf_dir, lambda e: e.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n")).select("user_id", as_text(F.col("session_window.start")).alias("start"), "n"), "complete")


@registered(S.query(_E, "SELECT event_id, user_id FROM e"))
def stream_dedup(spark, sf_dir):
    """A feed in which every tenth reading comes twice, each once in the result."""
    from mapweave.streaming.feeds import replay

    def once(e):
        twice = e.withColumn("copy", F.explode(F.when(F.col("event_id") % 10 == 0, F.array(F.lit(1), F.lit(2))).otherwise(F.array(F.lit(1)))))
        return twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")

    return replay(spark, sf_dir, once, "append")


@registered(S.query(_E, "SELECT user_id, count(*) AS n, round(max(value), 6) AS up, round(min(value), 6) AS lo FROM e GROUP BY ALL"))
def stream_state(spark, sf_dir):
    """Running band and count per user, kept in state: the last update of each user."""
    from mapweave.streaming.feeds import running_bands

    return running_bands(spark, sf_dir).select("user_id", "n", *r6("up", "lo"))


@registered(S.query(S.users_week(), "SELECT series_id, CAST(i AS BIGINT) AS ci, CAST(j AS BIGINT) AS cj FROM users_week, (SELECT unnest(range(-2, 30)) AS i), (SELECT unnest(range(-2, 60)) AS j) WHERE i >= floor((x - 8) / 10) AND i <= floor((x + 8) / 10) AND j >= floor((y - 8) / 10) AND j <= floor((y + 8) / 10)"))
def udtf_cover(spark, sf_dir):
    """Grid cells of side 10 that the square of half side 8 around a series covers."""
    from mapweave.functions.tables import register

    register(spark)
    series.users_week(spark, sf_dir).select("series_id", "x", "y").createOrReplaceTempView("_cover_input")
    return spark.sql("SELECT series_id, c.ci, c.cj FROM _cover_input, LATERAL cover_cells(x - 8, y - 8, x + 8, y + 8, CAST(10.0 AS DOUBLE)) c")
