"""Queries and operators do the whole job: no row is cut off by a limit, an id prefix or a fixed period."""

import math
import random
from datetime import datetime, timedelta

import duckdb

from mapweave import catalog
from mapweave.operators import distance, summarize
from pyspark.sql import functions as F
from test_queries import rows_of


def compared(spark, sf_dir, name, *tables):
    """The query's rows, after they agreed with its SQL."""
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    mine, theirs = catalog.queries()[name](spark, sf_dir).toPandas(), con.execute(catalog.oracle_sql()[name]).df()
    columns = sorted(mine.columns)
    assert columns == sorted(theirs.columns)
    assert rows_of(mine, columns) == rows_of(theirs, columns)
    return mine


def test_unpivot_takes_all_line_items(spark, sf_dir):
    got = compared(spark, sf_dir, "unpivot_measures", "lineitem")
    assert len(got) == 3 * spark.read.parquet(f"{sf_dir}/lineitem.parquet").count()


def test_largest_distance_beyond_the_corner_limit(spark):
    """The farthest pair lies in the last partitions, behind more corners than the limit; and on a circle, where a
    round of hulls takes no corner away."""
    rng = random.Random(4)
    inner = [(rng.random(), rng.random()) for _ in range(400)]
    spread = spark.createDataFrame([*inner, (-9.0, 0.0), (9.0, 1.0)], "x double, y double").repartitionByRange(20, F.abs("x"))
    assert abs(distance.max_dist_sp(spread, "exact", 40) - math.hypot(18, 1)) < 1e-9
    turns = [2 * math.pi * i / 300 for i in range(300)]
    circle = spark.createDataFrame([(math.cos(t), math.sin(t)) for t in turns], "x double, y double").repartitionByRange(8, "x")
    assert abs(distance.max_dist_sp(circle, "exact", 40) - 2) < 1e-9
    assert distance.max_dist_sp(circle.limit(0), "exact", 40) == distance.max_dist_sp(circle.limit(1), "exact", 40) == 0.0


def test_asof_covers_all_hours(spark, sf_dir):
    got = compared(spark, sf_dir, "asof_fill", "events")
    low, high = duckdb.sql(f"SELECT min(ts), max(ts) FROM '{sf_dir}/events.parquet'").fetchall()[0]
    hours = sorted(set(got["hour"]))
    assert hours[0] < str(low + timedelta(hours=1)) and hours[-1] >= str(high)
    assert len(hours) == (datetime.fromisoformat(hours[-1]) - datetime.fromisoformat(hours[0])) // timedelta(hours=1) + 1


def test_zoom_ladder_has_three_sets_and_six_steps(spark, sf_dir):
    steps = {(r["set"], r["view_id"]) for r in catalog.queries()["zoom_ladder"](spark, sf_dir).collect()}
    assert len(steps) == 18 and {s for s, _ in steps} == {"users_week", "cells_week", "inflated"}


def test_growth_is_a_hundredfold(spark, sf_dir):
    rows = catalog.queries()["scalability"](spark, sf_dir).collect()
    sizes = {r["copies"]: r["series"] for r in rows}
    assert set(sizes) == {1, 10, 100} and sizes[100] == 10 * sizes[10] == 100 * sizes[1]


def test_words_of_segments_as_high_as_the_series(spark, tmp_path):
    """Monthly sums whose twelve segments have one and the same mean: every letter hangs on the last bit of a sum."""
    rng = random.Random(9)
    items = []
    for key in range(120):
        base = [rng.randrange(1, 400) for _ in range(7)]
        for segment in range(12):
            rng.shuffle(base)
            items += [(key, datetime(1995 + (m := segment * 7 + i) // 12, m % 12 + 1, 5), float(v)) for i, v in enumerate(base)]
    spark.createDataFrame(items, "l_suppkey bigint, l_shipdate timestamp_ntz, l_quantity double").write.parquet(f"{tmp_path}/l")
    spark.createDataFrame([(k, 1, 0.5) for k in range(120)], "s_suppkey bigint, s_nationkey int, s_acctbal double").write.parquet(f"{tmp_path}/s")
    for folder, name in (("l", "lineitem"), ("s", "supplier")):
        duckdb.execute(f"COPY (SELECT * FROM '{tmp_path}/{folder}/*.parquet') TO '{tmp_path}/{name}.parquet' (FORMAT parquet)")
    assert len(compared(spark, str(tmp_path), "sax_words", "lineitem", "supplier")) == 120


def test_series_meet_in_blocks(spark):
    """Every pair once whatever the blocks, bit for bit as summed slot by slot: whole numbers, fractions and numbers whose
    squares doubles don't hold; the largest distance too. No pair is formed outside of blocks."""
    rng = random.Random(8)
    for draw in (lambda: float(rng.randrange(50)), lambda: round(rng.random() * 90, 6), lambda: 1e8 + rng.random()):
        rows = [(i * 3 - 60, [draw() for _ in range(7)]) for i in range(150)]
        df = spark.createDataFrame([*rows, (None, rows[0][1])], "series_id bigint, values array<double>")
        want, top = {}, 0.0
        for x, (i, p) in enumerate(rows):
            for j, q in rows[x + 1 :]:
                total = 0.0
                for u, v in zip(p, q, strict=True):
                    total += (u - v) * (u - v)
                want[i, j], top = math.sqrt(total), max(top, math.sqrt(total))
        for block in (1_000, 40, 7):
            got = distance.ts_pairs(df, 6, block)
            rows_of_pairs = got.collect()
            assert len(rows_of_pairs) == len(want) == len({(r["a"], r["b"]) for r in rows_of_pairs})
            assert all(abs(r["dist"] - want[r["a"], r["b"]]) < 6e-7 for r in rows_of_pairs)
            assert distance.max_dist_ts(df, "exact", block) == top
        plan = got._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan
    assert distance.max_dist_ts(df.limit(0), "exact") == distance.max_dist_ts(df.limit(1), "exact") == 0.0


def test_pair_queries_meet_in_blocks(spark, sf_dir):
    for name in ("dist_ts_pairs", "max_dist_ts"):
        compared(spark, sf_dir, name, "lineitem", "supplier")
    plan = catalog.queries()["dist_ts_pairs"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_answers_are_computed_for_every_query(spark, sf_dir, monkeypatch):
    """A query that follows another over the same views clusters the bundles of the stored tree itself."""
    made, before = [], summarize.summarize

    def counted(*args, **options):
        made.append(before(*args, **options))
        return made[-1]

    monkeypatch.setattr(summarize, "summarize", counted)
    names = ("final_bands", "bundle_support", "cluster_bundles", "final_bands")
    answers = [catalog.queries()[n](spark, sf_dir).toPandas() for n in names]
    assert len(made) == len(names)
    assert rows_of(answers[0], sorted(answers[0].columns)) == rows_of(answers[-1], sorted(answers[-1].columns))
    for name in names[:3]:
        compared(spark, sf_dir, name, "events")
