"""Sources and sinks, each through a round trip of a set or a tree."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from mapweave.operators import metrics, summarize
from mapweave.operators.tree import load
from mapweave.plans import sql as S
from mapweave.plans.map_queries import _PARTS_SQL, _summary, registered  # noqa: F401
from mapweave.plans.trees import tree_of
from mapweave.schemas import RECT
from mapweave.sources import series
from mapweave.store import shared_dir

_READINGS = S.query([S.EVENTS], "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM e GROUP BY ALL")


def _round_trip(spark, sf_dir, fmt: str):
    """Readings written in a format and read back with an explicit schema."""
    path = f"{shared_dir(spark)}/mapweave/{fmt}-{uuid.uuid4().hex}"
    rows = series.table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value", "props")
    writer = rows.write.option("header", True) if fmt == "csv" else rows.write
    writer.format(fmt).save(path)
    reader = spark.read.schema(rows.schema).option("header", True).option("mode", "PERMISSIVE")
    return reader.format(fmt).load(path).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@registered(_READINGS)
def source_csv(spark, sf_dir):
    return _round_trip(spark, sf_dir, "csv")


@registered(_READINGS)
def source_json(spark, sf_dir):
    return _round_trip(spark, sf_dir, "json")


@registered(_READINGS)
def source_orc(spark, sf_dir):
    return _round_trip(spark, sf_dir, "orc")


def saved_tree(spark, sf_dir) -> str:
    path = f"{shared_dir(spark)}/mapweave/tree-{uuid.uuid4().hex}"
    tree_of(spark, sf_dir).save(path)
    return path


@registered(S.query([*S.users_week(), *S.nodes("users_week", 12)], "SELECT node_id, CAST(level AS INTEGER) AS level, n_series, xlo, ylo, xhi, yhi FROM nodes"))
def tree_save_load(spark, sf_dir):
    return load(spark, saved_tree(spark, sf_dir)).nodes.select("node_id", F.col("level").cast("int").alias("level"), "n_series", *RECT)


@registered()
def tree_index_bytes(spark, sf_dir):
    return metrics.index_bytes(spark, saved_tree(spark, sf_dir))


@registered(S.query([*S.users_week(), *S.nodes("users_week", 12)], "SELECT node_id, CAST(level AS INTEGER) AS level, n_series FROM nodes WHERE xlo <= 60 AND xhi >= 20 AND ylo <= 100 AND yhi >= 10"))
def source_seriestree(spark, sf_dir):
    """The tree's own data source with a view as option."""
    from mapweave.sources.treesource import register

    register(spark)
    return spark.read.format("seriestree").option("path", saved_tree(spark, sf_dir)).option("view", "20,10,60,100").load().select("node_id", "level", "n_series")


@registered()
def map_lines(spark, sf_dir):
    """Lines of a map: one GeoJSON-like feature per region."""
    return summarize.map_features(_summary(spark, sf_dir))


@registered(S.query(S.users_week(), "SELECT series_id, round(x, 6) AS x, round(y, 6) AS y FROM users_week WHERE y < 20"))
def catalog_views(spark, sf_dir):
    """Sets as views for SQL users."""
    series.users_week(spark, sf_dir).createOrReplaceTempView("users_week_set")
    return spark.sql("SELECT series_id, round(x, 6) AS x, round(y, 6) AS y FROM users_week_set WHERE y < 20")
