"""Series sets made from the given tables: fixed-length series with a place.

Values are rounded to six digits here, so that sums in another order give the same set."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.operators.geometry import placed, whole_values

WEEK, MONTHS = 168, 84
MODULUS = 2147483647


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def hour_of_week(ts: Column) -> Column:
    """Monday 00:00 is slot 0."""
    return F.weekday(ts) * 24 + F.hour(ts)


def month_slot(ts: Column) -> Column:
    return (F.year(ts) - 1995) * 12 + F.month(ts) - 1


def fill(readings: DataFrame, width: int, how: str = "zero") -> DataFrame:
    """(series_id, slot, v) rows to arrays: empty slots become zero, the series' mean, or the last value before
    (the first value at the start)."""
    made = readings.groupBy("series_id").agg(F.map_from_entries(F.collect_list(F.struct("slot", "v"))).alias("_m"))
    slots = F.sequence(F.lit(0), F.lit(width - 1))
    raw = F.transform(slots, lambda t: F.element_at(F.col("_m"), t))
    if how == "zero":
        values = F.transform(raw, lambda v: F.coalesce(v, F.lit(0.0)))
    elif how == "mean":
        mean = F.aggregate(F.map_values("_m"), F.lit(0.0), lambda a, v: a + v) / F.size("_m")
        values = F.transform(raw, lambda v: F.coalesce(v, F.round(F.round(mean, 9), 6)))
    elif how == "carry":
        first = F.element_at(F.col("_m"), F.array_min(F.map_keys("_m")))
        values = F.aggregate(raw, F.expr("cast(array() as array<double>)"), lambda a, v: F.concat(a, F.array(F.coalesce(v, F.try_element_at(a, F.lit(-1)), first))))
    else:
        raise ValueError(f"unknown fill {how}")
    return made.select("series_id", values.alias("values"))


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with k of their properties."""
    return table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", F.get_json_object("props", "$.k").try_cast("int").alias("k"))


def users_week(spark: SparkSession, sf_dir: str, how: str = "zero") -> DataFrame:
    """Average week per user, placed at (k, value) of the user's first event."""
    e = event_points(spark, sf_dir)
    slots = e.groupBy(F.col("user_id").alias("series_id"), hour_of_week(F.col("ts")).alias("slot")).agg(F.round(F.avg("value"), 6).alias("v"))
    place = e.groupBy(F.col("user_id").alias("series_id")).agg(F.min_by(F.struct("k", "value"), "event_id").alias("p"))
    return fill(slots, WEEK, how).join(place, "series_id").select("series_id", F.col("p.k").cast("double").alias("x"), F.col("p.value").alias("y"), "values")


def cells_week(spark: SparkSession, sf_dir: str, side: float = 5.0, event_type: str | None = None) -> DataFrame:
    """Events counted by hour of week in grid cells over (k, value)."""
    e = event_points(spark, sf_dir)
    e = e.filter(F.col("event_type") == event_type) if event_type else e
    i, j = F.floor(F.col("k") / side).cast("bigint"), F.floor(F.col("value") / side).cast("bigint")
    slots = e.select((i * 1_000_000 + j).alias("series_id"), hour_of_week(F.col("ts")).alias("slot")).groupBy("series_id", "slot").agg(F.count(F.lit(1)).cast("double").alias("v"))
    made = fill(slots, WEEK)
    return made.select("series_id", ((F.floor(F.col("series_id") / 1_000_000) + 0.5) * side).alias("x"), ((F.col("series_id") % 1_000_000 + 0.5) * side).alias("y"), "values")


def cells_month_dow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items counted by day of week in grid cells over (quantity, price), one series per cell and month."""
    l = table(spark, sf_dir, "lineitem").select("l_quantity", "l_extendedprice", "l_shipdate")  # noqa: E741
    i, j = F.floor((F.col("l_quantity") - 1) / 5).cast("bigint"), F.floor(F.col("l_extendedprice") / 10500).cast("bigint")
    slots = l.select(((i * 1_000_000 + j) * 100 + month_slot(F.col("l_shipdate"))).alias("series_id"), F.weekday("l_shipdate").alias("slot")).groupBy("series_id", "slot").agg(F.count(F.lit(1)).cast("double").alias("v"))
    cell = F.floor(F.col("series_id") / 100)
    return fill(slots, 7).select("series_id", ((F.floor(cell / 1_000_000) + 0.5) * 5.0).alias("x"), ((cell % 1_000_000 + 0.5) * 10500.0).alias("y"), "values")


def _monthly(rows: DataFrame, dim: DataFrame, key: str, x: str, y: str, v: Column, ts: str, own: str) -> DataFrame:
    slots = rows.groupBy(F.col(own).alias("series_id"), month_slot(F.col(ts)).alias("slot")).agg(F.round(F.sum(v), 6).alias("v"))
    place = dim.select(F.col(key).alias("series_id"), F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y"))
    return fill(slots, MONTHS).join(place, "series_id").select("series_id", "x", "y", "values")


def parts_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Revenue of a part by month, placed at (size, retail price)."""
    revenue = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    return _monthly(table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part"), "p_partkey", "p_size", "p_retailprice", revenue, "l_shipdate", "l_partkey")


def customers_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order value of a customer by month, placed at (nation, balance)."""
    return _monthly(table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer"), "c_custkey", "c_nationkey", "c_acctbal", F.col("o_totalprice"), "o_orderdate", "o_custkey")


def suppliers_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity of a supplier by month, placed at (nation, balance)."""
    return _monthly(table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "supplier"), "s_suppkey", "s_nationkey", "s_acctbal", F.col("l_quantity"), "l_shipdate", "l_suppkey")


def vectors_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings: the first two elements are the place, the others the series."""
    e = F.col("embedding")
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("series_id"), e[0].cast("double").alias("x"), e[1].cast("double").alias("y"), F.transform(F.slice(e, 3, 62), lambda v: v.cast("double")).alias("values"))


def noise(a: Column, b: Column, c: Column) -> Column:
    """A repeatable number in [0, 1) from three integers; integer arithmetic only, so any engine can follow."""
    h0 = (a % 1_000_000) * F.lit(7919).cast("bigint") + b * F.lit(104729).cast("bigint") + c * F.lit(1299709).cast("bigint") + 12345
    h1 = (h0 * 48271) % MODULUS
    return ((h1 * 16807 + h0) % MODULUS) / F.lit(float(MODULUS))


def inflate(df: DataFrame, copies: int, loc_jitter: float = 0.02, val_jitter: float = 0.10) -> DataFrame:
    """Copies of a set with variations in place and pattern; copy 0 is the seed itself."""
    spark = df.sparkSession
    extent = df.agg((F.max("x") - F.min("x")).alias("ex"), (F.max("y") - F.min("y")).alias("ey"))
    every = df.join(F.broadcast(extent)).join(F.broadcast(spark.range(copies).withColumnRenamed("id", "copy")))
    sid, copy = F.col("series_id"), F.col("copy")

    def moved(value: Column, key: int, size: Column) -> Column:
        return F.when(copy == 0, value).otherwise(value + (noise(sid, copy, F.lit(key)) - 0.5) * 2 * loc_jitter * size)

    values = F.transform("values", lambda v, t: F.when(copy == 0, v).otherwise(F.round(v * (1 + (noise(sid, copy, t) - 0.5) * 2 * val_jitter), 6)))
    # ids of a copy start where those of the one before end, at a round number
    top = df.agg(F.max("series_id")).first()[0] or 0
    step = max(1_000_000, 10 ** len(str(top)))
    return every.select((copy * step + sid).alias("series_id"), F.round(moved(F.col("x"), 1000, F.col("ex")), 6).alias("x"), F.round(moved(F.col("y"), 1001, F.col("ey")), 6).alias("y"), values.alias("values"))


def inflated(spark: SparkSession, sf_dir: str, copies: int = 20) -> DataFrame:
    return inflate(users_week(spark, sf_dir), copies)


SETS = {
    "users_week": users_week,
    "cells_week": cells_week,
    "cells_month_dow": cells_month_dow,
    "parts_month": parts_month,
    "customers_month": customers_month,
    "suppliers_month": suppliers_month,
    "vectors": vectors_series,
    "inflated": inflated,
}


def checked(df: DataFrame, width: int | None = None) -> DataFrame:
    """The series of a set that can be indexed: place and values present, no null value. Unequal lengths raise."""
    good = placed(df).filter(whole_values())
    lengths = good.agg(F.min(F.size("values")), F.max(F.size("values"))).first()
    want = width or lengths[1]
    if lengths[0] is not None and (lengths[0] != want or lengths[1] != want):
        off = [r[0] for r in good.filter(F.size("values") != want).select("series_id").orderBy("series_id").limit(5).collect()]
        raise ValueError(f"series of unequal length (expected {want}), for example {off}")
    return good


def rejected(df: DataFrame) -> DataFrame:
    """Series that ``checked`` and trees leave out, with the reason."""
    odd = lambda c: F.col(c).isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    reason = F.when(F.col("series_id").isNull(), "no id").when(odd("x") | odd("y"), "no place").when(~F.coalesce(whole_values(), F.lit(False)), "null value")
    return df.select("series_id", reason.alias("reason")).filter("reason is not null")
