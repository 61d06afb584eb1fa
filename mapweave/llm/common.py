"""Plumbing shared by the training-data operators."""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.store import shared_dir, ship_package

#: Rows of one Arrow slice that a worker handles at a time; bounds the texts held as Python strings.
SLICE_ROWS = 512


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def give_back() -> None:
    """Returns what a task has freed to the system: worker processes outlive their tasks, several share an executor."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


class Materialised:
    """A frame written as Parquet in the shared folder: cuts lineage and survives lost executors."""

    def __init__(self, df: DataFrame, label: str):
        spark = df.sparkSession
        self.path = f"{shared_dir(spark)}/mapweave/{label}-{uuid.uuid4().hex}"
        df.write.parquet(self.path)
        self.spark = spark
        self.df = spark.read.schema(df.schema).parquet(self.path)

    def drop(self) -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def append_columns(
    df: DataFrame,
    keep: list[str],
    inputs: list[str],
    fields: list[tuple[str, str, pa.DataType]],
    factory: Callable[[], Callable[..., list]],
) -> DataFrame:
    """Rows of ``df`` with the columns ``keep`` and new ``fields``. ``factory`` runs once per task and returns a
    function from lists of input values (one list per name of ``inputs``) to a list of columns, one per field."""
    ship_package(df.sparkSession)
    # by place: names that differ in case only can't be told apart by the parser
    own = df.toDF(*[f"c{i}" for i in range(len(df.columns))])
    at = {c: f"c{df.columns.index(c)}" for c in [*keep, *inputs]}
    source = own.select(*[F.col(at[c]).alias(f"_k{i}") for i, c in enumerate(keep)], *[F.col(at[c]).alias(f"_i{i}") for i, c in enumerate(inputs)])
    kept = [(c, df.schema[c].dataType.simpleString()) for c in keep]
    schema = ", ".join(f"`{n}` {t}" for n, t in [*kept, *[(n, t) for n, t, _ in fields]])
    names = [*keep, *[n for n, _, _ in fields]]
    types = [t for _, _, t in fields]
    n_keep = len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterable[pa.RecordBatch]:
        work = factory()
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                made = work(*[part.column(n_keep + i).to_pylist() for i in range(part.num_columns - n_keep)])
                arrays = [x if isinstance(x, pa.Array) else pa.array(x, type=t) for x, t in zip(made, types, strict=True)]
                yield pa.RecordBatch.from_arrays([*[part.column(i) for i in range(n_keep)], *arrays], names=names)
        give_back()

    return source.mapInArrow(run, schema)


def filter_rows(df: DataFrame, inputs: list[str], factory: Callable[[], Callable[..., list]]) -> DataFrame:
    """The rows of ``df`` for which the function made by ``factory`` gives true; all columns stay as they are."""
    ship_package(df.sparkSession)
    places = [df.columns.index(c) for c in inputs]
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterable[pa.RecordBatch]:
        work = factory()
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                mask = work(*[part.column(p).to_pylist() for p in places])
                kept = part.filter(pa.array(mask, type=pa.bool_()))
                if kept.num_rows:
                    yield pa.RecordBatch.from_arrays(kept.columns, names=names)
        give_back()

    return df.mapInArrow(run, df.schema)


#: A key with more than one in so many of all rows is met by broadcast; there can't be more than this many such keys.
HOT_SHARE = 1_000


def join_split(left: DataFrame, right: DataFrame, keys: list[str], rows: str, total: int, how: str = "inner") -> DataFrame:
    """``left`` joined with ``right``, which holds every key once with the number of its rows in ``left`` (column
    ``rows``, dropped) of ``total``. Hot keys are broadcast, at most ``HOT_SHARE`` narrow rows whatever the size of the
    data; the others meet by a shuffle in which no key has many rows. ``how``: inner or left_semi."""
    hot = right.filter(F.col(rows) * HOT_SHARE > total).drop(rows)
    rest = right.filter(F.col(rows) * HOT_SHARE <= total).drop(rows)
    # one table is broadcast and serves both sides of the union
    marked = left.join(F.broadcast((hot if how == "inner" else hot.select(*keys)).withColumn("_hot", F.lit(True))), keys, "left")
    met = marked.filter("_hot").drop("_hot")
    others = marked.filter("_hot is null").select(*left.columns).join(rest, keys, how)
    return met.unionByName(others)


class Generations:
    """A table of learnt values in two generations: when the current one is full it becomes the old one, and old values
    that are asked for again move over. Bounds memory; forgetting costs time and changes no result."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.current: dict = {}
        self.old: dict = {}

    def turn(self) -> None:
        """To be called between texts: values asked for after it stay until the next call."""
        if len(self.current) > self.capacity:
            self.old, self.current = self.current, {}

    def missing(self, keys) -> list:
        """Distinct keys that are still to be learnt; known ones are in ``current`` afterwards."""
        old, current = self.old, self.current
        fresh = set(keys).difference(current)
        if not old:
            return list(fresh)
        out = []
        for key in fresh:
            value = old.get(key)
            if value is None:
                out.append(key)
            else:
                current[key] = value
        return out


def smallest_by_hash(df: DataFrame, id_col: str, limit: int, seed: int = 17) -> DataFrame:
    """A bounded, repeatable sample: the ``limit`` rows with the smallest hash of the id."""
    return df.orderBy(F.xxhash64(F.lit(seed), F.col(id_col)), F.col(id_col)).limit(limit)
