"""Tables written in the folder that driver and executors share, and code shipped to the workers."""

from __future__ import annotations

import io
import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession


def ship_package(spark: SparkSession) -> None:
    """Sends this package to the workers once per application."""
    context = spark.sparkContext
    if getattr(context, "_mapweave_shipped", False):
        return
    root = os.path.dirname(os.path.abspath(__file__))
    buffer = io.BytesIO()
    with zipfile.ZipFile(buffer, "w", zipfile.ZIP_DEFLATED) as archive:
        for folder, _, names in os.walk(root):
            for name in sorted(n for n in names if n.endswith(".py")):
                path = os.path.join(folder, name)
                archive.write(path, os.path.join(os.path.basename(root), os.path.relpath(path, root)))
    path = os.path.join(tempfile.mkdtemp(prefix="mapweave-zip-"), f"mapweave_{uuid.uuid4().hex[:12]}.zip")
    with open(path, "wb") as out:
        out.write(buffer.getvalue())
    context.addPyFile(path)
    context._mapweave_shipped = True


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or a folder of our own where it is unset and all work is on this machine."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        context = spark.sparkContext
        if context.master != "local" and not context.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        if not getattr(context, "_mapweave_dir", None):
            context._mapweave_dir = tempfile.mkdtemp(prefix="mapweave-shared-")
        where = f"file://{context._mapweave_dir}"
    return where.rstrip("/")


def materialise(df: DataFrame, label: str, partition_by: list[str] | None = None) -> DataFrame:
    """Writes a frame and reads it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/mapweave/{label}-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(*partition_by) if partition_by else df.write
    writer.parquet(path)
    read = spark.read.parquet(path) if partition_by else spark.read.schema(df.schema).parquet(path)
    return read.select(*df.columns)
