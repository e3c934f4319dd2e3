"""Session helpers: worker imports, shared scratch tables, partition counts."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

REPO = str(Path(__file__).resolve().parent.parent)


def workers_import(spark: SparkSession) -> None:
    """Let Python workers import this package when it is not installed on them."""
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if REPO not in paths:
        env["PYTHONPATH"] = os.pathsep.join([REPO, *paths])


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def estimated_bytes(df: DataFrame) -> int:
    """What the optimizer expects ``df`` to hold: for files their size, 0 where it has no idea.  No job runs."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return size if size < 1 << 57 else 0


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; where a session of one machine names none, a folder of our own.

    A cluster's session must name one: its executors would each write to a disk of their own.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="gridrules-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def map_frames(df: DataFrame, task: Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]], schema: StructType | str, rows: int = 256) -> DataFrame:
    """``mapInPandas`` in frames of at most ``rows`` rows, so that long texts don't pile up; integers stay exact beside nulls."""
    out = StructType.fromDDL(schema) if isinstance(schema, str) else schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = to_arrow_schema(out)
        frames = (b.slice(s, rows).to_pandas(integer_object_nulls=True) for b in batches for s in range(0, b.num_rows, rows))
        for frame in task(frames):
            yield pa.RecordBatch.from_pandas(frame, schema=kind, preserve_index=False)

    return df.mapInArrow(run, out)


def is_folder(spark: SparkSession, path: str) -> bool:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory()


def delete_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def written(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors.

    The files go when the Python process ends; ``released`` removes them earlier.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch_path = path
    atexit.register(_at_exit, spark, path)
    return back


def released(*tables: DataFrame) -> None:
    """Remove tables made by ``written`` that no pending DataFrame reads any more."""
    for table in tables:
        delete_path(table.sparkSession, table._scratch_path)


def _at_exit(spark: SparkSession, path: str) -> None:
    try:
        delete_path(spark, path)
    except Exception:  # noqa: BLE001 - the session may be gone; the folder is scratch space
        return
