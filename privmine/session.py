"""What a session needs before operators run on it."""

from __future__ import annotations

import atexit
import gc
import os
import re
import shutil
import tempfile
import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Rows of an Arrow batch, so that batches of long texts take little memory beside the heap.
BATCH_ROWS = "2000"
BATCH_SETTING = "spark.sql.execution.arrow.maxRecordsPerBatch"

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def prepare(spark: SparkSession) -> SparkSession:
    """Let Python workers import this package, and set a checkpoint folder where the cluster names none.

    Workers on other machines get the package through the usual means (``--py-files`` or an installed
    wheel); an extra entry in their path is harmless there.
    """
    context = spark.sparkContext
    paths = [x for x in context.environment.get("PYTHONPATH", "").split(os.pathsep) if x]
    if ROOT not in paths:
        context.environment["PYTHONPATH"] = os.pathsep.join([ROOT, *paths])
    if spark.conf.get(BATCH_SETTING) == "10000":  # Spark's default: nobody chose it
        spark.conf.set(BATCH_SETTING, BATCH_ROWS)
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or local_folder(context.master))
    return spark


def local_folder(master: str) -> str:
    """A folder of this machine, for sessions of one machine only; it goes when the process ends."""
    if not re.fullmatch(r"local(\[.*\])?", master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    path = tempfile.mkdtemp(prefix="checkpoint-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def cut_lineage(df: DataFrame) -> DataFrame:
    """Write to the shared checkpoint folder and read from there on: survives lost executors."""
    prepare(df.sparkSession)
    return df.checkpoint(eager=True)


def free_shuffles(spark: SparkSession) -> None:
    """Lets Spark delete shuffle files that no live frame needs, which it does as the driver's garbage is collected.

    What the last query leaves behind holds its files for a moment, so that one collection alone does nothing.
    """
    for wait in (1, 0):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(wait)


@contextmanager
def written(df: DataFrame) -> Iterator[DataFrame]:
    """``df`` as a table in the checkpoint folder, which goes when the block ends: smaller than a checkpoint."""
    spark = prepare(df.sparkSession)
    path = f"{spark.sparkContext.getCheckpointDir()}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    try:
        yield spark.read.schema(df.schema).parquet(path)
    finally:
        remove(spark, path)


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder, in whatever file system it is."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]) -> Iterator[None]:
    """Session settings that hold within the block."""
    before = {k: spark.conf.get(k, None) for k in values}
    for k, v in values.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    prepare(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
