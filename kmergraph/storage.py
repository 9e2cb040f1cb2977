"""Shared-folder materialisation.

Iterative operators cut their lineage by writing Parquet into the folder that the cluster names in
``spark.checkpoint.dir``; every executor can read it back after another executor is lost. Only when the
setting is absent under a local master (unit tests on one machine) a temporary folder is used and recorded in the session.
"""

from __future__ import annotations

import atexit
import contextlib
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_SETTING = "spark.checkpoint.dir"
_roots: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session, with a sub-folder of the engine's own."""
    root = spark.conf.get(_SETTING, None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError(f"{_SETTING} must name a folder that all executors share")
        root = f"file://{tempfile.mkdtemp(prefix='kmergraph-')}"
        spark.conf.set(_SETTING, root)
    return f"{root.rstrip('/')}/kmergraph"


def materialize(df: DataFrame) -> DataFrame:
    """Write ``df`` once into the shared folder and return the table read back (plan cut, schema kept)."""
    path = new_path(df.sparkSession)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def new_path(spark: SparkSession) -> str:
    """A fresh path in the shared folder, removed when the driver ends."""
    path = f"{shared_dir(spark)}/{uuid.uuid4().hex}"
    if not _roots:
        atexit.register(_sweep)
    _roots[path] = spark
    return path


def sweep_shuffles(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more, before a heavy next step."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def release(df: DataFrame) -> None:
    """Delete the files behind a materialised table that no later plan reads."""
    with contextlib.suppress(Exception):
        for file in df.inputFiles()[:1]:
            for path in list(_roots):
                if file.startswith(path.replace("file://", "file:")) or path.split("://")[-1] in file:
                    delete(df.sparkSession, path)


@contextlib.contextmanager
def scratch(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Tables materialised inside are deleted at the end, but for those given to ``keep``, and so are their plans' shuffle files."""
    before, kept = set(_roots), []

    def keep(df: DataFrame) -> DataFrame:
        kept.extend(df.inputFiles())
        return df

    yield keep
    for path in set(_roots) - before:
        name = path.rsplit("/", 1)[-1]
        if not any(name in file for file in kept):
            delete(spark, path)
    sweep_shuffles(spark)


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    _roots.pop(path, None)


def _sweep() -> None:
    for path, spark in list(_roots.items()):
        with contextlib.suppress(Exception):
            delete(spark, path)


def save(df: DataFrame, path: str, buckets_by: str | None = None) -> None:
    """Write a stage's table so that another job can go on from it; one folder per hash bucket if asked."""
    if buckets_by:
        df = df.withColumn("bucket", F.pmod(F.xxhash64(buckets_by), F.lit(64)).cast("int"))
        df.repartition("bucket").write.partitionBy("bucket").parquet(path)
    else:
        df.write.parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    """A table written by :func:`save`."""
    df = spark.read.parquet(path)
    return df.drop("bucket") if "bucket" in df.columns else df
