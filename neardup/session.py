"""Session helpers: shared storage, lineage cuts and size-checked broadcasts."""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession, functions as F

#: Rows and bytes up to which a side may be broadcast; beyond them the plan shuffles.
BROADCAST_ROWS = 200_000
BROADCAST_BYTES = 64 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; only Spark's own readers touch the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see.

    The cluster names it in ``spark.checkpoint.dir``. Where that is unset on one machine
    (tests) a temporary folder is made once per session and removed at its end.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.master.split("[")[0] != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not spark.conf.get("neardup.local.shared", None):
        path = tempfile.mkdtemp(prefix="neardup-")
        atexit.register(shutil.rmtree, path, ignore_errors=True)
        spark.conf.set("neardup.local.shared", "file://" + path)
    return spark.conf.get("neardup.local.shared")


def fresh_path(spark: SparkSession, kind: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"


def persist_table(df: DataFrame, kind: str, **options: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = fresh_path(spark, kind)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def discard(*tables: DataFrame) -> None:
    """Deletes tables of :func:`persist_table` that nothing reads any more."""
    for df in tables:
        for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def release(spark: SparkSession) -> None:
    """Lets Spark's cleaner delete the shuffle files of plans that have been written and are not referred to any more.

    Otherwise they stay on the executors' disks until the driver happens to collect its garbage.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def checked_broadcast(df: DataFrame, limit: int = BROADCAST_ROWS, most: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` with a broadcast hint if it has at most ``limit`` rows and ``most`` estimated bytes, else unchanged.

    ``df`` should be cheap to count (a written table); its files' size gives the estimate.
    """
    if int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) > most:
        return df
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def at_once(*jobs: Callable, most: int = 2) -> list:
    """Results of ``jobs`` without arguments; ``most`` at a time, as each takes memory of the driver."""
    with ThreadPoolExecutor(most) as pool:
        return [x.result() for x in [pool.submit(f) for f in jobs]]
