"""Durable intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from contextlib import AbstractContextManager, contextmanager
from typing import TypeVar

from pyspark.sql import DataFrame, SparkSession

#: Jobs that are run at once.
AT_ONCE = 4
T = TypeVar("T")
_OWN: dict[str, str] = {}
_ONCE: dict[tuple, DataFrame] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` if it is set.

    Only a single-machine session without the setting gets a temporary folder of its own (removed at exit); a cluster
    without it uses its warehouse, which is shared as well.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_intermediate"
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="treecorr-")
        atexit.register(shutil.rmtree, _OWN[app], ignore_errors=True)
    return "file://" + _OWN[app]


def materialize(df: DataFrame) -> DataFrame:
    """Writes ``df`` once as Parquet in the shared folder and reads it back, so lost executors cost no recomputation.

    The files go when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    until_exit(spark, path)
    return spark.read.schema(df.schema).parquet(path)


def until_exit(spark: SparkSession, path: str) -> None:
    """Has a folder removed when the driver's JVM ends."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)


def bucketed(df: DataFrame, column: str, buckets: int) -> DataFrame:
    """Like ``materialize``, as a table bucketed by a column.  ``df`` must already be dealt out by it into that many parts,
    so that each bucket is one file."""
    spark, name = df.sparkSession, f"treecorr_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark)}/{name}"
    df.write.option("compression", "zstd").option("path", path).bucketBy(buckets, column).sortBy(column).saveAsTable(name)
    until_exit(spark, path)
    return spark.table(name)


_HELD: dict[tuple, list] = {}
_LOCK = threading.Lock()


@contextmanager
def _held(spark: SparkSession, key: str, value: str) -> Iterator[None]:
    """A setting that holds until the last of those who want it at once has left."""
    own = (spark.sparkContext.applicationId, id(spark), key)
    with _LOCK:
        if own not in _HELD:
            _HELD[own] = [0, spark.conf.get(key, "true")]
            spark.conf.set(key, value)
        _HELD[own][0] += 1
    try:
        yield
    finally:
        with _LOCK:
            _HELD[own][0] -= 1
            if not _HELD[own][0]:
                spark.conf.set(key, _HELD.pop(own)[1])


def co_partitioned(spark: SparkSession) -> AbstractContextManager[None]:
    """Within, joins on more columns than both sides are dealt out by keep that dealing.  For actions inside the block only."""
    return _held(spark, "spark.sql.requireAllClusterKeysForCoPartition", "false")


def whole_buckets(spark: SparkSession) -> AbstractContextManager[None]:
    """Within, a bucketed table is read one bucket a task, whatever is done with it.  For actions inside the block only."""
    return _held(spark, "spark.sql.sources.bucketing.autoBucketedScan.enabled", "false")


def at_once(*jobs: Callable[[], T]) -> list[T]:
    """What the jobs return, in their order.  They run at once, as one by one small ones leave most cores idle."""
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return list(pool.map(lambda job: job(), jobs))


def once(spark: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
    """A table that is stored when it is first asked for, and then served to all that ask under the key in this application."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _ONCE:
        _ONCE[key] = materialize(make())
    return _ONCE[key]


def spread(df: DataFrame) -> DataFrame:
    """Deals the rows out evenly when the input comes in fewer pieces than there are cores, as one small file does."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df
