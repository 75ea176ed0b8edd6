"""Cut lineage with tables in the folder that every executor shares."""

from __future__ import annotations

import tempfile
import uuid
from collections import defaultdict
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FREE_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``.

    Where it is unset a temporary one is made in local mode, as in tests;
    elsewhere executors would not see it, so that is an error.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        folder = spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.partition("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="netseg-"))
        folder = spark.sparkContext.getCheckpointDir()
    return folder.rstrip("/")


@contextmanager
def _set(spark: SparkSession, name: str, value: str) -> Iterator[None]:
    before = spark.conf.get(name, None)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


def small_batches(spark: SparkSession, rows: int = 500):
    """Arrow batches of few rows, for jobs whose rows are large."""
    return _set(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def _stored(df: DataFrame, path: str) -> DataFrame:
    spark = df.sparkSession
    with _set(spark, FREE_SHUFFLES, "true"):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def written(df: DataFrame, what: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back.

    Unlike ``checkpoint()`` this runs the plan once, keeps columns and
    statistics, and survives the loss of any executor.
    """
    return _stored(df, f"{shared_folder(df.sparkSession)}/{what}-{uuid.uuid4().hex}")


BROADCAST_IDS = 1_000_000
ROWS_A_FILE = 50_000


def only_ids(rows: DataFrame, column: str, ids: DataFrame) -> DataFrame:
    """The ``rows`` whose ``column`` is in ``ids`` (of the same name).  Up to a million numbers are broadcast, so the rows stay where they are; more are joined by shuffle."""
    few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return rows.join(F.broadcast(ids) if few else ids, column, "left_semi")


class Scratch:
    """The intermediate tables of one call, in one folder of their own.

    ``drop`` deletes those that no later step reads; what a lazy result still
    reads stays until ``spark.checkpoint.dir`` is cleared.
    """

    def __init__(self, spark: SparkSession, what: str):
        self.spark = spark
        self.folder = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
        self.paths: dict[str, list[str]] = defaultdict(list)

    def write(self, df: DataFrame, name: str, at_most: int | None = None) -> DataFrame:
        """Write and read back.  A known bound of the rows makes few files of a small table, and so few tasks of what reads it."""
        if at_most is not None:
            df = df.coalesce(max(1, -(-at_most // ROWS_A_FILE)))
        path = f"{self.folder}/{name}-{len(self.paths[name])}"
        self.paths[name].append(path)
        return _stored(df, path)

    def drop(self, *names: str) -> None:
        """Delete all tables written so far under these names."""
        jvm = self.spark.sparkContext._jvm
        for name in names:
            for path in self.paths.pop(name, []):
                at = jvm.org.apache.hadoop.fs.Path(path)
                at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
