"""Lineage cuts that survive the loss of executors.

Iterative plans are cut by writing a Parquet table into the folder that all executors share
(``spark.checkpoint.dir``) and reading it again. A written table costs one run of the plan,
where ``DataFrame.checkpoint`` runs its last stage twice, and it stays readable when the
executor that wrote a part is gone. Only Spark's own readers, writers and file system touch
these paths, so any store that Spark can open will do.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

CHECKPOINT_CONF = "spark.checkpoint.dir"
#: A setting of a session at run time: shuffle files of an execution go at its end, not when the driver collects garbage.
CLEANUP_CONF = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The shared folder the session names; a temporary one only on a single machine."""
    named = spark.conf.get(CHECKPOINT_CONF, None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.getCheckpointDir():
        return spark.sparkContext.getCheckpointDir().rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError(f"{CHECKPOINT_CONF} must name a folder that all executors share")
    own = "file://" + tempfile.mkdtemp(prefix="ballgraph-")
    spark.sparkContext.setCheckpointDir(own)
    return own


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@contextmanager
def shuffle_files_dropped(spark: SparkSession):
    """Executions begun inside drop their shuffle files when they end, where Spark can; later plans read what they wrote."""
    before = spark.conf.get(CLEANUP_CONF, None)
    if before is None:  # a Spark without the setting
        yield
        return
    spark.conf.set(CLEANUP_CONF, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP_CONF, before)


class Scratch:
    """A folder of written intermediate tables, with each table's row counts observed on write.

    The folder is a new one that goes with the session, or ``at``, which stays for a later session to go on from.
    """

    def __init__(self, spark: SparkSession, name: str, at: str | None = None):
        self.spark = spark
        self.root = at.rstrip("/") if at else f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        self.observed: dict[str, int] = {}
        if not at:
            atexit.register(self._close)

    def finished(self) -> list[str]:
        """Names of the tables whose writing has ended."""
        jvm = self.spark.sparkContext._jvm
        found = jvm.org.apache.hadoop.fs.Path(f"{self.root}/*/_SUCCESS")
        marks = found.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).globStatus(found)
        return [m.getPath().getParent().getName() for m in marks or []]

    def write(self, df: DataFrame, name: str, partitions: int | None = None, **measures) -> DataFrame:
        """Write ``df`` and read it back; ``measures`` are aggregate columns seen while writing."""
        path = f"{self.root}/{name}"
        seen = Observation()
        counts = measures or {"rows": F.count(F.lit(1))}
        out = df.observe(seen, *[c.alias(k) for k, c in counts.items()])
        if partitions:
            out = out.coalesce(partitions)
        with shuffle_files_dropped(self.spark):
            out.write.mode("overwrite").parquet(path)
        self.observed = {k: (v or 0) for k, v in seen.get.items()}
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        """Delete a table that nothing reads any more."""
        remove(self.spark, f"{self.root}/{name}")

    def _close(self) -> None:
        if self.spark.sparkContext._jsc is not None:
            remove(self.spark, self.root)


def materialize(df: DataFrame, name: str = "table") -> DataFrame:
    """Write ``df`` into the shared folder and read it back."""
    return Scratch(df.sparkSession, name).write(df, "t")
