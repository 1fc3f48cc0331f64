"""Tables written to the shared checkpoint folder, which cut lineage.

Every intermediate that a later job reads more than once is written as Parquet
below ``spark.checkpoint.dir``, so a lost executor never loses it. Where that
setting is absent a folder of the system is used on a local master, and nothing else.
"""

from __future__ import annotations

import builtins
import contextlib
import ctypes
import gc
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


#: Name among the worker's builtins of what one operator keeps from task to task.
KEPT = "_ebbgraph_encoders"


def release() -> None:
    """Hands memory that is no longer in use back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library is glibc
        ctypes.CDLL(None).malloc_trim(0)


def tidy(run):
    """``run`` in a worker that keeps nothing: it drops what an operator before has kept, and at its end hands its memory back.

    Workers live on after their task, beside the executor's heap, while later stages run.
    """

    def with_rest(parts):
        builtins.__dict__.pop(KEPT, None)
        try:
            yield from run(parts)
        finally:
            release()

    return with_rest


@contextlib.contextmanager
def setting(spark: SparkSession, name: str, value: str):
    """A session setting for the writes inside."""
    before = spark.conf.get(name, None)
    try:
        spark.conf.set(name, value)
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    root = tempfile.mkdtemp(prefix="ebbgraph-")
    spark.sparkContext.setCheckpointDir(root)
    return root


class Scratch:
    """A private folder of named Parquet tables inside the shared one."""

    def __init__(self, spark: SparkSession, name: str) -> None:
        self.spark = spark
        self.root = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    @contextlib.contextmanager
    def releasing(self):
        """Shuffle files of the writes inside are removed when each write ends."""
        with setting(self.spark, _CLEANUP, "true"):
            yield

    def save(self, df: DataFrame, name: str, *partition_by: str) -> DataFrame:
        """Writes ``df`` as table ``name`` and returns a scan of it."""
        with self.releasing():
            df.write.mode("overwrite").option("compression", "zstd").parquet(
                self.path(name), partitionBy=list(partition_by) or None
            )
        return self.spark.read.schema(df.schema).parquet(self.path(name)) if not partition_by else self.spark.read.parquet(self.path(name))

    def drop(self, *names: str) -> None:
        """Removes tables that nothing reads any more."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(self.path(name))
            path.getFileSystem(conf).delete(path, True)

    def drop_like(self, *starts: str) -> None:
        """Removes the tables whose names begin so."""
        root = self.spark._jvm.org.apache.hadoop.fs.Path(self.root)
        fs = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if fs.exists(root):
            names = [f.getPath().getName() for f in fs.listStatus(root)]
            self.drop(*[n for n in names if n.startswith(starts)])
