"""Lineage cuts that survive lost executors: tables in the shared folder."""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or where that
    is unset (tests on one machine) a temporary folder."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        context.setCheckpointDir(tempfile.mkdtemp(prefix="tandem-"))
    return context._jsc.sc().getCheckpointDir().get()


#: Rows and bytes of an Arrow batch while a table is written: rows with whole texts
#: are large, and a batch is held by the JVM and by the Python worker.
BATCH_ROWS = 2000
BATCH_BYTES = 4 << 20
_LIMITS = {"spark.sql.execution.arrow.maxRecordsPerBatch": BATCH_ROWS, "spark.sql.execution.arrow.maxBytesPerBatch": BATCH_BYTES}


@contextlib.contextmanager
def small_batches(spark: SparkSession):
    """Lowers the session's rows and bytes per Arrow batch for the jobs run inside."""
    before = {name: spark.conf.get(name) for name in _LIMITS}
    for name, most in _LIMITS.items():
        if not 0 < _number(before[name]) <= most:
            spark.conf.set(name, str(most))
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.set(name, value)


def _number(value: str) -> int:
    """A count, or bytes as Spark writes them (64MB, 2147483647b)."""
    digits = value.rstrip("bBkKmMgG")
    unit = value[len(digits) :].lower().rstrip("b")
    return int(digits) << {"": 0, "k": 10, "m": 20, "g": 30}[unit]


class Scratch:
    """Writes intermediate tables under one fresh subfolder of the shared
    folder. `drop` removes a table that nothing reads any more."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        self.count = 0
        self.paths: dict[int, str] = {}

    def keep(self, df: DataFrame) -> DataFrame:
        self.count += 1
        path = f"{self.root}/{self.count}"
        with small_batches(self.spark):
            df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = path
        return out

    def drop(self, df: DataFrame) -> None:
        path = self.paths.pop(id(df), None)
        if path is not None:
            target = self.spark._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(target, True)
