"""Shared scratch tables: lineage is cut by writing Parquet where every executor can read it."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
ARROW_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; only where that is unset (tests) one of our own."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="ringjoin-"))
    return sc.getCheckpointDir().rstrip("/")


@contextmanager
def holding(spark: SparkSession, **settings: str) -> Iterator[None]:
    """Settings of the session, for the jobs run inside."""
    before = {k: spark.conf.get(k, None) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


class Scratch:
    """Named tables of one operator run; ``drop`` frees those that nothing reads any more. ``rows``: most that go to a Python worker at once."""

    def __init__(self, spark: SparkSession, label: str, rows: int | None = None):
        self.spark, self.rows = spark, rows
        self.base = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Writes a table; the shuffle files of the job go when it is written, as nothing reads them again."""
        with holding(self.spark, **{FREE: "true"}), self.few_rows():
            df.write.mode("overwrite").parquet(f"{self.base}/{name}")
        return self.spark.read.schema(df.schema).parquet(f"{self.base}/{name}")

    @contextmanager
    def few_rows(self) -> Iterator[None]:
        """Jobs run inside hand rows to Python ``rows`` at a time (fewer if the session says so): executor and worker both hold what goes at once."""
        most = int(self.spark.conf.get(ARROW_ROWS))
        with holding(self.spark, **({ARROW_ROWS: str(self.rows)} if self.rows and not 0 < most <= self.rows else {})):
            yield

    def drop(self, *names: str) -> None:
        jvm = self.spark.sparkContext._jvm
        conf = self.spark.sparkContext._jsc.hadoopConfiguration()
        for name in names:  # a * stands for anything
            path = jvm.org.apache.hadoop.fs.Path(f"{self.base}/{name}")
            fs = path.getFileSystem(conf)
            for found in fs.globStatus(path) or []:
                fs.delete(found.getPath(), True)
