"""Tables in the folder that a cluster shares, as cuts of lineage."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder of `spark.checkpoint.dir`; only a local session without that setting gets a temporary one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    known = getattr(spark.sparkContext, "_edgemine_scratch", None)
    if known is None:
        known = tempfile.mkdtemp(prefix="edgemine-")
        atexit.register(shutil.rmtree, known, ignore_errors=True)
        spark.sparkContext._edgemine_scratch = known
    return known


#: Folders of this process.
ROOTS: list[str] = []


#: With it Spark deletes the shuffle files of a query when the query ends, not when the driver's garbage is collected.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def freed(spark: SparkSession) -> Iterator[None]:
    """A write within it leaves no shuffle files: what it wrote is read from its own files."""
    was = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANUP) if was is None else spark.conf.set(CLEANUP, was)


class Scratch:
    """Tables written to the shared folder: a cut of lineage that outlives any executor.

    drop() deletes a table that is no longer read; what a lazy result still reads stays until clean() or, in a local
    session's own folder, the end of the process.
    """

    def __init__(self, spark: SparkSession) -> None:
        self.spark = spark
        self.name = f"edgemine-{uuid.uuid4().hex}"
        self.root = f"{shared_dir(spark)}/{self.name}"
        self.made = 0
        ROOTS.append(self.root)

    def _next(self) -> str:
        self.made += 1
        return f"{self.root}/{self.made}"

    def _read(self, df: DataFrame, path: str) -> DataFrame:
        saved = self.spark.read.schema(df.schema).parquet(path)
        saved.scratch_path = path
        return saved

    def save(self, df: DataFrame) -> DataFrame:
        path = self._next()
        with freed(self.spark):
            df.write.parquet(path)
        return self._read(df, path)

    def save_observed(self, df: DataFrame, **values: Column) -> tuple[DataFrame, dict]:
        """A written table and aggregates over it, told by the job that writes it."""
        seen = Observation()
        saved = self.save(df.observe(seen, *[v.alias(k) for k, v in values.items()]))
        return saved, seen.get

    def save_counted(self, df: DataFrame) -> tuple[DataFrame, int]:
        saved, told = self.save_observed(df, n=F.count(F.lit(1)))
        return saved, told["n"]

    def append(self, df: DataFrame, name: str) -> DataFrame:
        """The rows of all calls with this name, one scan."""
        path = f"{self.root}/{name}"
        with freed(self.spark):
            df.write.mode("append").parquet(path)
        return self._read(df, path)

    def save_bucketed(self, df: DataFrame, key: str, lies: bool = False) -> DataFrame:
        return self.save_bucketed_counted(df, key, lies)[0]

    def save_bucketed_counted(self, df: DataFrame, key: str, lies: bool = False) -> tuple[DataFrame, int]:
        """A written table bucketed by a column into as many buckets as a shuffle has partitions, and its number of rows.

        Joins and aggregates of such tables by that column need no shuffle. Rows that lie by it already, as those of a join
        of such tables, are not moved.
        """
        path = self._next()
        table = f"{self.name}_{self.made}".replace("-", "_")
        buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        seen = Observation()
        lying = df if lies else df.repartition(buckets, key)
        with freed(self.spark):
            lying.observe(seen, F.count(F.lit(1)).alias("n")).write.bucketBy(buckets, key).option("path", path).saveAsTable(table)
        saved = self.spark.table(table)
        saved.scratch_path = path
        saved.scratch_table = table
        return saved, seen.get["n"]

    def drop(self, df: DataFrame) -> None:
        """Deletes a table of save() that no later plan reads."""
        if getattr(df, "scratch_table", None):
            self.spark.sql(f"drop table if exists {df.scratch_table}")
        delete(self.spark, df.scratch_path)


def delete(spark: SparkSession, path: str) -> None:
    found = spark._jvm.org.apache.hadoop.fs.Path(path)
    found.getFileSystem(spark._jsc.hadoopConfiguration()).delete(found, True)


def clean(spark: SparkSession) -> None:
    """Deletes all tables of this process; results that were not written elsewhere are gone with them."""
    while ROOTS:
        delete(spark, ROOTS.pop())
