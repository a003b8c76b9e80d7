"""Reading tables, shared folders and written intermediate tables for the operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where none is set and one process is all there is."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found:
        return found
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    own = tempfile.mkdtemp(prefix="anonclust-")
    spark.sparkContext.setCheckpointDir(own)
    return own


class Written:
    """A DataFrame cut from its lineage by writing it as Parquet into the shared folder."""

    def __init__(self, df: DataFrame, what: str, partition_by: list[str] | None = None):
        self.spark = df.sparkSession
        self.path = f"{shared_dir(self.spark).rstrip('/')}/tables/{what}-{uuid.uuid4().hex}"
        writer = df.write.option("compression", "zstd")
        if partition_by:
            writer = writer.partitionBy(*partition_by)
        writer.parquet(self.path)
        self.schema = df.schema

    def read(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.path)

    def drop(self) -> None:
        """Deletes the files; only when no later plan reads them."""
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def write(df: DataFrame, what: str, partition_by: list[str] | None = None) -> Written:
    return Written(df, what, partition_by)


class Scratch:
    """Written tables of one run, deleted as soon as no later step reads them."""

    def __init__(self):
        self.held: list[Written] = []

    def write(self, df: DataFrame, what: str) -> DataFrame:
        return self.keep(write(df, what))

    def keep(self, table: Written) -> DataFrame:
        self.held.append(table)
        return table.read()

    def clear(self) -> None:
        for t in self.held:
            t.drop()
        self.held = []


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
