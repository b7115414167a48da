"""Generations of tables in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; one of its own only in local mode without it."""
    sc = spark.sparkContext
    held = sc._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    given = sc.getConf().get("spark.checkpoint.dir")
    if given is None:
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        given = tempfile.mkdtemp(prefix="mfblocks-")
    sc.setCheckpointDir(given)
    return sc._jsc.sc().getCheckpointDir().get()


def _folder(spark: SparkSession, path: str):
    """The Hadoop file system and path of a folder."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), where


def generation(df: DataFrame, name: str) -> DataFrame:
    """Written once, read back: short lineage, nothing lost with an executor."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    fs, where = _folder(spark, path)
    fs.deleteOnExit(where)
    return spark.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete the files of a generation that nothing reads any more."""
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        fs, where = _folder(df.sparkSession, folder)
        fs.delete(where, True)


@dataclass(frozen=True)
class Bucketed:
    """A generation that keeps its partitioning: a bucketed table in the shared folder, so that joins and groups on its
    key move nothing of it."""

    frame: DataFrame
    table: str
    path: str

    def drop(self) -> None:
        spark = self.frame.sparkSession
        spark.sql(f"drop table if exists {self.table}")
        fs, where = _folder(spark, self.path)
        fs.delete(where, True)

    def file_bytes(self) -> int:
        fs, where = _folder(self.frame.sparkSession, self.path)
        return fs.getContentSummary(where).getLength()


def bucketed(df: DataFrame, name: str, buckets: int, key: str, dealt: bool = False) -> Bucketed:
    """``dealt``: df's partitions are already those of its key's hash, so each task writes one bucket as it is."""
    spark = df.sparkSession
    ident = uuid.uuid4().hex
    table, path = f"mfblocks_{name}_{ident}", f"{shared_dir(spark)}/{name}-{ident}"
    rows = df if dealt else df.repartition(buckets, key)
    rows.write.format("parquet").option("compression", "zstd").option("path", path).bucketBy(buckets, key).saveAsTable(table)
    fs, where = _folder(spark, path)
    fs.deleteOnExit(where)
    return Bucketed(spark.table(table), table, path)
