"""Ratings files, saved models, and a saved model as a data source."""

from __future__ import annotations

import dataclasses
import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TRIPLE = "user long, item long, rating double"


def read_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """Triples from comma-separated files, by an explicit schema; malformed numbers are null."""
    return spark.read.schema(TRIPLE).option("header", header).csv(path)


def read_delimited(spark: SparkSession, path: str, delimiter: str = "::") -> DataFrame:
    """Triples from lines such as 1::2::3.5; what follows them is ignored."""
    p = F.split("value", "\\Q" + delimiter + "\\E")
    pick = lambda i, kind: F.try_element_at(p, F.lit(i)).try_cast(kind)
    return spark.read.text(path).select(pick(1, "long").alias("user"), pick(2, "long").alias("item"), pick(3, "double").alias("rating"))


def write_by_block(frame: DataFrame, path: str, key: str = "block") -> None:
    """Parquet folders per block, each written by one task."""
    frame.repartition(key).write.mode("overwrite").partitionBy(key).parquet(path)


def save_model(model, path: str) -> None:
    spark = model.user_factors.sparkSession
    model.user_factors.write.mode("overwrite").parquet(f"{path}/users")
    model.item_factors.write.mode("overwrite").parquet(f"{path}/items")
    text = json.dumps({"config": dataclasses.asdict(model.config) if model.config else None, "trace": model.trace})
    spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/config")


def load_model(spark: SparkSession, path: str):
    from ..operators.als import BlockALS, FactorModel

    meta = json.loads(spark.read.text(f"{path}/config").first()[0])
    config = BlockALS(**meta["config"]) if meta["config"] else None
    return FactorModel(spark.read.parquet(f"{path}/users"), spark.read.parquet(f"{path}/items"), config, meta["trace"])


class _Files(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        import pyarrow.dataset as ds

        return [InputPartition((side, f)) for side in ("users", "items") for f in ds.dataset(f"{self.path}/{side}").files]

    def read(self, partition: InputPartition):
        import pyarrow.parquet as pq

        side, path = partition.value
        for row in pq.read_table(path).to_pylist():
            yield side[:-1], row["id"], [float(x) for x in row["f"]]


class FactorSource(DataSource):
    """spark.read.format("mf_factors").load(path): (side, id, f) of a model saved on a shared file system."""

    @classmethod
    def name(cls) -> str:
        return "mf_factors"

    def schema(self) -> str:
        return "side string, id long, f array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _Files(self.options["path"])
