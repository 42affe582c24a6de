"""Readers and writers of readings, facts, rules and models."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

READING = "building_id int, meter_id long, ts timestamp_ntz, value double"


def read_csv(spark: SparkSession, path: str, schema: str = READING) -> DataFrame:
    """Rows that do not fit the schema come with their text in _corrupt_record."""
    return spark.read.schema(f"{schema}, _corrupt_record string").option("header", True).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").csv(path)


def read_json(spark: SparkSession, path: str, schema: str = READING) -> DataFrame:
    return spark.read.schema(f"{schema}, _corrupt_record string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").json(path)


def read_parquet(spark: SparkSession, path: str, schema: StructType | str | None = None) -> DataFrame:
    return (spark.read.schema(schema) if schema else spark.read).parquet(path)


def write_warehouse(df: DataFrame, path: str, ts: str = "ts", buckets: int = 16) -> None:
    """Facts by month and building bucket; months that are written again replace themselves, others stay."""
    x = df.withColumns({"month": F.date_format(ts, "yyyy-MM"), "building_bucket": F.pmod("building_id", F.lit(buckets))})
    x.repartition("month", "building_bucket").sortWithinPartitions("building_id", ts).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("month", "building_bucket").parquet(path)


def write_rules(rules: DataFrame, path: str, version: str) -> None:
    rules.write.mode("overwrite").parquet(f"{path}/version={version}")


def write_model(spark: SparkSession, path: str, bounds: dict, centroids: list, bins: dict) -> None:
    """A small model as one JSON row, readable wherever Spark reads."""
    body = json.dumps({"bounds": bounds, "centroids": centroids, "bins": {k: v.__dict__ for k, v in bins.items()}})
    spark.createDataFrame([(body,)], "model string").coalesce(1).write.mode("overwrite").text(path)


def read_model(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(path, wholetext=True).first()[0])


class SimulatedMeters(DataSource):
    """Readings of made-up meters, a partition for each share of them: format("simulated_meters") with the options meters, days, step_minutes and partitions."""

    @classmethod
    def name(cls) -> str:
        return "simulated_meters"

    def schema(self) -> str:
        return "building_id int, meter_id bigint, ts timestamp, value double"

    def reader(self, schema) -> SimulatedReader:
        return SimulatedReader(self.options)


class SimulatedReader(DataSourceReader):
    def __init__(self, options):
        number = lambda name, default: int(options.get(name, default))
        self.meters, self.days, self.step, self.parts = number("meters", 10), number("days", 1), number("step_minutes", 5), number("partitions", 4)

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition):
        import datetime
        import math

        start = datetime.datetime(2024, 1, 1)
        for meter in range(partition.value, self.meters, self.parts):
            for i in range(self.days * 1440 // self.step):
                # A daily curve with a phase of its own for each meter.
                yield meter % 15, meter, start + datetime.timedelta(minutes=i * self.step), 10 + meter % 7 + 5 * math.sin(2 * math.pi * (i * self.step / 1440 + meter / 10))
