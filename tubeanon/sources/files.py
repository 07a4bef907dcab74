"""Points in files: explicit schemas, four formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

POINTS = "traj_id long, t long, x double, y double"


def write_points(points: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", partition_by: list[str] | None = None) -> None:
    writer = points.write.format(fmt).mode(mode)
    if fmt == "csv":
        writer = writer.option("header", True)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = POINTS) -> DataFrame:
    reader = spark.read.schema(schema).format(fmt)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)
