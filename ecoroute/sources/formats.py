"""Tables in the file formats that Spark reads and writes, with explicit schemas on the way back."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv")


def save(df: DataFrame, path: str, kind: str, partition_by: list[str] | None = None) -> None:
    """CSV has no arrays and tells null from '' by quotes; timestamps keep their zone."""
    options = {"header": "true", "timestampFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSSXXX"} if kind == "csv" else {}
    writer = df.write.format(kind).options(**options).mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def load(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    options = {"header": "true", "timestampFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSSXXX"} if kind == "csv" else {}
    return spark.read.format(kind).options(**options).schema(schema).load(path)


def save_labels(paths: DataFrame, path: str) -> None:
    """Paths as lines of text."""
    paths.select(F.concat_ws("-", F.transform("path", lambda x: x.cast("string"))).alias("value")).write.mode("overwrite").text(path)
