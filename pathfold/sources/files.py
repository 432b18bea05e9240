"""Edge lists from and to files of any format Spark reads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def edge_list(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    options = {"header": "true"} if fmt == "csv" else {}
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def save_edges(df: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = None) -> None:
    writer = df.write.format(fmt).mode("overwrite")
    if fmt == "csv":
        writer = writer.option("header", "true")
    (writer.partitionBy(partition_by) if partition_by else writer).save(path)


def save_sorted(df: DataFrame, path: str) -> None:
    """Ordered by source and target, so that row groups prune on either."""
    df.repartitionByRange("src").sortWithinPartitions("src", "dst").write.mode("overwrite").parquet(path)


def edges_from(df: DataFrame, src: str, dst: str, label=None) -> DataFrame:
    return df.select(F.col(src).alias("src"), F.col(dst).alias("dst"), (label if label is not None else F.lit(True)).alias("label"))
