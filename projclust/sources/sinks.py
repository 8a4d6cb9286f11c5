"""Writers: partitioned and appended results, bucketed tables, and reading them back."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

from projclust.session import new_shared_path, new_table_name


def write_result(df: DataFrame, path: str | None = None, fmt: str = "parquet", by: str | None = None, append: bool = False) -> str:
    """Writes a result (partitioned by ``by``, e.g. the cluster) and gives its path."""
    path = path or new_shared_path(df.sparkSession, f"result-{fmt}")
    writer = df.write.format(fmt).mode("append" if append else "errorifexists")
    (writer.partitionBy(by) if by else writer).save(path)
    return path


def read_back(spark: SparkSession, path: str, fmt: str, schema: StructType) -> DataFrame:
    return spark.read.schema(schema).format(fmt).load(path)


def write_bucketed(df: DataFrame, key: str, buckets: int) -> str:
    """A table bucketed by ``key``: later joins on it need no shuffle of this side."""
    name = new_table_name(df.sparkSession, "bucketed")
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return name
