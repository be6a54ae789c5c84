"""Round trips through file formats and sinks, in the shared working folder."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.workspace import new_path


def through(df: DataFrame, fmt: str, **options) -> DataFrame:
    """Write ``df`` in a format and read it again with its own schema; nothing is inferred."""
    path = new_path(df.sparkSession, fmt)
    df.write.format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


def partitioned(df: DataFrame, by: str) -> DataFrame:
    """Write in one directory for each value of ``by`` and read with partition discovery."""
    path = new_path(df.sparkSession, "partitioned")
    df.write.partitionBy(by).parquet(path)
    return df.sparkSession.read.parquet(path)


def appended(parts: list[DataFrame]) -> DataFrame:
    path = new_path(parts[0].sparkSession, "appended")
    for p in parts:
        p.write.mode("append").parquet(path)
    return parts[0].sparkSession.read.schema(parts[0].schema).parquet(path)


def overwritten(first: DataFrame, second: DataFrame) -> DataFrame:
    path = new_path(first.sparkSession, "overwritten")
    first.write.parquet(path)
    second.write.mode("overwrite").parquet(path)
    return first.sparkSession.read.schema(second.schema).parquet(path)


def bucketed(df: DataFrame, key: str, buckets: int, table: str) -> DataFrame:
    """A bucketed table, so that later joins on the key need no shuffle."""
    spark = df.sparkSession
    spark.sql(f"DROP TABLE IF EXISTS {table}")
    df.write.bucketBy(buckets, key).sortBy(key).option("path", new_path(spark, table)).saveAsTable(table)
    return spark.table(table)


def written_bytes(df: DataFrame, fmt: str) -> int:
    """Bytes of the files that hold ``df`` in a format: what a full scan of it reads."""
    path = new_path(df.sparkSession, f"bytes-{fmt}")
    df.write.format(fmt).save(path)
    files = df.sparkSession.read.format(fmt).schema(df.schema).load(path).select("_metadata.file_path", "_metadata.file_size").distinct()
    return files.agg({"file_size": "sum"}).first()[0] or 0


#: Bytes of a number or time in a plain row.
WIDTHS = {"tinyint": 1, "boolean": 1, "smallint": 2, "int": 4, "float": 4, "date": 4, "bigint": 8, "double": 8, "timestamp": 8, "timestamp_ntz": 8}


def plain_bytes(df: DataFrame) -> Column:
    """An aggregate: bytes of all values of ``df``, numbers and times by their width and others as text; nulls have none."""
    sizes = [F.count(f.name) * WIDTHS[kind] if (kind := f.dataType.simpleString()) in WIDTHS else F.coalesce(F.sum(F.octet_length(F.col(f.name).cast("string"))), F.lit(0)) for f in df.schema.fields]
    return sum(sizes, F.lit(0)).cast("bigint")
