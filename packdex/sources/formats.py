"""Other formats and layouts: round trips through CSV, JSON, ORC and text, and partitioned, bucketed and sorted sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.sources.storage import fresh_path


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """``df`` written as ``kind`` and read again with its schema, which is stated and not inferred.

    In CSV, line breaks and quotes stay in quoted fields, and null is told from an empty text. A text file has a JSON
    object on each line.
    """
    spark, path = df.sparkSession, fresh_path(df.sparkSession, kind)
    if kind == "text":
        df.select(F.to_json(F.struct("*")).alias("value")).write.text(path)
        return spark.read.text(path).select(F.from_json("value", df.schema).alias("r")).select("r.*")
    options = {"csv": {"header": True, "multiLine": True, "escape": '"', "nullValue": "\\N", "emptyValue": "", "lineSep": "\n", "ignoreLeadingWhiteSpace": False, "ignoreTrailingWhiteSpace": False}}.get(kind, {})
    df.write.format(kind).options(**options).save(path)
    return spark.read.format(kind).options(**options).schema(df.schema).load(path)


def partitioned(df: DataFrame, by: str, order: str) -> DataFrame:
    """``df`` in a folder for each value of ``by``, sorted by ``order`` within files."""
    path = fresh_path(df.sparkSession, "partitioned")
    df.sortWithinPartitions(by, order).write.partitionBy(by).parquet(path)
    return df.sparkSession.read.parquet(path)


def bucketed(df: DataFrame, by: str, buckets: int = 8) -> DataFrame:
    """``df`` as a table whose files are buckets of ``by``, sorted: joins and aggregates by it need no exchange."""
    name = f"packdex_{uuid.uuid4().hex}"
    df.repartition(buckets, by).write.bucketBy(buckets, by).sortBy(by).option("path", fresh_path(df.sparkSession, "bucketed")).saveAsTable(name)
    return df.sparkSession.table(name)
