"""Round trips of results through file formats, with the schema given on reading."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame

from ..session import cut


def _folder(df: DataFrame) -> str:
    spark = df.sparkSession
    where = spark.conf.get("spark.checkpoint.dir", None)
    if where is None:
        cut(spark.range(1))  # sets a folder where none is set
        where = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return f"{where}/results/{uuid.uuid4().hex}"


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    path = _folder(df)
    df.write.format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
    reader = df.sparkSession.read.schema(df.schema).format(kind)
    return (reader.option("header", "true") if kind == "csv" else reader).load(path)


def partitioned(df: DataFrame, column: str) -> DataFrame:
    """Written by partition; filters on the column prune folders when read."""
    path = _folder(df)
    df.write.partitionBy(column).parquet(path)
    return df.sparkSession.read.parquet(path)
