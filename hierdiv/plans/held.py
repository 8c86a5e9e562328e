"""Results that several queries of one session share: catalogs of items, and DataFrames that are checkpointed, never data on the driver."""

from __future__ import annotations

from pyspark.sql import SparkSession

_HELD: dict[tuple, object] = {}


def stamp(spark: SparkSession, sf_dir: str) -> tuple:
    """Names, sizes and times of the folder's files: what was held for a folder isn't used once one of them has changed."""
    place = spark._jvm.org.apache.hadoop.fs.Path(sf_dir)
    found = place.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(place)
    return tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in found))  # a table that is a folder is touched as it is written


def memo(spark: SparkSession, key: tuple, make):
    """``key``: a name, the folder, and what else the result depends on."""
    key = (spark.sparkContext.applicationId, stamp(spark, key[1]), *key)
    if key not in _HELD:
        _HELD[key] = make()
    return _HELD[key]
