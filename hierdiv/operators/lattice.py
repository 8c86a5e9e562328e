"""Navigation among found patterns: parents, children, paths, contributions, redundancy."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .items import Catalog, literal_map


def edges(patterns: DataFrame, catalog: Catalog) -> DataFrame:
    """(child, parent, step, item): drop one item, or put one item a step up its hierarchy. Child and parent are item arrays; parents
    that weren't found are left out."""
    up = {i.item_id: i.parent_id for i in catalog.items if i.parent_id is not None and catalog[i.parent_id].kind != "root"}
    own = patterns.select(F.col("items").alias("child"), F.explode("items").alias("item"))
    dropped = own.select("child", "item", F.lit("drop").alias("step"), F.filter("child", lambda i: i != F.col("item")).alias("parent"))
    above = F.try_element_at(literal_map(up), F.col("item"))
    raised = own.withColumn("above", above).where("above IS NOT NULL").select(
        "child", "item", F.lit("generalise").alias("step"), F.transform("child", lambda i: F.when(i == F.col("item"), F.col("above")).otherwise(i)).alias("parent")
    )
    found = patterns.select(F.col("items").alias("parent"))
    return dropped.union(raised).join(found, "parent", "left_semi").select("child", "parent", "step", "item")


def named(edges: DataFrame, catalog: Catalog) -> DataFrame:
    """Edges with child and parent by their keys."""
    keys = catalog.labels()
    key = lambda c: F.array_join(F.transform(c, lambda i: F.element_at(keys, i)), " & ").alias(c)
    return edges.select(key("child"), key("parent"), "step", "item")


def _both(e: DataFrame, patterns: DataFrame) -> DataFrame:
    """Edges with the divergence of child and parent."""
    of = lambda side: patterns.select(F.col("items").alias(side), F.col("divergence").alias(f"d_{side}"))
    return e.join(of("child"), "child").join(of("parent"), "parent")


def marginals(patterns: DataFrame, catalog: Catalog) -> DataFrame:
    """What each item adds: the pattern's divergence less that of the pattern without it."""
    e = _both(edges(patterns, catalog).where("step = 'drop'"), patterns).select(F.col("child").alias("items"), "item", F.round(F.col("d_child") - F.col("d_parent"), 6).alias("contribution"))
    return e.join(patterns.select("items", "pattern", "key"), "items").select("items", "pattern", "key", F.element_at(catalog.labels(), F.col("item")).alias("item"), "contribution")


def nonredundant(patterns: DataFrame, catalog: Catalog, epsilon: float) -> DataFrame:
    """Patterns none of whose parents has nearly the same absolute divergence."""
    e = _both(edges(patterns, catalog).select("child", "parent").distinct(), patterns)
    close = e.where(F.round(F.abs(F.abs("d_child") - F.abs("d_parent")), 6) <= epsilon).select(F.col("child").alias("items")).distinct()
    return patterns.join(close, "items", "left_anti")


def path(patterns: DataFrame, catalog: Catalog, items: list[int]) -> DataFrame:
    """From the first item to all of ``items``, adding one each step: step, items, key, divergence."""
    steps = patterns.sparkSession.createDataFrame([(n, items[:n]) for n in range(1, len(items) + 1)], "step int, items array<int>")
    found = patterns.select("items", "key", F.round("divergence", 6).alias("divergence"))
    return steps.join(found, "items", "left").select("step", "items", "key", "divergence")
