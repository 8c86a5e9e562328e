"""Item hierarchies: built from taxonomies, columns, dependencies, prefixes, labels and calendars; and validated.

A hierarchy here is a small table of edges (child, parent) over values, or a list of SQL expressions from the finest
level to the coarsest (what ``Attribute.categorical`` takes).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut


def prefix(column: str, sep: str, levels: int) -> list[str]:
    """The value and its prefixes of ``levels``-1 down to 1 parts (an address and its leading bytes)."""
    quoted = sep.replace("'", "''")
    return [column, *(f"substring_index({column}, '{quoted}', {n})" for n in range(levels - 1, 0, -1))]


def suffix(column: str, sep: str, levels: int) -> list[str]:
    """The value and its suffixes of fewer parts (host, domain, top-level domain)."""
    quoted = sep.replace("'", "''")
    return [column, *(f"substring_index({column}, '{quoted}', -{n})" for n in range(levels - 1, 0, -1))]


def delimited(column: str, sep: str, part: int) -> list[str]:
    """The value and a part of its label as super-category."""
    return [column, f"split_part({column}, '{sep}', {part})"]


def calendar(column: str) -> list[str]:
    return [f"CAST(CAST({column} AS DATE) AS STRING)", f"date_format({column}, 'yyyy-MM')", f"concat(year({column}), '-Q', quarter({column}))", f"CAST(year({column}) AS STRING)"]


def product(coarse: str, fine: str) -> list[str]:
    """A value within its category, and the category."""
    return [f"concat_ws('/', {coarse}, {fine})", coarse]


def level_edges(df: DataFrame, levels: list[str]) -> DataFrame:
    """(level, child, parent) between consecutive levels, from the rows."""
    structs = [F.struct(F.lit(d).alias("level"), F.expr(levels[d]).cast("string").alias("child"), F.expr(levels[d + 1]).cast("string").alias("parent")) for d in range(len(levels) - 1)]
    return df.select(F.explode(F.array(*structs)).alias("e")).select("e.*").distinct()


def closure(edges: DataFrame, max_depth: int = 64) -> DataFrame:
    """(child, ancestor, dist) with the shortest distance; edges may form a DAG. Rounds end when nothing new is found."""
    reach = edges.select("child", F.col("parent").alias("ancestor"), F.lit(1).alias("dist")).distinct()
    front, up = reach, edges.select(F.col("child").alias("ancestor"), F.col("parent").alias("next")).distinct()
    for dist in range(2, max_depth + 1):
        step = front.join(up, "ancestor").select("child", F.col("next").alias("ancestor"), F.lit(dist).alias("dist")).distinct()
        front = cut(step.join(reach, ["child", "ancestor"], "left_anti"))
        if front.isEmpty():
            break
        reach = reach.union(front)
    return reach


def cyclic(edges: DataFrame, max_depth: int = 64) -> DataFrame:
    """Values that are their own ancestors."""
    return closure(edges, max_depth).where("child = ancestor").select(F.col("child").alias("value"))


def uncovered(items: DataFrame) -> DataFrame:
    """Items with children whose rows aren't those of the children together (item_id, parent_id, cnt)."""
    sums = items.where("parent_id IS NOT NULL").groupBy(F.col("parent_id").alias("item_id")).agg(F.sum("cnt").alias("children"))
    return items.join(sums, "item_id").where("children <> cnt").select("item_id", "cnt", "children")


def overlapping(items: DataFrame) -> DataFrame:
    """Pairs of sibling ranges that share a value, and sibling values that are equal."""
    low, high = F.lit(float("-inf")), F.lit(float("inf"))
    own = items.select("attr_id", "parent_id", "item_id", "kind", "value", F.coalesce("lo", low).alias("lo"), F.coalesce("hi", high).alias("hi"))
    order = Window.partitionBy("attr_id", "parent_id").orderBy("lo", "hi", "item_id").rowsBetween(Window.unboundedPreceding, -1)
    ranges = own.where("kind = 'range'").withColumn("before", F.max("hi").over(order)).where("before > lo").select("item_id")
    values = own.where("kind IN ('value', 'group')").groupBy("attr_id", "parent_id", "value").agg(F.min("item_id").alias("item_id"), F.count("*").alias("n")).where("n > 1").select("item_id")
    return ranges.union(values)


def collapse(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """Edges without children that have their parent's rows: (child, parent) with ``counts`` (value, cnt) of both."""
    child, parent = counts.select(F.col("value").alias("child"), F.col("cnt").alias("c")), counts.select(F.col("value").alias("parent"), F.col("cnt").alias("p"))
    same = edges.join(child, "child").join(parent, "parent")
    return same.where("c < p").select("child", "parent")


def dependencies(df: DataFrame, attributes: list[str], max_g3: float = 0.0) -> DataFrame:
    """(determinant, dependent, g3): the share of rows to remove for the determinant to fix the dependent. One scan: pair counts
    by one aggregate; the largest dependent count of each determinant value stays."""
    pairs = [(a, b) for a in attributes for b in attributes if a != b]
    structs = [F.struct(F.lit(a).alias("determinant"), F.lit(b).alias("dependent"), F.col(a).cast("string").alias("x"), F.col(b).cast("string").alias("y")) for a, b in pairs]
    counts = df.select(F.explode(F.array(*structs)).alias("s")).select("s.*").groupBy("determinant", "dependent", "x", "y").agg(F.count("*").alias("n"))
    best = counts.groupBy("determinant", "dependent", "x").agg(F.max("n").alias("most"), F.sum("n").alias("n"))
    g3 = best.groupBy("determinant", "dependent").agg((1 - F.sum("most") / F.sum("n")).alias("g3"), F.count("*").alias("values"))
    return g3.where(F.round("g3", 9) <= max_g3).select("determinant", "dependent", F.round("g3", 9).alias("g3"), "values")


def chains(found: list[tuple[str, str]], distinct: dict[str, int]) -> list[list[str]]:
    """Hierarchies from dependencies: for each attribute that none finer determines, its dependents by falling distinct count,
    each determined by the one before."""
    fixed = set(found)
    roots = [a for a in distinct if any(x == a for x, _ in fixed) and not any(y == a and distinct[x] > distinct[a] for x, y in fixed)]
    out = []
    for root in sorted(roots):
        chain = [root]
        for b in sorted((b for a, b in fixed if a == root), key=lambda b: (-distinct[b], b)):
            if (chain[-1], b) in fixed and distinct[b] < distinct[chain[-1]]:
                chain.append(b)
        if len(chain) > 1:
            out.append(chain)
    return out


def matches(levels: list[str], value: str) -> Column:
    """Membership in an item of any level."""
    out = F.lit(False)
    for e in levels:
        out = out | F.coalesce(F.expr(e).cast("string") == F.lit(value), F.lit(False))
    return out
