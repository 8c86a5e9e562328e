"""Measures over the four sums: support, value, divergence, Welch t, effect size, slice score, and reports."""

from __future__ import annotations

import math
from decimal import Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .items import Catalog, Totals


def value() -> Column:
    """The mean in units."""
    return F.try_divide(F.col("o_sum").cast("double"), F.col("n_def"))


def divergence(t: Totals) -> Column:
    return value() - F.lit(t.value)


def variance(s, q, n) -> Column:
    """Sample variance from sum, sum of squares and count."""
    s, q = s.cast("double"), q.cast("double")
    return F.try_divide(q - s * s / n, n - 1)


def dataset_variance(t: Totals) -> float | None:
    return (t.o_sq - t.o_sum * t.o_sum / t.n_def) / (t.n_def - 1) if t.n_def > 1 else None


def _rest(t: Totals) -> tuple[Column, Column, Column]:
    whole = lambda x, c: (F.lit(Decimal(x)).cast("decimal(38,0)") - F.col(c).cast("decimal(38,0)")).cast("double")
    return F.lit(t.n_def) - F.col("n_def"), whole(t.o_sum, "o_sum"), whole(t.o_sq, "o_sq")


def welch_parts(t: Totals, against: str = "dataset", posterior: bool = False) -> tuple[Column, Column, Column, Column, Column]:
    """Difference of means, and both samples' variances of the mean and sizes. The posterior form takes moments of
    Beta(1 + positives, 1 + negatives) in place of the samples'."""
    n = F.col("n_def")
    if posterior:

        def moments(k, m):
            a, b = k + 1, m - k + 1
            return a / (a + b), a * b / ((a + b) * (a + b) * (a + b + 1))

        m1, v1 = moments(F.col("o_sum").cast("double"), n.cast("double"))
        m2, v2 = moments(float(t.o_sum), float(t.n_def))
        return m1 - m2, v1, F.lit(v2), n, F.lit(t.n_def)
    own = F.try_divide(variance(F.col("o_sum"), F.col("o_sq"), n), n)
    if against == "dataset":
        whole = dataset_variance(t)
        return divergence(t), own, F.lit(None if whole is None else whole / t.n_def).cast("double"), n, F.lit(t.n_def)
    rn, rs, rq = _rest(t)
    return value() - F.try_divide(rs, rn), own, F.try_divide(variance(rs, rq, rn), rn), n, rn


def welch_t(t: Totals, against: str = "dataset", posterior: bool = False) -> Column:
    diff, v1, v2, _, _ = welch_parts(t, against, posterior)
    return F.try_divide(F.abs(diff), F.sqrt(v1 + v2))


def welch_dof(t: Totals, against: str = "dataset", posterior: bool = False) -> Column:
    _, v1, v2, n1, n2 = welch_parts(t, against, posterior)
    return F.try_divide((v1 + v2) * (v1 + v2), F.try_divide(v1 * v1, n1 - 1) + F.try_divide(v2 * v2, n2 - 1))


def effect_size(t: Totals) -> Column:
    """Standardised difference of a slice's mean from its complement's; null without complement or spread."""
    rn, rs, rq = _rest(t)
    n, s, q = F.col("n_def"), F.col("o_sum").cast("double"), F.col("o_sq").cast("double")
    rs = rs.cast("double")
    spread = (q / n - (s / n) * (s / n)) + (F.try_divide(rq, rn) - F.try_divide(rs, rn) * F.try_divide(rs, rn))
    return F.when((rn > 0) & (spread > 0), F.lit(math.sqrt(2)) * (s / n - F.try_divide(rs, rn)) / F.sqrt(spread))


def slice_score(t: Totals, alpha: float) -> Column:
    """Error above the data's mean and size below the data's, weighted by alpha."""
    return F.lit(alpha) * (value() / F.lit(t.value) - 1) - F.lit(1 - alpha) * (F.lit(t.cnt) / F.col("cnt") - 1)


def entropy_of(k_pos: int, k_neg: int) -> float:
    n = k_pos + k_neg
    return -sum(k / n * math.log(k / n) for k in (k_pos, k_neg) if k) if n else 0.0


def evaluate(patterns: DataFrame, catalog: Catalog, scale: float = 1.0) -> DataFrame:
    """Patterns with names, length, support, value, divergence and t. ``pattern`` is for readers; ``key`` is what results of two engines are
    compared by; patterns are told apart by ``items``. ``scale``: units of the outcome in one of its whole numbers."""
    t = catalog.totals
    keys, names = catalog.labels(), catalog.names()
    joined = lambda of: F.array_join(F.transform("items", lambda i: F.element_at(of, i)), " & ")
    unit = scale * t.unit
    return patterns.select(
        "items", joined(names).alias("pattern"), joined(keys).alias("key"), F.size("items").alias("length"), "cnt", "n_def", "o_sum", "o_sq", (F.col("cnt") / F.lit(t.cnt)).alias("support"),
        (value() / unit).alias("value"), (divergence(t) / unit).alias("divergence"), welch_t(t).alias("t"),
    )


def reported(patterns: DataFrame, places: int = 6) -> DataFrame:
    """The columns that results are compared by. Rounding of exact halves differs by engine, so values are shifted off them."""
    near = lambda c: F.round(F.col(c) + F.lit(1e-10), places).alias(c)
    return patterns.select(F.col("key").alias("pattern"), "length", "cnt", "n_def", near("support"), near("value"), near("divergence"), F.round("t", 4).alias("t"))


def extremes(patterns: DataFrame) -> DataFrame:
    return patterns.agg(
        F.max("divergence").alias("max_divergence"), F.min("divergence").alias("min_divergence"), F.max(F.abs("divergence")).alias("max_abs_divergence"), F.count("*").alias("patterns")
    )


def item_counts(catalog: Catalog, spark) -> DataFrame:
    rows = []
    for a, attribute in enumerate(catalog.attributes):
        own = [i for i in catalog.of(a) if i.kind != "root"]
        rows.append((attribute.name, len(own), sum(i.is_leaf for i in own), max((i.level for i in own), default=0)))
    return spark.createDataFrame(rows, "attr string, items int, leaves int, depth int")


def pattern_counts(patterns: DataFrame) -> DataFrame:
    return patterns.groupBy("length").agg(F.count("*").alias("patterns"))


def best(patterns: DataFrame, by: str = "divergence", k: int = 1) -> DataFrame:
    """Top k: by divergence, negative, or absolute; ties by key."""
    order = {"divergence": F.desc(F.round("divergence", 9)), "negative": F.asc(F.round("divergence", 9)), "absolute": F.desc(F.round(F.abs("divergence"), 9))}[by]
    return patterns.where("divergence IS NOT NULL").orderBy(order, "key").limit(k)


def best_ranges(patterns: DataFrame, catalog: Catalog, spark) -> DataFrame:
    top = best(patterns).select(F.explode("items").alias("item_id"))
    return top.join(F.broadcast(catalog.frame(spark)), "item_id").select("attr", "lo", "hi", "label")


def overlap(df: DataFrame, found: Column, planted: Column) -> DataFrame:
    hit, truth = F.count_if(found & planted), F.count_if(planted)
    return df.agg(hit.alias("both"), F.count_if(found).alias("found"), truth.alias("planted")).select(
        "both", "found", "planted", F.round(F.try_divide("both", "found"), 6).alias("precision"), F.round(F.try_divide("both", "planted"), 6).alias("recall"),
        F.round(F.try_divide(F.col("both"), F.col("found") + F.col("planted") - F.col("both")), 6).alias("jaccard"),
    )


def benjamini_hochberg(patterns: DataFrame, q: float, p: str = "p") -> DataFrame:
    """``accepted``: p at or below the largest p whose rank r among m has p <= q r / m. Ranks come from counts of distinct p
    values, so what is sorted in one place is no more than those."""
    counts = patterns.where(F.col(p).isNotNull()).groupBy(F.round(p, 12).alias("_p")).agg(F.count("*").alias("_n"))
    upto = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ranked = counts.withColumn("_r", F.sum("_n").over(upto)).withColumn("_m", F.sum("_n").over(Window.partitionBy(F.lit(1))))
    cut = ranked.where(F.col("_p") <= F.lit(q) * F.col("_r") / F.col("_m")).agg(F.max("_p").alias("_cut"))
    return patterns.crossJoin(F.broadcast(cut)).withColumn("accepted", F.coalesce(F.round(p, 12) <= F.col("_cut"), F.lit(False))).drop("_cut")  # one row
