"""Value histograms with accumulators: one scan, one aggregate, for all numeric attributes at once."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.outcomes import accumulate, digits_of, whole, wide
from ..spec import Attribute

#: Distinct values of an attribute beyond which its tree isn't grown in one task.
TASK_BINS = 1 << 20
GRID = 4096


def larger(df: DataFrame, numeric: list[tuple[int, str]], bins: int) -> list[tuple[int, str]]:
    """The attributes with more distinct values than ``bins``, by a sketch."""
    if not numeric:
        return []
    counts = df.agg(*(F.approx_count_distinct(F.expr(e)).alias(f"a{a}") for a, e in numeric)).first()
    return [(a, e) for a, e in numeric if counts[f"a{a}"] > bins]


def grids(df: DataFrame, numeric: list[tuple[int, str]], max_bins: int, size: int = GRID) -> dict[int, list[float]]:
    """Quantile grids of the attributes with too many values; by sketches, at most ``size`` cuts each."""
    large = larger(df, numeric, max_bins)
    if not large:
        return {}
    shares = [i / size for i in range(1, size)]
    row = df.agg(*(F.percentile_approx(F.expr(e).cast("double"), shares, 10 * size).alias(f"a{a}") for a, e in large)).first()
    return {a: sorted(set(row[f"a{a}"])) for a, _ in large}


def on_grid(value: Column, cuts: list[float]) -> Column:
    """The least cut that isn't below the value; values above all cuts go to the largest double. The place is found in two
    steps, among every 64th cut and then among those between."""
    edges, coarse = F.array(*map(F.lit, cuts)), F.array(*map(F.lit, cuts[63::64])).cast("array<double>")
    part = F.slice(edges, F.array_size(F.filter(coarse, lambda c: c < value)) * 64 + 1, F.lit(64))
    return F.coalesce(F.get(part, F.array_size(F.filter(part, lambda c: c < value))), F.lit(1.7976931348623157e308))


def _value(expr: str, grid: list[float] | None) -> Column:
    value = F.expr(expr).cast("double")
    value = F.when(~F.isnan(value), value + F.lit(0.0))
    return value if grid is None else F.when(value.isNotNull(), on_grid(value, grid))


def histogram(df: DataFrame, numeric: list[tuple[int, str]], o: str = "o", grid: dict[int, list[float]] | None = None) -> DataFrame:
    """(attr_id, v, cnt, n_def, o_sum, o_sq); rows with a missing or NaN value are left out."""
    structs = [F.struct(F.lit(a).alias("attr_id"), _value(e, (grid or {}).get(a)).alias("v")) for a, e in numeric]
    long = df.select(F.explode(F.array(*structs)).alias("c"), whole(df, o, digits_of(df, o)).alias("o")).select("c.*", "o")
    return long.where("v IS NOT NULL").groupBy("attr_id", "v").agg(*accumulate("o", wide(df, o)))


def profile(df: DataFrame, attributes: list[Attribute], o: str = "o", digits: int = 0, grid: dict[int, list[float]] | None = None) -> DataFrame:
    """All that discretization asks of the rows, by one scan and one aggregate: (attr_id, v, lv, cnt, n_def, o_sum, o_sq) with the values
    of numeric attributes as v (null where missing) and of categorical ones as lv, the values of all levels, the finest first."""
    some = any(a.kind != "numeric" for a in attributes)
    structs = []
    for i, a in enumerate(attributes):
        number = a.kind == "numeric"
        v = _value(a.levels[0], (grid or {}).get(i)) if number else F.lit(None).cast("double")
        lv = [(F.lit(None) if number else F.array(*(F.expr(e).cast("string") for e in a.levels))).cast("array<string>").alias("lv")] if some else []
        structs.append(F.struct(F.lit(i).alias("attr_id"), v.alias("v"), *lv))
    long = df.select(F.explode(F.array(*structs)).alias("c"), whole(df, o, digits).alias("o")).select("c.*", "o")
    out = long.groupBy("attr_id", "v", *(["lv"] if some else [])).agg(*accumulate("o", wide(df, o)))
    return out if some else out.withColumn("lv", F.lit(None).cast("array<string>"))


def prefix_sums(hist: DataFrame, keys: list[str]) -> DataFrame:
    """Running sums by value within keys, and the keys' totals: what each cut has on its left, and all there is."""
    upto = Window.partitionBy(*keys).orderBy("v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    whole = Window.partitionBy(*keys)
    return hist.select(
        *keys, "v", *(F.sum(c).over(upto).alias(f"l_{c}") for c in ("cnt", "n_def", "o_sum")), *(F.sum(c).over(whole).alias(f"t_{c}") for c in ("cnt", "n_def", "o_sum"))
    )


def two_level_prefix(hist: DataFrame, slices: int = 256) -> DataFrame:
    """The same running sums without one attribute meeting in one task: slices by quantile, sums per slice, then within slices."""
    cuts = hist.groupBy("attr_id").agg(F.percentile_approx("v", [i / slices for i in range(1, slices)], 10 * slices).alias("cuts"))
    placed = hist.join(F.broadcast(cuts), "attr_id").withColumn("slice", F.array_size(F.filter("cuts", lambda c: c < F.col("v")))).drop("cuts")
    per = placed.groupBy("attr_id", "slice").agg(*(F.sum(c).alias(f"s_{c}") for c in ("cnt", "n_def", "o_sum")))
    ahead = Window.partitionBy("attr_id").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("attr_id")
    per = per.select("attr_id", "slice", *(F.coalesce(F.sum(f"s_{c}").over(ahead), F.lit(0)).alias(f"a_{c}") for c in ("cnt", "n_def", "o_sum")), *(F.sum(f"s_{c}").over(whole).alias(f"t_{c}") for c in ("cnt", "n_def", "o_sum")))
    within = Window.partitionBy("attr_id", "slice").orderBy("v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return placed.join(per, ["attr_id", "slice"]).select(
        "attr_id", "v", *((F.col(f"a_{c}") + F.sum(c).over(within)).alias(f"l_{c}") for c in ("cnt", "n_def", "o_sum")), *(f"t_{c}" for c in ("cnt", "n_def", "o_sum"))
    )
