"""Outcome functions: a nullable number for each row, null where the outcome isn't defined. Narrow, no shuffle."""

from __future__ import annotations

import math
from decimal import Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, ByteType, DecimalType, DoubleType, FloatType, IntegerType, NullType, ShortType


def _bit(c: Column) -> Column:
    return c.cast("boolean").cast("int")


def fpr(truth: Column, pred: Column) -> Column:
    """Wrongly flagged among the truly negative."""
    return F.when(~truth.cast("boolean"), _bit(pred))


def fnr(truth: Column, pred: Column) -> Column:
    return F.when(truth.cast("boolean"), 1 - _bit(pred))


def tpr(truth: Column, pred: Column) -> Column:
    return F.when(truth.cast("boolean"), _bit(pred))


def tnr(truth: Column, pred: Column) -> Column:
    return F.when(~truth.cast("boolean"), 1 - _bit(pred))


def precision(truth: Column, pred: Column) -> Column:
    return F.when(pred.cast("boolean"), _bit(truth))


def fdr(truth: Column, pred: Column) -> Column:
    """False discoveries among the flagged; the literal reading of the reference's worked example."""
    return F.when(pred.cast("boolean"), 1 - _bit(truth))


def error_rate(truth: Column, pred: Column) -> Column:
    return (_bit(truth) != _bit(pred)).cast("int")


def accuracy(truth: Column, pred: Column) -> Column:
    return (_bit(truth) == _bit(pred)).cast("int")


def positive_rate(pred: Column) -> Column:
    return _bit(pred)


def numeric(value: Column, scale: int | None = None) -> Column:
    """The value itself; with a scale as a whole number of units of 10^-scale, so that sums are exact."""
    return value.cast("double") if scale is None else F.round(value * 10**scale).cast("long")


def threshold(score: Column, cut: float) -> Column:
    return score >= F.lit(cut)


def custom(expr: str | Column) -> Column:
    return F.expr(expr) if isinstance(expr, str) else expr


def rank_topk(df: DataFrame, score: str, share: float, exact: bool = False) -> DataFrame:
    """df with ``o``: whether the row's score is among the top share. By a quantile of one sketch scan; exact by counts of distinct scores."""
    if not exact:
        cut = df.agg(F.percentile_approx(score, 1.0 - share, 100_000).alias("_cut"))
        return df.crossJoin(F.broadcast(cut)).withColumn("o", (F.col(score) > F.col("_cut")).cast("int")).drop("_cut")  # one row
    from pyspark.sql import Window

    counts = df.groupBy(score).agg(F.count("*").alias("_n"))
    above = Window.orderBy(F.col(score).desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ranked = counts.withColumn("_upto", F.sum("_n").over(above)).withColumnRenamed(score, "_score")
    total = counts.agg(F.sum("_n").alias("_total"))
    cut = ranked.crossJoin(F.broadcast(total)).where(F.col("_upto") <= F.lit(share) * F.col("_total")).agg(F.min("_score").alias("_cut"))
    return df.crossJoin(F.broadcast(cut)).withColumn("o", F.coalesce((F.col(score) >= F.col("_cut")).cast("int"), F.lit(0))).drop("_cut")


#: Digits to which a floating outcome is kept, counted from its largest absolute value.
DIGITS = 12


def wide(df: DataFrame, o: str = "o") -> bool:
    """Whether sums of the outcome need more than 64 bits: all types but booleans and integers of up to 32 bits."""
    return not isinstance(df.schema[o].dataType, BooleanType | ByteType | ShortType | IntegerType | NullType)


def digits_of(df: DataFrame, o: str = "o") -> int:
    """Decimal places of the whole units that an outcome is summed in. Integers have none, decimals their scale; a floating
    outcome's follow from its largest absolute value, by a scan of its own, and are none if all its values are whole."""
    kind = df.schema[o].dataType
    if isinstance(kind, DecimalType):
        if kind.precision > 18:
            raise ValueError(f"{o}: an outcome of more than 18 digits; cast it to decimal(18, s) or double")
        return kind.scale
    if not isinstance(kind, FloatType | DoubleType):
        return 0
    value = F.col(o).cast("double")
    row = df.agg(F.max(F.when(~F.isnan(value), F.abs(value))).alias("most"), F.bool_and(F.when(~F.isnan(value), value == F.floor(value))).alias("whole")).first()
    if row["most"] is None or row["most"] == 0:
        return 0
    if math.isinf(row["most"]):
        raise ValueError(f"{o}: an infinite outcome has no mean")
    return 0 if row["whole"] and row["most"] < 10**DIGITS else DIGITS - math.ceil(math.log10(row["most"]))


def whole(df: DataFrame, o: str = "o", digits: int = 0) -> Column:
    """The outcome in whole units of 10^-digits, so that sums are exact and don't depend on their order. NaN is undefined."""
    kind, c = df.schema[o].dataType, F.col(o)
    if isinstance(kind, BooleanType):
        return c.cast("int")
    if isinstance(kind, NullType):
        return F.lit(None).cast("int")
    if isinstance(kind, DecimalType):
        return (c * F.lit(Decimal(10**kind.scale))).cast("long")
    if isinstance(kind, FloatType | DoubleType):
        return F.rint(F.when(~F.isnan(c), c.cast("double")) * F.lit(10.0**digits)).cast("long")
    return c


def accumulate(o: str | Column = "o", wide: bool = False) -> list[Column]:
    """The four mergeable sums that every measure is made of, of an outcome in whole units. ``wide``: of more than 32 bits."""
    c = F.col(o) if isinstance(o, str) else o
    counts = [F.count(F.lit(1)).alias("cnt"), F.count(c).alias("n_def")]
    if wide:
        exact = c.cast("decimal(19,0)")
        return [*counts, F.coalesce(F.sum(exact), F.lit(0)).cast("decimal(38,0)").alias("o_sum"), F.coalesce(F.sum(exact * exact), F.lit(0)).cast("decimal(38,0)").alias("o_sq")]
    # Squares of 62 bits are summed in three parts of 21, each without overflow on 2^42 rows.
    square, part = c.cast("long") * c.cast("long"), (1 << 21) - 1
    parts = [F.shiftright(square, 42), F.shiftright(square, 21).bitwiseAND(F.lit(part)), square.bitwiseAND(F.lit(part))]
    squares = sum((F.coalesce(F.sum(x), F.lit(0)).cast("decimal(38,0)") * F.lit(Decimal(1 << 21 * (2 - i))) for i, x in enumerate(parts)), F.lit(Decimal(0)))
    return [*counts, F.coalesce(F.sum(c), F.lit(0)).cast("long").alias("o_sum"), squares.cast("decimal(38,0)").alias("o_sq")]


def merge() -> list[Column]:
    return [F.sum("cnt").alias("cnt"), F.sum("n_def").alias("n_def"), F.sum("o_sum").alias("o_sum"), F.sum("o_sq").cast("decimal(38,0)").alias("o_sq")]


def divergence_of(df: DataFrame, predicates: dict[str, str], o: str = "o") -> DataFrame:
    """cnt, n_def, value, support and divergence of each predicate, in one scan of conditional aggregates."""
    sums = []
    for i, p in enumerate(predicates.values()):
        hit = F.expr(p)
        sums += [F.count_if(hit).alias(f"c{i}"), F.count(F.when(hit, F.col(o))).alias(f"d{i}"), F.sum(F.when(hit, F.col(o))).alias(f"s{i}")]
    one = df.agg(F.count(F.lit(1)).alias("n"), F.count(o).alias("d"), F.sum(o).alias("s"), *sums)
    rows = F.array(*(F.struct(F.lit(name).alias("name"), F.col(f"c{i}").alias("cnt"), F.col(f"d{i}").alias("n_def"), F.col(f"s{i}").alias("o_sum")) for i, name in enumerate(predicates)))
    overall = F.col("s") / F.col("d")
    return one.select(F.explode(rows).alias("r"), "n", overall.alias("_f")).select(
        "r.name", "r.cnt", "r.n_def", F.round(F.try_divide("r.o_sum", "r.n_def"), 6).alias("value"), F.round(F.col("r.cnt") / F.col("n"), 6).alias("support"),
        F.round(F.try_divide("r.o_sum", "r.n_def") - F.col("_f"), 6).alias("divergence"),
    )
