"""UDFs, a UDTF, and SQL functions for users of the methods from SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from .outcomes import accumulate


def outcome_stats(o: str = "o") -> Column:
    """The four sums as one struct, of built-in aggregates."""
    return F.struct(*accumulate(o)).alias("stats")


@F.pandas_udf(DoubleType())
def mean_outcome(o: pd.Series) -> float:
    """Mean of the defined outcomes as a grouped aggregate; the slow path, for comparison with the built-in one."""
    return float(o.mean()) if o.notna().any() else float("nan")


class GeneralizedItems:
    """All combinations of kept items, at most one of each array given: emits sorted item lists."""

    def eval(self, paths: list[list[int]]):
        from itertools import product

        for choice in product(*([None, *p] for p in paths or [])):
            items = [i for i in choice if i is not None]
            if items:
                yield (items,)


def register(spark: SparkSession) -> None:
    """SQL functions: split gain, divergence, Welch t, slice score, effect size, and ``generalized_items`` as a table function."""
    from pyspark.sql.functions import udtf

    spark.udtf.register("generalized_items", udtf(GeneralizedItems, returnType="items array<int>"))
    for name, args, body in (
        ("divergence_of", "s BIGINT, n BIGINT, ts BIGINT, tn BIGINT", "try_divide(s, n) - try_divide(ts, tn)"),
        ("gain_divergence", "n1 BIGINT, f1 DOUBLE, n2 BIGINT, f2 DOUBLE, f DOUBLE, total BIGINT", "n1 / total * abs(f1 - f) + n2 / total * abs(f2 - f)"),
        ("slice_score_of", "e DOUBLE, n BIGINT, te DOUBLE, tn BIGINT, alpha DOUBLE", "alpha * (e / te - 1) - (1 - alpha) * (tn / n - 1)"),
        ("effect_size_of", "m1 DOUBLE, v1 DOUBLE, m2 DOUBLE, v2 DOUBLE", "sqrt(2) * try_divide(m1 - m2, sqrt(v1 + v2))"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")
