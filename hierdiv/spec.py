"""Declarations: attributes of a dataset and parameters of a search."""

from __future__ import annotations

import math
from dataclasses import dataclass
from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DateType, NumericType, StringType


@dataclass(frozen=True)
class Attribute:
    """An attribute. ``levels`` are SQL expressions from the finest to the coarsest level; a numeric one has one."""

    name: str
    kind: str  # numeric | categorical
    levels: tuple[str, ...]

    @staticmethod
    def numeric(name: str, expr: str | None = None) -> Attribute:
        return Attribute(name, "numeric", (expr or name,))

    @staticmethod
    def categorical(name: str, *levels: str) -> Attribute:
        return Attribute(name, "categorical", levels or (name,))

    def nested(self) -> Attribute:
        """The attribute with each value named within its coarser ones, so that every value has one parent whatever the data."""
        part = lambda e: f"coalesce(CAST({e} AS STRING), 'missing')"
        levels = [f"concat_ws('/', {', '.join(part(e) for e in reversed(self.levels[d:]))})" for d in range(len(self.levels) - 1)]
        return Attribute(self.name, self.kind, (*levels, self.levels[-1]))


def least_count(support: float, rows: int) -> int:
    """The least number of rows with at least that support; exact, as 0.1 * 60000 must be 6000."""
    return max(1, math.ceil(Decimal(str(support)) * rows))


def infer_attributes(df: DataFrame, columns: list[str] | None = None, max_values: int = 64) -> list[Attribute]:
    """Numeric columns with more than ``max_values`` distinct values (by a sketch, one pass) are numeric; others categorical."""
    kinds = {f.name: f.dataType for f in df.schema.fields}
    names = columns or [n for n, t in kinds.items() if isinstance(t, NumericType | StringType | BooleanType | DateType)]
    row = df.agg(*(F.approx_count_distinct(n).alias(n) for n in names)).first()
    return [Attribute.numeric(n) if isinstance(kinds[n], NumericType) and row[n] > max_values else Attribute.categorical(n) for n in names]
