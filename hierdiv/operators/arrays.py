"""Sums of cells as arrays: exact in 64-bit floats and integers, whatever their size.

A sum that may pass 2^53 is held in limbs of 32 bits, so products with 0/1 matrices stay exact for blocks of rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from .items import Totals

EXACT = 1 << 53
_LIMB = 32


def limbs(column: pa.Array | pa.ChunkedArray, count: int) -> list[np.ndarray]:
    """A column of integers or of decimals without places as ``count`` limbs, the lowest first, each with the number's sign."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_decimal(column.type):
        raw = np.frombuffer(column.buffers()[1], np.int64)[2 * column.offset : 2 * (column.offset + len(column))].reshape(-1, 2)
        low, high = raw[:, 0], raw[:, 1]
    else:
        low = column.to_numpy(zero_copy_only=False).astype(np.int64)
        high = low >> 63
    if count == 1:
        return [low]
    negative = high < 0
    high = np.where(negative, ~high + (low == 0), high)
    low = np.where(negative, ~low + 1, low)
    mask, sign = (1 << _LIMB) - 1, np.where(negative, -1, 1)
    parts = [low & mask, (low >> _LIMB) & mask, high & mask, (high >> _LIMB) & mask]
    return [sign * p for p in parts[:count]]


def joined(parts: list[np.ndarray]) -> np.ndarray:
    """Python integers (or 64-bit ones, of a single limb) from sums of limbs."""
    if len(parts) == 1:
        return parts[0]
    return sum(p.astype(object) << (_LIMB * i) for i, p in enumerate(parts))


@dataclass(frozen=True)
class Weights:
    """Which sums a dataset needs: defined counts only if some outcome isn't, squares only if outcomes aren't all 0 and 1."""

    counted: bool
    s: int
    q: int
    wide: bool

    @classmethod
    def of(cls, t: Totals, wide: bool) -> Weights:
        # No sum of absolute values passes this, by the inequality of Cauchy and Schwarz.
        most = math.isqrt(t.n_def * t.o_sq) + 1
        return cls(t.n_def != t.cnt, 1 if most < EXACT else 4 if wide else 2, 0 if t.o_sum == t.o_sq else 1 if t.o_sq < EXACT else 4, wide)

    @property
    def width(self) -> int:
        return 1 + self.counted + self.s + self.q

    def matrix(self, table: pa.Table | pa.RecordBatch) -> np.ndarray:
        columns = limbs(table.column("cnt"), 1) + (limbs(table.column("n_def"), 1) if self.counted else [])
        columns += limbs(table.column("o_sum"), self.s) + (limbs(table.column("o_sq"), self.q) if self.q else [])
        return np.stack(columns, axis=1).astype(np.float64) if len(columns[0]) else np.zeros((0, self.width))

    def arrays(self, sums: np.ndarray) -> list[pa.Array]:
        """cnt, n_def, o_sum and o_sq of rows of sums."""
        columns = [sums[:, i] for i in range(self.width)]
        cnt, at = columns[0], 1 + self.counted
        s = joined(columns[at : at + self.s])
        q = joined(columns[at + self.s :]) if self.q else s
        decimal = lambda x: pa.array(x, pa.int64()).cast(pa.decimal128(38, 0)) if x.dtype != object else pa.array([Decimal(int(v)) for v in x], pa.decimal128(38, 0))
        total = decimal(s) if self.wide else pa.array(s.astype(np.int64))
        return [pa.array(cnt), pa.array(columns[1] if self.counted else cnt), total, decimal(q)]

    def columns(self) -> list[Column]:
        """The same in an aggregate over columns w0, w1, ..."""
        place = lambda i, n: sum((F.sum(f"w{i + k}").cast("decimal(38,0)") * F.lit(Decimal(1 << (_LIMB * k))) for k in range(n)), F.lit(Decimal(0))).cast("decimal(38,0)")
        at = 1 + self.counted
        s = place(at, self.s)
        q = place(at + self.s, self.q) if self.q else s
        return [F.sum("w0").alias("cnt"), F.sum("w1" if self.counted else "w0").alias("n_def"), (s if self.wide else s.cast("long")).alias("o_sum"), q.alias("o_sq")]

    @property
    def schema(self) -> str:
        return f"cnt long, n_def long, o_sum {'decimal(38,0)' if self.wide else 'long'}, o_sq decimal(38,0)"
