"""Items and catalogs. A catalog is bounded by its parameters (at most 2/s_t items of a numeric attribute, 1/s of a
level of a categorical one), so it lives on the driver and goes into plans as literals."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace
from decimal import Decimal
from itertools import chain

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import Attribute, least_count


@dataclass(frozen=True)
class Totals:
    cnt: int
    n_def: int
    o_sum: int
    o_sq: int
    digits: int = 0  # sums are in whole units of 10^-digits of the outcome

    @property
    def value(self) -> float | None:
        """The mean in units."""
        return self.o_sum / self.n_def if self.n_def else None

    @property
    def unit(self) -> float:
        return 10.0**self.digits


@dataclass(frozen=True)
class Item:
    item_id: int
    attr_id: int
    attr: str
    parent_id: int | None
    level: int  # 0 is the root or the coarsest level
    kind: str  # root | range | value | group | missing
    label: str
    acc: Totals
    lo: float | None = None
    hi: float | None = None
    value: str | None = None
    is_leaf: bool = True
    depth: int = 0  # of a categorical item: the level of its attribute, 0 the finest
    split_at: float | None = None
    gain: float | None = None


def micro(x: float | None, none: str) -> str:
    return none if x is None else str(round(x * 1_000_000))


def range_label(attr: str, lo: float | None, hi: float | None) -> str:
    """The name that results are compared by across engines: cuts in millionths, so that no engine's printing of doubles matters.
    Two cuts may share one; within the engine items are told apart by id."""
    return f"{attr}:({micro(lo, '-inf')},{micro(hi, 'inf')}]"


def pretty(item: Item) -> str:
    """The name for readers, with the cuts as they are."""
    if item.kind == "missing":
        return f"{item.attr} missing"
    if item.kind in ("range", "root"):
        low = "" if item.lo is None else f"{item.lo!r}<"
        high = "" if item.hi is None else f"<={item.hi!r}"
        return f"{low}{item.attr}{high}"
    return f"{item.attr}={'missing' if item.value is None else item.value}"


def range_predicate(column: Column, lo=None, hi=None, lo_closed: bool = False, hi_closed: bool = True) -> Column:
    """Membership in an interval of any shape; a missing bound is infinite."""
    hit = column.isNotNull()
    if lo is not None:
        hit &= column >= lo if lo_closed else column > lo
    if hi is not None:
        hit &= column <= hi if hi_closed else column < hi
    return hit


@dataclass
class Catalog:
    attributes: list[Attribute]
    items: list[Item]
    totals: Totals
    _by_id: dict[int, Item] = field(default_factory=dict)

    def __post_init__(self):
        self._by_id = {i.item_id: i for i in self.items}

    def __getitem__(self, item_id: int) -> Item:
        return self._by_id[item_id]

    def of(self, attr_id: int) -> list[Item]:
        return [i for i in self.items if i.attr_id == attr_id]

    def path(self, item_id: int) -> list[int]:
        """The item and its ancestors, the nearest first."""
        out = []
        while item_id is not None:
            out.append(item_id)
            item_id = self[item_id].parent_id
        return out

    def frequent(self, support: float, leaves_only: bool = False) -> set[int]:
        """Items to combine: not the root, with enough rows, of all levels or leaves only."""
        least = least_count(support, self.totals.cnt)
        return {i.item_id for i in self.items if i.kind != "root" and i.acc.cnt >= least and (i.is_leaf or not leaves_only)}

    def leaves(self) -> list[Item]:
        return [i for i in self.items if i.is_leaf]

    def divergence(self, item: Item) -> float | None:
        if not item.acc.n_def or not self.totals.n_def:
            return None
        return (item.acc.o_sum / item.acc.n_def - self.totals.value) / self.totals.unit

    def polarity(self, item_id: int) -> int:
        """Sign of the item's own divergence, in whole numbers: o_sum/n_def against the total's."""
        a, t = self[item_id].acc, self.totals
        left, right = a.o_sum * t.n_def, t.o_sum * a.n_def
        return (left > right) - (left < right) if a.n_def else 0

    def generalisations(self, kept: set[int], codes: set[int] | None = None) -> dict[int, list[int]]:
        """code -> kept items of its path, for every code that cells may hold (the kept items, if not told)."""
        return {i: [a for a in self.path(i) if a in kept] for i in (kept if codes is None else codes)}

    def nearest(self, item_id: int | None, kept: set[int]) -> int | None:
        return next((a for a in self.path(item_id) if a in kept), None) if item_id is not None else None

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [
            (i.attr_id, i.attr, i.item_id, i.parent_id, i.level, i.kind, i.label, i.lo, i.hi, i.value, i.is_leaf, i.acc.cnt, i.acc.n_def, int(i.acc.o_sum) if abs(self.totals.o_sum) < 1 << 62 else Decimal(i.acc.o_sum), i.split_at, i.gain)
            for i in self.items
        ]
        schema = (
            "attr_id int, attr string, item_id int, parent_id int, level int, kind string, label string, lo double, hi double, value string, "
            f"is_leaf boolean, cnt long, n_def long, o_sum {'long' if abs(self.totals.o_sum) < 1 << 62 else 'decimal(38,0)'}, split_at double, gain double"
        )
        return spark.createDataFrame(rows, schema)

    def labels(self) -> Column:
        return literal_map({i.item_id: i.label for i in self.items})

    def names(self) -> Column:
        return literal_map({i.item_id: pretty(i) for i in self.items})

    def without_root(self) -> Catalog:
        return Catalog(self.attributes, [replace(i, parent_id=None if i.parent_id is not None and self[i.parent_id].kind == "root" else i.parent_id) for i in self.items if i.kind != "root"], self.totals)


def literal(x: int | str | None) -> str:
    """SQL text of a value: a plan of hundreds of literals is parsed at once, where each one made from here is several calls into the JVM.
    Text beyond plain signs goes in by its bytes, lest it depend on how the session reads escapes."""
    if x is None:
        return "NULL"
    if isinstance(x, str):
        return f"'{x}'" if all(c.isascii() and c.isalnum() or c in " _-:.,=()[]<>&/" for c in x) else f"decode(X'{x.encode().hex()}', 'UTF-8')"
    return f"{x}L" if abs(x) >= 1 << 31 else str(x)


def literal_array(values: Iterable[int | None]) -> Column:
    return F.expr(f"CAST(array({', '.join(map(literal, values))}) AS ARRAY<INT>)")


def literal_map(of: dict) -> Column:
    if not of:
        return F.expr("map(-1, null)")
    return F.expr(f"map({', '.join(map(literal, chain.from_iterable(of.items())))})")


def value_counts(df: DataFrame, attributes: list[tuple[int, int, str]], o: str = "o") -> DataFrame:
    """(attr_id, depth, value) with accumulators of several categorical columns, in one scan and one aggregate."""
    from ..functions.outcomes import accumulate, digits_of, whole, wide

    cells = F.explode(F.array(*(F.struct(F.lit(a).alias("attr_id"), F.lit(d).alias("depth"), F.expr(e).cast("string").alias("value")) for a, d, e in attributes)))
    own = df.select(cells.alias("c"), whole(df, o, digits_of(df, o)).alias("o")).select("c.*", "o")
    return own.groupBy("attr_id", "depth", "value").agg(*accumulate("o", wide(df, o)))


def totals_of(df: DataFrame, o: str = "o") -> Totals:
    from ..functions.outcomes import accumulate, digits_of, whole, wide

    digits = digits_of(df, o)
    r = df.agg(*accumulate(whole(df, o, digits), wide(df, o))).first()
    return Totals(r["cnt"], r["n_def"], int(r["o_sum"]), int(r["o_sq"]), digits)


def acc_of(row, digits: int = 0) -> Totals:
    return Totals(row["cnt"], row["n_def"], int(row["o_sum"]), int(row["o_sq"]), digits)
