"""Cells: rows with the same nearest kept item of every attribute, reduced to their four sums by one aggregate.

The only large shuffle of an exploration. Codes are literals of the catalog's item ids in the plan, so encoding is
a narrow projection; items that no frequent pattern can hold are rolled up to the nearest kept ancestor, or to
null, before aggregation, which keeps cells few.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.outcomes import accumulate, merge, whole, wide
from ..session import cut
from .items import Catalog, literal_array, literal_map

#: Cuts of an attribute up to which the code is a chain of conditions; beyond it the place in a literal array.
CHAIN = 64
STEP = 16


def leaf_code(catalog: Catalog, a: int, to: dict[int, int | None]) -> Column:
    """The code of a row under attribute ``a``; ``to`` maps leaves (values, groups) to the code to write."""
    attribute = catalog.attributes[a]
    own = catalog.of(a)
    if attribute.kind == "numeric":
        leaves = sorted((i for i in own if i.is_leaf and i.kind != "missing"), key=lambda i: float("-inf") if i.lo is None else i.lo)
        value = F.expr(attribute.levels[0]).cast("double")
        present = value.isNotNull() & ~F.isnan(value)
        absent = next((F.lit(to.get(i.item_id)) for i in own if i.kind == "missing"), F.lit(None))
        cuts = [i.hi for i in leaves if i.hi is not None]
        if len(cuts) <= CHAIN:
            chain = F.when(~present, absent)
            for leaf in leaves:
                chain = chain.otherwise(F.lit(to.get(leaf.item_id))) if leaf.hi is None else chain.when(value <= leaf.hi, F.lit(to.get(leaf.item_id)))
            return chain.cast("int")
        at = F.array_size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c < value))
        return F.when(~present, absent).otherwise(F.get(F.array(*(F.lit(to.get(i.item_id)).cast("int") for i in leaves)), at)).cast("int")
    tries = []
    for d, e in enumerate(attribute.levels):
        codes = {i.value: to.get(i.item_id) for i in own if i.depth == d and i.value is not None and to.get(i.item_id) is not None}
        if codes:
            tries.append(F.try_element_at(literal_map(codes), F.expr(e).cast("string")))
        if d == 0 and (gone := next((i for i in own if i.depth == 0 and i.value is None), None)) is not None:
            tries.append(F.when(F.expr(e).isNull(), F.lit(to.get(gone.item_id))))
    return F.coalesce(*tries).cast("int") if tries else F.lit(None).cast("int")


def encode(df: DataFrame, catalog: Catalog, kept: set[int] | None = None, roll_up: bool = True, prefix: str = "c") -> DataFrame:
    """df with one code column per attribute. Without roll-up (the base explorer) an item that isn't kept is null."""
    to = {}
    for i in catalog.items:
        if kept is None:
            to[i.item_id] = i.item_id
        else:
            to[i.item_id] = catalog.nearest(i.item_id, kept) if roll_up else (i.item_id if i.item_id in kept else None)
    return df.withColumns({f"{prefix}{a}": leaf_code(catalog, a, to) for a in range(len(catalog.attributes))})


def codes(catalog: Catalog) -> list[str]:
    return [f"c{a}" for a in range(len(catalog.attributes))]


def build(df: DataFrame, catalog: Catalog, kept: set[int], o: str = "o", roll_up: bool = True) -> DataFrame:
    """Cells of df. The outcome is taken in the units of the catalog's totals."""
    own = df.withColumn("_o", whole(df, o, catalog.totals.digits))
    return encode(own, catalog, kept, roll_up).groupBy(*codes(catalog)).agg(*accumulate("_o", wide(df, o)))


def merge_cells(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cells of two disjoint sets of rows under one catalog, as those of all rows."""
    keys = [c for c in a.columns if c[0] == "c" and c[1:].isdigit()]
    return a.unionByName(b).groupBy(*keys).agg(*merge())


def place(value: Column, cuts: list[float]) -> Column:
    """How many of the sorted cuts are below a value: by halving, or with many cuts in two steps over literal arrays."""
    if len(cuts) > CHAIN:
        edges, coarse = F.array(*map(F.lit, cuts)), F.array(*map(F.lit, cuts[STEP - 1 :: STEP]))
        ahead = F.array_size(F.filter(coarse, lambda c: c < value)) * STEP
        return ahead + F.array_size(F.filter(F.slice(edges, ahead + 1, F.lit(STEP)), lambda c: c < value))

    def between(first: int, last: int) -> Column:
        if first == last:
            return F.lit(first)
        middle = (first + last) // 2
        return F.when(value <= F.lit(cuts[middle]), between(first, middle)).otherwise(between(middle + 1, last))

    return between(0, len(cuts))


@dataclass(frozen=True)
class Grid:
    """Cells that serve several catalogs of one dataset, and all supports and modes, by one scan of its rows: numbers are cut wherever a tree cuts them,
    and categorical values are the catalogs' items (all catalogs have the same ones). The cells of a search are an aggregate over these."""

    catalogs: list[Catalog]
    cuts: dict[int, list[float]]
    cells: DataFrame

    @classmethod
    def of(cls, df: DataFrame, catalogs: list[Catalog], o: str = "o") -> Grid:
        first, cuts, code = catalogs[0], {}, {}
        for a, attribute in enumerate(first.attributes):
            if any(c.attributes[a].levels != attribute.levels or c.totals != first.totals for c in catalogs):
                raise ValueError("catalogs of different data")
            if attribute.kind != "numeric":
                if any({(i.depth, i.value) for i in c.of(a)} != {(i.depth, i.value) for i in first.of(a)} for c in catalogs):
                    raise ValueError(f"{attribute.name}: the catalogs hold different values")
                code[f"c{a}"] = leaf_code(first, a, {i.item_id: i.item_id for i in first.of(a)})
                continue
            cuts[a] = sorted({i.hi for c in catalogs for i in c.of(a) if i.is_leaf and i.hi is not None})
            value = F.expr(attribute.levels[0]).cast("double")
            code[f"c{a}"] = F.when(value.isNotNull() & ~F.isnan(value), place(value, cuts[a])).otherwise(F.lit(len(cuts[a]) + 1))
        own = df.withColumn("_o", whole(df, o, first.totals.digits)).withColumns(code)
        return cls(catalogs, cuts, cut(own.groupBy(*codes(first)).agg(*accumulate("_o", wide(df, o)))))

    def items(self, k: int, a: int) -> list[int | None]:
        """The finest item of catalog ``k`` at each code of attribute ``a``."""
        own = self.catalogs[k].of(a)
        if a in self.cuts:
            leaves = [i for i in own if i.is_leaf and i.kind != "missing"]
            inside = lambda i, v: (i.lo is None or v > i.lo) and (i.hi is None or v <= i.hi)
            gone = next((i.item_id for i in own if i.kind == "missing"), None)
            return [next((i.item_id for i in leaves if inside(i, v)), None) for v in (*self.cuts[a], float("inf"))] + [gone]
        ids = {(i.depth, i.value): i.item_id for i in own}
        out: list[int | None] = [None] * (1 + max((i.item_id for i in self.catalogs[0].of(a)), default=0))
        for i in self.catalogs[0].of(a):
            out[i.item_id] = ids[i.depth, i.value]
        return out

    def under(self, k: int, kept: set[int], roll_up: bool = True, held: bool = True) -> DataFrame:
        """What ``build`` makes of the rows under catalog ``k``; checkpointed unless it is to be read just once."""
        c = self.catalogs[k]
        to = lambda i: c.nearest(i, kept) if roll_up else i if i in kept else None
        code = {f"c{a}": F.get(literal_array(map(to, self.items(k, a))), F.col(f"c{a}")) for a in range(len(c.attributes))}
        out = self.cells.withColumns(code).groupBy(*codes(c)).agg(*merge())
        return cut(out) if held else out
