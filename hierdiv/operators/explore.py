"""Exploration: base (leaf items), hierarchical (items of all levels), and with polarity pruning."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut
from ..spec import least_count
from . import cells as cell_ops
from .items import Catalog
from .measures import evaluate
from .mining import STRATEGIES, Problem, choose


@dataclass
class Exploration:
    """Patterns (with measures) and what made them."""

    patterns: DataFrame
    catalog: Catalog
    kept: set[int]
    strategy: str


def _mine(cells: DataFrame, catalog: Catalog, kept: set[int], leaves_only: bool, support: float, max_len, strategy: str, signs: dict[int, int] | None = None):
    frequent = catalog.frequent(support) | kept
    paths = {i: [i] for i in kept} if leaves_only else catalog.generalisations(kept, frequent)
    by_attr = [{i.item_id for i in catalog.of(a) if i.item_id in kept} for a in range(len(catalog.attributes))]
    found = cells.count() if strategy == "auto" else None
    problem = Problem(paths, by_attr, least_count(support, catalog.totals.cnt), catalog.totals, max_len, signs or {}, found)
    strategy = choose(problem, found) if strategy == "auto" else strategy
    return STRATEGIES[strategy](cells, problem), strategy


def mine_cells(cells: DataFrame, catalog: Catalog, support: float, max_len=None, strategy: str = "auto", scale: float = 1.0, kept=None, leaves_only=False) -> Exploration:
    kept = catalog.frequent(support, leaves_only) if kept is None else kept
    found, strategy = _mine(cells, catalog, kept, leaves_only, support, max_len, strategy)
    return Exploration(evaluate(found, catalog, scale), catalog, kept, strategy)


def explore(df: DataFrame, catalog: Catalog, support: float, o: str = "o", max_len=None, strategy: str = "auto", direction: str = "complete", scope: str = "tree", scale: float = 1.0) -> Exploration:
    """Hierarchical exploration. ``direction``: complete, or pruned to ``positive``, ``negative`` or ``both`` polarities."""
    cells = prepared_cells(df, catalog, support, o)
    if direction == "complete":
        return mine_cells(cells, catalog, support, max_len, strategy, scale)
    return pruned(cells, catalog, support, direction, scope, max_len, strategy, scale)


def explore_base(df: DataFrame, catalog: Catalog, support: float, o: str = "o", max_len=None, strategy: str = "auto", scale: float = 1.0) -> Exploration:
    """The explorer without hierarchies: leaf items only, an infrequent leaf isn't rolled up."""
    kept = catalog.frequent(support, leaves_only=True)
    cells = cut(cell_ops.build(df, catalog, kept, o, roll_up=False))
    return mine_cells(cells, catalog, support, max_len, strategy, scale, kept, leaves_only=True)


def polarity_kept(catalog: Catalog, support: float, sign: int, scope: str = "tree") -> set[int]:
    """Items for a search of one sign: tree items (or all, by scope) of the other sign go; items without divergence stay."""
    return {i for i in catalog.frequent(support) if scope == "tree" and catalog[i].kind not in ("range", "missing") or catalog.polarity(i) * sign >= 0}


def pruned(cells: DataFrame, catalog: Catalog, support: float, direction: str = "both", scope: str = "tree", max_len=None, strategy: str = "auto", scale: float = 1.0) -> Exploration:
    """A search of one sign, or of both in one pass: patterns of which no two items have opposite signs, counted from the same cells."""
    signs: dict[int, int] = {}
    if direction == "both":
        kept = catalog.frequent(support)
        signs = {i: s for i in kept if (scope != "tree" or catalog[i].kind in ("range", "missing")) and (s := catalog.polarity(i))}
    else:
        kept = polarity_kept(catalog, support, {"positive": 1, "negative": -1}[direction], scope)
    found, used = _mine(cells, catalog, kept, False, support, max_len, strategy, signs)
    return Exploration(evaluate(found, catalog, scale), catalog, kept, used)


def prepared_cells(df: DataFrame, catalog: Catalog, support: float, o: str = "o") -> DataFrame:
    """Cells for all explorations at this support or a larger one, checkpointed."""
    return cut(cell_ops.build(df, catalog, catalog.frequent(support), o))


def compare(full: DataFrame, part: DataFrame) -> DataFrame:
    """Patterns of two explorations side by side: which has it and both divergences."""
    side = lambda p, name: p.select("items", F.col("key").alias(f"_{name}"), F.col("divergence").alias(f"d_{name}"))
    both = side(full, "full").join(side(part, "part"), "items", "full")
    return both.select("items", F.coalesce("_full", "_part").alias("key"), "d_full", "d_part")
