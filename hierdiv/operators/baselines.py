"""Baseline searches: effect-size search, weighted-score search, joint-tree leaves, brute force."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.outcomes import accumulate, whole, wide
from ..functions.stats import welch_p
from ..session import cut
from ..spec import least_count
from .items import Catalog
from .measures import effect_size, evaluate, slice_score, value, welch_dof, welch_t
from .mining import ACC, items_of_cells, merge


def _cell_items(cells: DataFrame, catalog: Catalog, paths, by_attr):
    numbered = cut(cells.withColumn("cell", F.monotonically_increasing_id()))
    return numbered.select("cell", *ACC), cut(items_of_cells(numbered, paths, by_attr))


def _setup(catalog: Catalog, support: float, leaves_only: bool):
    kept = catalog.frequent(support, leaves_only)
    paths = {i: [i] for i in kept} if leaves_only else catalog.generalisations(kept)
    return kept, paths, [{i.item_id for i in catalog.of(a) if i.item_id in kept} for a in range(len(catalog.attributes))]


def effect_size_search(cells: DataFrame, catalog: Catalog, threshold: float = 0.4, k: int = 5, alpha: float = 0.05, max_len: int = 3, leaves_only: bool = True, invest: float | None = None) -> DataFrame:
    """Slices by length; one whose effect size reaches the threshold and whose mean is significantly larger than its
    complement's is reported and not expanded; the search ends with the length that brings k. There is no support bound.

    Within a length the largest effect, then size, comes first. ``invest``: a starting budget that tests spend and findings earn back, in that order
    (alpha-investing), in place of a fixed level; candidates over the threshold of one length are brought to the driver for it."""
    t = catalog.totals
    _, paths, by_attr = _setup(catalog, 0.0, leaves_only)
    sums, cell_items = _cell_items(cells, catalog, paths, by_attr)
    occurrences = cell_items.select("cell", F.array("item").alias("items"), F.col("attr").alias("last"))
    found, count, wealth = None, 0, invest
    for length in range(1, min(max_len, len(by_attr)) + 1):
        scored = occurrences.join(sums, "cell").groupBy("items").agg(*merge())
        scored = scored.withColumn("effect", effect_size(t)).withColumn("t", welch_t(t, "complement")).withColumn("dof", welch_dof(t, "complement"))
        over = cut(scored.where(F.round("effect", 9) >= threshold).withColumn("p", welch_p("t", "dof") / 2).orderBy(F.desc(F.round("effect", 9)), F.desc("cnt"), F.array_join(F.col("items").cast("array<string>"), ",")))
        if wealth is None:
            hits = over.where(F.col("p") <= alpha)
        else:
            passed = []
            for r in over.select("items", "p").toLocalIterator():  # one length's candidates over the threshold
                level = wealth / 2
                if level <= 1e-12:
                    break
                if r["p"] <= level:
                    passed.append(tuple(r["items"]))
                    wealth += alpha
                else:
                    wealth -= level / (1 - level)
            hits = over.where(F.array_join(F.col("items").cast("array<string>"), ",").isin([",".join(map(str, p)) for p in passed])) if passed else over.where(F.lit(False))
        hits = cut(hits.withColumn("found_at", F.lit(length)))
        found = hits if found is None else found.union(hits)
        count += hits.count()
        if count >= k or length == min(max_len, len(by_attr)):
            break
        alive = occurrences.join(hits.select("items"), "items", "left_anti")
        more = cell_items.withColumnRenamed("attr", "next")
        grown = alive.join(more, "cell").where("next > last").select("cell", F.concat("items", F.array("item")).alias("items"), F.col("next").alias("last"))
        # Nor below a reported slice by another order of its items: of a candidate's parts with one item less, none may be a hit. Shorter hits
        # had their candidates dropped at their length, so parts of that one length are enough; candidates are compared, not occurrences.
        candidates = grown.select("items").distinct()
        parts = candidates.select("items", F.explode("items").alias("_less")).select("items", F.filter("items", lambda i: i != F.col("_less")).alias("part"))
        below = parts.join(hits.select(F.col("items").alias("part")), "part", "left_semi").select("items").distinct()
        occurrences = cut(grown.join(below, "items", "left_anti"))
    top = found.orderBy("found_at", F.desc(F.round("effect", 9)), F.desc("cnt"), F.array_join(F.col("items").cast("array<string>"), ",")).limit(k)
    return evaluate(top, catalog).drop("t").join(top.select("items", "effect", "t", "p", "found_at"), "items")


def score_search(cells: DataFrame, catalog: Catalog, alpha: float, support: float, k: int = 1, max_len: int = 3, leaves_only: bool = True, bound: bool = True) -> DataFrame:
    """Top k slices by weighted score above a support, length by length. A slice can't have more rows or errors than any of its
    parts; where even those give no positive score, or none above the k-th so far, it isn't counted (``bound``)."""
    t = catalog.totals
    least = least_count(support, t.cnt)
    _, paths, by_attr = _setup(catalog, support, leaves_only)
    sums, cell_items = _cell_items(cells, catalog, paths, by_attr)
    occurrences = cell_items.select("cell", F.array("item").alias("items"), F.col("attr").alias("last"))
    found = None
    for length in range(1, min(max_len, len(by_attr)) + 1):
        counted = cut(occurrences.join(sums, "cell").groupBy("items").agg(*merge()).where(F.col("cnt") >= least))
        found = counted if found is None else cut(found.union(counted))
        if length == min(max_len, len(by_attr)) or counted.isEmpty():
            break
        best = [r["score"] for r in found.withColumn("score", slice_score(t, alpha)).select("score").orderBy(F.desc("score")).limit(k).collect()]
        floor = best[-1] if len(best) == k else float("-inf")
        # The best score of any extension: its errors at most the part's, its size between the least count and the part's. For
        # a fixed error sum the score rises or falls with size, so the ends bound it; the mean is at most 1 for a boolean outcome.
        mean = F.col("o_sum").cast("double") / F.lit(least)
        top_mean = F.least(mean, F.lit(1.0)) if t.o_sum == t.o_sq else mean
        ahead = F.lit(alpha) * (top_mean / F.lit(t.value) - 1) - F.lit(1 - alpha) * (F.lit(t.cnt) / F.col("cnt") - 1)
        alive = counted.where(F.round(ahead, 12) >= F.lit(floor)) if bound else counted
        more = cell_items.withColumnRenamed("attr", "next")
        grown = occurrences.join(alive.select("items"), "items", "left_semi").join(more, "cell").where("next > last")
        occurrences = cut(grown.select("cell", F.concat("items", F.array("item")).alias("items"), F.col("next").alias("last")))
    scored = found.withColumn("score", slice_score(t, alpha)).withColumn("error", value())
    top = scored.orderBy(F.desc(F.round("score", 9)), F.array_join(F.col("items").cast("array<string>"), ",")).limit(k)
    return evaluate(top, catalog).join(top.select("items", "score", "error"), "items")


def brute_force(df: DataFrame, catalog: Catalog, support: float, o: str = "o", max_len: int = 3) -> DataFrame:
    """Every combination of items as a predicate, for small data: one scan with a conditional aggregate for each."""
    from .items import range_predicate

    least = least_count(support, catalog.totals.cnt)

    def hit(i):
        item = catalog[i]
        column = F.expr(catalog.attributes[item.attr_id].levels[item.depth])
        return range_predicate(column.cast("double"), item.lo, item.hi) if item.kind == "range" else column.cast("string") == item.value

    single = [i.item_id for i in catalog.items if i.kind not in ("root", "missing")]
    out = None
    for length in range(1, max_len + 1):
        sets = [c for c in combinations(single, length) if len({catalog[i].attr_id for i in c}) == length]
        for at in range(0, len(sets), 200):
            part = sets[at : at + 200]
            hits = F.array(*(F.when(sum((hit(i).cast("int") for i in c), F.lit(0)) == length, F.lit(k)) for k, c in enumerate(part)))
            names = F.array(*(F.array(*map(F.lit, c)) for c in part))
            rows = df.select(F.explode(F.array_compact(hits)).alias("k"), whole(df, o, catalog.totals.digits).alias("o")).groupBy("k").agg(*accumulate("o", wide(df, o)))
            rows = rows.where(F.col("cnt") >= least).select(F.get(names, F.col("k")).alias("items"), *ACC)
            out = rows if out is None else out.union(rows)
    return evaluate(out, catalog)
