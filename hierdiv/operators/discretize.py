"""Discretization: split gains, greedy trees, and the unsupervised and manual baselines.

A node of rows S is cut at value a into S1 (up to a) and S2 (above), both with support at least s_t of the whole
data. The cut of largest gain is taken, the least value on ties (gains rounded to 12 places), and splitting goes on
until no cut is admissible; a gain of zero doesn't stop it. A side without any defined outcome makes a cut inadmissible.
"""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from ..spec import Attribute, least_count
from ..functions.outcomes import accumulate, digits_of, merge, whole, wide
from .histogram import TASK_BINS, grids, histogram, on_grid, prefix_sums, profile, two_level_prefix
from .items import Catalog, Item, Totals, acc_of, range_label, totals_of

CRITERIA = ("divergence", "entropy", "entropy_defined", "variance")
#: Values of categorical attributes that a catalog may hold; beyond it a least support must be given.
MOST_VALUES = 1 << 16


def entropy(k_pos, k_all) -> Column:
    """Entropy in nats of a boolean outcome from its positive and its defined count; 0 where it is pure."""
    p = F.try_divide(k_pos, k_all)
    return F.when((p <= 0) | (p >= 1), F.lit(0.0)).otherwise(-(p * F.log(p)) - (1 - p) * F.log(1 - p))


def gain(criterion: str, total: int) -> Column:
    """Gain of each cut, over the columns of ``prefix_sums``."""
    n, d, s = F.col("t_cnt"), F.col("t_n_def"), F.col("t_o_sum")
    n1, d1, s1 = F.col("l_cnt"), F.col("l_n_def"), F.col("l_o_sum")
    n2, d2, s2 = n - n1, d - d1, (s - s1).cast("double")
    s, s1 = s.cast("double"), s1.cast("double")
    f, f1, f2 = F.try_divide(s, d), F.try_divide(s1, d1), F.try_divide(s2, d2)
    if criterion == "divergence":
        return n1 / F.lit(total) * F.abs(f1 - f) + n2 / F.lit(total) * F.abs(f2 - f)
    if criterion in ("entropy", "entropy_defined"):
        w, w1, w2 = (n, n1, n2) if criterion == "entropy" else (d, d1, d2)
        return w / F.lit(total) * entropy(s, d) - w1 / F.lit(total) * entropy(s1, d1) - w2 / F.lit(total) * entropy(s2, d2)
    if criterion == "variance":
        return (d1 * f1 * f1 + d2 * f2 * f2 - d * f * f) / F.lit(total)
    raise ValueError(f"criterion {criterion!r} is none of {CRITERIA}")


def candidates(hist: DataFrame, keys: list[str], total: int, least: int, criterion: str) -> DataFrame:
    """All admissible cuts with their gain."""
    sums = prefix_sums(hist, keys)
    fits = (F.col("l_cnt") >= least) & (F.col("t_cnt") - F.col("l_cnt") >= least) & (F.col("l_n_def") > 0) & (F.col("t_n_def") > F.col("l_n_def"))
    return sums.where(fits).withColumn("gain", F.round(gain(criterion, total), 12))


def best_split(hist: DataFrame, keys: list[str], total: int, least: int, criterion: str = "divergence") -> DataFrame:
    order = Window.partitionBy(*keys).orderBy(F.desc("gain"), "v")
    return candidates(hist, keys, total, least, criterion).withColumn("_r", F.row_number().over(order)).where("_r = 1").drop("_r")


def _grow(values, counts, total, least, criterion, max_depth, min_gain, max_leaves):
    """Nodes of one attribute's tree, parents first: (node, parent, level, lo, hi, first, last, split, gain). ``counts``: running
    sums of rows, of defined outcomes, and of outcomes in limbs."""
    import numpy as np

    def h(k, n):
        p = np.divide(k, n, out=np.zeros_like(k, dtype=float), where=n > 0)
        inner = (p > 0) & (p < 1)
        q = np.where(inner, p, 0.5)
        return np.where(inner, -q * np.log(q) - (1 - q) * np.log(1 - q), 0.0)

    rows, defined, outcome = counts
    span = lambda a, b: sum((c[b] - c[a]).astype(float) * 2.0 ** (32 * i) for i, c in enumerate(outcome))
    nodes, queue = [], [(None, 0, None, None, 0, len(values))]
    while queue:
        parent, level, lo, hi, a, b = queue.pop(0)
        me, best = len(nodes), None
        if b - a > 1 and (max_depth is None or level < max_depth) and (max_leaves is None or len(nodes) - len({n[1] for n in nodes}) + 1 + len(queue) < max_leaves):
            n, d, s = float(rows[b] - rows[a]), float(defined[b] - defined[a]), float(span(np.array([a]), np.array([b]))[0])
            # Cuts with enough rows on both sides are one range of places.
            first, last = np.searchsorted(rows, rows[a] + least, "left"), np.searchsorted(rows, rows[b] - least, "right")
            at = np.arange(max(first, a + 1), min(last, b))
            n1, d1, s1 = (rows[at] - rows[a]).astype(float), (defined[at] - defined[a]).astype(float), span(np.full(len(at), a), at)
            n2, d2, s2 = n - n1, d - d1, s - s1
            fits = (d1 > 0) & (d2 > 0)
            if fits.any():
                f1 = np.divide(s1, d1, out=np.zeros_like(s1), where=d1 > 0)
                f2 = np.divide(s2, d2, out=np.zeros_like(s2), where=d2 > 0)
                f = s / d
                if criterion == "divergence":
                    g = n1 / total * np.abs(f1 - f) + n2 / total * np.abs(f2 - f)
                elif criterion == "variance":
                    g = (d1 * f1 * f1 + d2 * f2 * f2 - d * f * f) / total
                else:
                    w, w1, w2 = (n, n1, n2) if criterion == "entropy" else (d, d1, d2)
                    g = w / total * h(np.array([s]), np.array([d]))[0] - w1 / total * h(s1, d1) - w2 / total * h(s2, d2)
                g = np.where(fits, np.round(g, 12), -np.inf)
                top = int(g.argmax())
                if min_gain is None or g[top] >= min_gain:
                    best = (int(at[top]), float(g[top]))
        split = None if best is None else float(values[best[0] - 1])
        nodes.append((me, parent, level, lo, hi, a, b, split, None if best is None else best[1]))
        if best is not None:
            queue += [(me, level + 1, lo, split, a, best[0]), (me, level + 1, split, hi, best[0], b)]
    return nodes


_NODES = "setting int, attr_id int, node int, parent int, level int, lo double, hi double, cnt long, n_def long, o_sum decimal(38,0), o_sq decimal(38,0), split_at double, gain double"


def grow_trees(hist: DataFrame, total: int, settings: list[tuple[dict[int, int], str]], max_depth=None, min_gain=None, max_leaves=None) -> DataFrame:
    """Trees of all attributes and settings (least counts, criterion), one task for each attribute's histogram; no driver round in between."""

    def grow(key, table):
        from decimal import Decimal

        import numpy as np
        import pyarrow as pa

        from .arrays import limbs

        table = table.sort_by("v")
        upto = lambda parts: [np.concatenate([[0], np.cumsum(p)]) for p in parts]
        (rows,), (defined,) = upto(limbs(table.column("cnt"), 1)), upto(limbs(table.column("n_def"), 1))
        outcome = upto(limbs(table.column("o_sum"), 4 if pa.types.is_decimal(table.schema.field("o_sum").type) else 1))
        squares = upto(limbs(table.column("o_sq"), 4))
        attr = key[0].as_py()
        whole = lambda parts, a, b: Decimal(sum(int(c[b] - c[a]) << (32 * i) for i, c in enumerate(parts)))
        values = table.column("v").to_numpy()
        out = [
            (k, attr, me, parent, level, lo, hi, int(rows[b] - rows[a]), int(defined[b] - defined[a]), whole(outcome, a, b), whole(squares, a, b), split, g)
            for k, (least, criterion) in enumerate(settings)
            for me, parent, level, lo, hi, a, b, split, g in _grow(values, (rows, defined, outcome), total, least[attr], criterion, max_depth, min_gain, max_leaves)
        ]
        kinds = {"int": pa.int32(), "double": pa.float64(), "long": pa.int64(), "decimal(38,0)": pa.decimal128(38, 0)}
        fields = [f.split() for f in _NODES.split(", ")]
        return pa.table([pa.array([r[i] for r in out], kinds[kind]) for i, (_, kind) in enumerate(fields)], names=[name for name, _ in fields])

    return hist.select("attr_id", "v", "cnt", "n_def", "o_sum", "o_sq").groupBy("attr_id").applyInArrow(grow, _NODES)


def grow_levels(hist: DataFrame, total: int, least: int, criterion: str = "divergence", max_depth: int = 64) -> DataFrame:
    """The same trees in DataFrame operations, a level a round: (attr_id, level, lo, hi, cnt, split_at, gain). For histograms
    too large for a task; each round is one window and ends with a checkpoint."""
    held = cut(hist.withColumn("lo", F.lit(None).cast("double")).withColumn("hi", F.lit(None).cast("double")))
    out, keys = None, ["attr_id", "lo", "hi"]
    for level in range(max_depth + 1):
        nodes = held.groupBy(*keys).agg(F.sum("cnt").alias("cnt"))
        best = best_split(held, keys, total, least, criterion).select(F.col("attr_id").alias("_a"), F.col("lo").alias("_lo"), F.col("hi").alias("_hi"), F.col("v").alias("split_at"), "gain")
        match = (F.col("attr_id") == F.col("_a")) & F.col("lo").eqNullSafe(F.col("_lo")) & F.col("hi").eqNullSafe(F.col("_hi"))
        here = cut(nodes.join(best, match, "left").select("attr_id", F.lit(level).alias("level"), "lo", "hi", "cnt", "split_at", "gain"))
        out = here if out is None else out.union(here)
        if here.where("split_at IS NOT NULL").isEmpty():
            break
        split = F.broadcast(here.where("split_at IS NOT NULL").select(F.col("attr_id").alias("_a"), F.col("lo").alias("_lo"), F.col("hi").alias("_hi"), "split_at"))  # at most 1/s_t rows an attribute
        left = F.col("v") <= F.col("split_at")
        held = cut(held.join(split, match).select("attr_id", "v", "cnt", "n_def", "o_sum", "o_sq", F.when(left, F.col("lo")).otherwise(F.col("split_at")).alias("lo"), F.when(left, F.col("split_at")).otherwise(F.col("hi")).alias("hi")))
    return out


def _number(x: int) -> Column:
    return F.lit(x) if abs(x) < 1 << 62 else F.lit(Decimal(x))


def grow_spread(hist: DataFrame, total: int, least: dict[int, int], criterion: str, max_depth=None, min_gain=None, max_leaves=None) -> list[dict]:
    """The same trees and columns as of ``grow_trees``, for histograms too large for a task: running sums are taken once, and a level's
    best cuts are one aggregate over them. The driver holds the nodes, at most 2/s_t an attribute."""
    hist = cut(hist)
    sums = cut(two_level_prefix(hist))
    names = ("cnt", "n_def", "o_sum")
    out: list[dict] = []
    roots = sums.groupBy("attr_id").agg(*(F.max(f"t_{c}").alias(c) for c in names)).collect()
    level = {r["attr_id"]: [(None, None, None, (0, 0, 0), tuple(int(r[c]) for c in names))] for r in roots}  # parent, lo, hi, sums before and within
    nodes: dict[int, list[dict]] = {a: [] for a in level}
    depth = 0
    while any(level.values()):
        best = {}
        if max_depth is None or depth < max_depth:
            parts = []
            for a, own in level.items():
                for k, (_, lo, hi, before, within) in enumerate(own):
                    inside = (F.col("attr_id") == a) & (F.lit(True) if lo is None else F.col("v") > lo) & (F.lit(True) if hi is None else F.col("v") <= hi)
                    here = [F.lit(a).alias("a"), F.lit(k).alias("k"), *((F.col(f"l_{c}") - _number(x)).alias(f"l_{c}") for c, x in zip(names, before, strict=True)), *(_number(x).alias(f"t_{c}") for c, x in zip(names, within, strict=True)), F.lit(least[a]).alias("least"), F.col("v")]
                    parts.append(F.when(inside, F.struct(*here)))
            fits = (F.col("l_cnt") >= F.col("least")) & (F.col("t_cnt") - F.col("l_cnt") >= F.col("least")) & (F.col("l_n_def") > 0) & (F.col("t_n_def") > F.col("l_n_def"))
            found = sums.select(F.coalesce(*parts).alias("c")).where("c IS NOT NULL").select("c.*").where(fits).withColumn("gain", F.round(gain(criterion, total), 12))
            top = F.max(F.struct("gain", (-F.col("v")).alias("minus"), *(f"l_{c}" for c in names))).alias("top")
            best = {(r["a"], r["k"]): r["top"] for r in found.groupBy("a", "k").agg(top).collect()}
        below = {}
        for a, own in level.items():
            mine, fresh = nodes[a], []
            for k, (parent, lo, hi, before, within) in enumerate(own):
                top, me = best.get((a, k)), len(mine)
                if max_leaves is not None and len(mine) - len({n["parent"] for n in mine}) + 1 + len(own) - k - 1 + len(fresh) >= max_leaves or top is not None and min_gain is not None and top["gain"] < min_gain:
                    top = None
                split = None if top is None else 0.0 - top["minus"]
                mine.append({"attr_id": a, "node": me, "parent": parent, "level": depth, "lo": lo, "hi": hi, "split_at": split, "gain": None if top is None else top["gain"]})
                if top is not None:
                    left = tuple(int(top[f"l_{c}"]) for c in names)
                    middle, right = tuple(x + y for x, y in zip(before, left, strict=True)), tuple(x - y for x, y in zip(within, left, strict=True))
                    fresh += [(me, lo, split, before, left), (me, split, hi, middle, right)]
            below[a] = fresh
        level, depth = below, depth + 1
    place = F.lit(None).cast("int")
    for a, mine in nodes.items():
        cuts = F.array(*map(F.lit, sorted(n["split_at"] for n in mine if n["split_at"] is not None))).cast("array<double>")
        place = F.when(F.col("attr_id") == a, F.array_size(F.filter(cuts, lambda c: c < F.col("v")))).otherwise(place)
    fields = (*names, "o_sq")
    leaf = {(r["attr_id"], r["_leaf"]): r for r in hist.groupBy("attr_id", place.alias("_leaf")).agg(*(F.sum(c).alias(c) for c in fields)).collect()}
    for a, mine in nodes.items():
        inner = {n["parent"] for n in mine}
        ends = sorted((n for n in mine if n["node"] not in inner), key=lambda n: (n["lo"] is not None, n["lo"] or 0.0))
        for k, n in enumerate(ends):
            n.update({c: leaf[a, k][c] for c in fields})
        for n in reversed(mine):
            if n["node"] in inner:
                n.update({c: sum(x[c] for x in mine if x["parent"] == n["node"]) for c in fields})
        out += mine
    return out


def _check(df: DataFrame, criterion: str, o: str, totals: Totals) -> None:
    if criterion not in CRITERIA:
        raise ValueError(f"criterion {criterion!r} is none of {CRITERIA}")
    if criterion.startswith("entropy") and (totals.o_sum != totals.o_sq or not 0 <= totals.o_sum <= totals.n_def):
        raise ValueError("the entropy criterion needs a boolean outcome")
    if not totals.n_def:
        raise ValueError("no row has a defined outcome")


def discretize(
    df: DataFrame, attributes: list[Attribute], tree_support=0.1, criterion: str = "divergence", min_support: float = 0.0, o: str = "o",
    max_depth=None, min_gain=None, max_leaves=None, null_policy: str = "item", max_bins: int | None = None,
    task_bins: int = TASK_BINS, on_conflict: str = "error", hist: DataFrame | None = None,
) -> Catalog:
    """The catalog of a dataset: a tree for each numeric attribute, and for each categorical one the values of all its
    levels with support ``min_support`` at least (others cannot be in a frequent pattern). Rows are read once, into a histogram of all attributes.
    Trees are exact, grown in a task or, with more than ``task_bins`` values, spread; only with ``max_bins`` are attributes with more values than
    that cut to a grid of quantiles, which needs a scan of its own, as the unit of a floating outcome does.

    A value must have one parent in the next level. Where rows say otherwise, ``on_conflict`` 'error' raises ValueError and 'split' names each value of that
    attribute within its parents (``Attribute.nested``). ``hist``: the rows' ``profile`` where it is held already, as for several trees of the same rows."""
    setting = (tree_support, criterion)
    return discretize_each(df, attributes, [setting], min_support, o, max_depth, min_gain, max_leaves, null_policy, max_bins, task_bins, on_conflict, hist)[0]


def discretize_each(
    df: DataFrame, attributes: list[Attribute], settings: list[tuple], min_support: float = 0.0, o: str = "o", max_depth=None, min_gain=None, max_leaves=None,
    null_policy: str = "item", max_bins: int | None = None, task_bins: int = TASK_BINS, on_conflict: str = "error", hist: DataFrame | None = None,
) -> list[Catalog]:
    """The catalogs of several settings (support of trees, criterion), as ``discretize`` makes each, with the histogram read as often as for one."""
    digits = digits_of(df, o)
    numeric = [(i, a.levels[0]) for i, a in enumerate(attributes) if a.kind == "numeric"]
    if hist is None:
        hist = cut(profile(df, attributes, o, digits, grids(df, numeric, max_bins) if max_bins is not None else None))
    per = hist.groupBy("attr_id").agg(*merge(), F.count("v").alias("bins")).collect()  # a row an attribute
    totals = acc_of(per[0], digits) if per else Totals(0, 0, 0, 0, digits)
    for _, criterion in settings:
        _check(df, criterion, o, totals)
    share = lambda of, a: of.get(a, 0.1) if isinstance(of, dict) else of
    hows = [({i: least_count(share(of, attributes[i].name), totals.cnt) for i, _ in numeric}, criterion) for of, criterion in settings]
    trees: list[dict[int, list]] = [{} for _ in settings]
    missing: list[dict[int, Totals]] = [{} for _ in settings]
    if numeric:
        bins = {r["attr_id"]: r["bins"] for r in per}
        spread = [a for a, _ in numeric if max_bins is None and bins[a] > task_bins]
        alone = [a for a, _ in numeric if a not in spread and bins[a]]
        bounds = (max_depth, min_gain, max_leaves)
        known = hist.where("v IS NOT NULL").drop("lv")
        # As many shuffle partitions as attributes, lest several trees share a task.
        for r in grow_trees(known.where(F.col("attr_id").isin(alone)), totals.cnt, hows, *bounds).collect() if alone else []:  # 2/s_t rows an attribute and setting
            trees[r["setting"]].setdefault(r["attr_id"], []).append(r)
        for k, how in enumerate(hows if spread else []):
            for r in grow_spread(known.where(F.col("attr_id").isin(spread)), totals.cnt, *how, *bounds):
                trees[k].setdefault(r["attr_id"], []).append(r)
        for k, own in enumerate(trees):
            for a, _ in numeric:
                root = acc_of(min(own[a], key=lambda r: r["node"])) if a in own else Totals(0, 0, 0, 0)
                if root.cnt < totals.cnt and null_policy == "item":
                    missing[k][a] = Totals(totals.cnt - root.cnt, totals.n_def - root.n_def, totals.o_sum - root.o_sum, totals.o_sq - root.o_sq)
    attributes, values = category_values(hist, attributes, least_count(min_support, totals.cnt), on_conflict)
    return [build_catalog(attributes, totals, own, values, gone) for own, gone in zip(trees, missing, strict=True)]


def category_values(hist: DataFrame, attributes: list[Attribute], least: int, on_conflict: str = "error") -> tuple[list[Attribute], dict[tuple[int, int], list]]:
    """(attribute, level) -> values with enough rows, each with its parent in the next level; and the attributes, those whose levels aren't
    a hierarchy nested if asked for."""
    out: dict[tuple[int, int], list] = {}
    if all(a.kind == "numeric" for a in attributes):
        return attributes, out
    flat = hist.where("lv IS NOT NULL").select("attr_id", F.posexplode("lv").alias("depth", "value"), "lv", "cnt", "n_def", "o_sum", "o_sq")
    flat = flat.withColumn("parent", F.get("lv", F.col("depth") + 1))
    per = flat.groupBy("attr_id", "depth", "value").agg(*merge(), F.min("parent").alias("parent"), F.max("parent").alias("_last"), F.count("parent").alias("_has"), F.count("*").alias("_all"))
    found = per.where(F.col("cnt") >= least).limit(MOST_VALUES + 1).collect()  # at most 1/s values a level, and never more than this
    if len(found) > MOST_VALUES:
        raise ValueError(f"more than {MOST_VALUES} values of categorical attributes have enough rows: give min_support, the least support that will be explored")
    wrong = {r["attr_id"] for r in found if r["depth"] + 1 < len(attributes[r["attr_id"]].levels) and (r["parent"] != r["_last"] or 0 < r["_has"] < r["_all"])}
    if wrong and on_conflict != "split":
        names = ", ".join(attributes[a].name for a in sorted(wrong))
        raise ValueError(f"{names}: a value has several parents in the next level, so the levels are no hierarchy; use Attribute.nested or on_conflict='split'")
    if wrong:
        part = lambda d: F.coalesce(F.get("lv", F.lit(d)), F.lit("missing"))
        lv = F.col("lv")
        for a in wrong:
            top = len(attributes[a].levels) - 1
            within = [F.concat_ws("/", *(part(e) for e in range(top, d - 1, -1))) for d in range(top)]
            lv = F.when(F.col("attr_id") == a, F.array(*within, F.get("lv", F.lit(top)))).otherwise(lv)
        attributes = [x.nested() if a in wrong else x for a, x in enumerate(attributes)]
        return category_values(hist.withColumn("lv", lv), attributes, least)
    for r in found:
        out.setdefault((r["attr_id"], r["depth"]), []).append(r)
    return attributes, out


def build_catalog(attributes, totals, trees, values, missing=None, include_root: bool = True) -> Catalog:
    items: list[Item] = []
    for a, attribute in enumerate(attributes):
        if attribute.kind == "numeric":
            ids = {}
            nodes = sorted(trees.get(a, []), key=lambda r: r["node"])
            inner = {r["parent"] for r in nodes}
            for r in nodes:
                ids[r["node"]] = len(items)
                root = r["parent"] is None
                items.append(Item(len(items), a, attribute.name, None if root else ids[r["parent"]], r["level"], "root" if root else "range", range_label(attribute.name, r["lo"], r["hi"]),
                                  acc_of(r), r["lo"], r["hi"], None, r["node"] not in inner, 0, r["split_at"], r["gain"]))
            if missing and a in missing:
                items.append(Item(len(items), a, attribute.name, None, 0, "missing", f"{attribute.name}:missing", missing[a]))
            continue
        ids: dict[tuple[int, str | None], int] = {}
        top = len(attribute.levels) - 1
        for d in range(top, -1, -1):
            for r in sorted(values.get((a, d), []), key=lambda r: (r["value"] is not None, r["value"])):
                parent = ids.get((d + 1, r["parent"])) if d < top else None
                ids[d, r["value"]] = len(items)
                name = r["value"] if r["value"] is not None else "missing"
                items.append(Item(len(items), a, attribute.name, parent, top - d, "value" if d == 0 else "group", f"{attribute.name}={name}", acc_of(r), None, None, r["value"], d == 0, d))
    return Catalog(attributes, items, totals)


# --- bins that ignore the outcome ----------------------------------------------------------------


def binned(df: DataFrame, attributes: list[Attribute], cuts: dict[str, list[float]], min_support: float = 0.0, o: str = "o", hist: DataFrame | None = None) -> Catalog:
    """A flat catalog from cut points of numeric attributes (manual, quantile or uniform). ``hist``: the rows' ``profile`` where it is held already."""
    digits = digits_of(df, o)
    held = hist is not None
    hist = profile(df, attributes, o, digits) if hist is None else hist
    totals = acc_of(hist.where("attr_id = 0").agg(*(F.coalesce(x, F.lit(0)).alias(n) for x, n in zip(merge(), ("cnt", "n_def", "o_sum", "o_sq"), strict=True))).first(), digits) if held else totals_of(df, o)
    numeric = [(i, a) for i, a in enumerate(attributes) if a.kind == "numeric"]
    trees: dict[int, list] = {}
    if numeric:

        def code(a: Attribute, v: Column) -> Column:
            return F.when(v.isNotNull() & ~F.isnan(v), sum(((v > c).cast("int") for c in sorted(set(cuts[a.name]))), F.lit(0)))

        if held:
            bin_of = F.coalesce(*(F.when(F.col("attr_id") == i, code(a, F.col("v"))) for i, a in numeric))
            long, sums = hist.withColumn("bin", bin_of), merge()
        else:
            cells = F.explode(F.array(*(F.struct(F.lit(i).alias("attr_id"), code(a, F.expr(a.levels[0]).cast("double")).alias("bin")) for i, a in numeric)))
            long, sums = df.select(cells.alias("c"), whole(df, o, digits).alias("o")).select("c.*", "o"), accumulate("o", wide(df, o))
        for r in long.where("bin IS NOT NULL").groupBy("attr_id", "bin").agg(*sums).orderBy("attr_id", "bin").collect():
            own = sorted(set(cuts[attributes[r["attr_id"]].name]))
            b = r["bin"]
            trees.setdefault(r["attr_id"], []).append(
                {"node": b + 1, "parent": 0, "level": 1, "lo": own[b - 1] if b else None, "hi": own[b] if b < len(own) else None, "split_at": None, "gain": None, **{k: r[k] for k in ("cnt", "n_def", "o_sum", "o_sq")}}
            )
        for a, nodes in trees.items():
            nodes.insert(0, {"node": 0, "parent": None, "level": 0, "lo": None, "hi": None, "split_at": None, "gain": None, **{k: sum(r[k] for r in nodes) for k in ("cnt", "n_def", "o_sum", "o_sq")}})
    attributes, values = category_values(hist, attributes, least_count(min_support, totals.cnt))
    return build_catalog(attributes, totals, trees, values)


def quantile_cuts(df: DataFrame, attributes: list[Attribute], bins: int, exact: bool = True, hist: DataFrame | None = None) -> dict[str, list[float]]:
    """Upper ends of equal-frequency bins: the value at rank ceil(i n / bins). Exact from the value histogram's running counts (of ``hist``, the
    rows' ``profile``, where it is held already)."""
    numeric = [(i, a) for i, a in enumerate(attributes) if a.kind == "numeric"]
    if not exact:
        row = df.agg(*(F.percentile_approx(F.expr(a.levels[0]).cast("double"), [i / bins for i in range(1, bins)], 100_000).alias(a.name) for _, a in numeric)).first()
        return {a.name: sorted(set(row[a.name])) for _, a in numeric}
    hist = histogram(df.withColumn("_one", F.lit(1)), [(i, a.levels[0]) for i, a in numeric], "_one") if hist is None else hist.where("v IS NOT NULL")
    sums = prefix_sums(hist, ["attr_id"])
    marks = F.explode(F.array(*(F.ceil(F.lit(i) * F.col("t_cnt") / F.lit(bins)) for i in range(1, bins)))).alias("rank")
    wanted = sums.select("attr_id", "v", "l_cnt", "t_cnt", F.lag("l_cnt", 1, 0).over(Window.partitionBy("attr_id").orderBy("v")).alias("before")).select("*", marks)
    hits = wanted.where("rank > before AND rank <= l_cnt").select("attr_id", "v").distinct().collect()
    return {a.name: sorted(r["v"] for r in hits if r["attr_id"] == i) for i, a in numeric}


def quantile_cuts_of(hist: DataFrame, attributes: list[Attribute], bins: list[int]) -> dict[int, dict[str, list[float]]]:
    """The exact cuts of several numbers of bins, by one pass over the running counts of the rows' ``profile``."""
    numeric = [(i, a) for i, a in enumerate(attributes) if a.kind == "numeric"]
    reached = lambda k, c: F.least(F.lit(k - 1), F.expr(f"CAST({k} * {c} DIV t_cnt AS INT)"))  # noqa: E731  # how many of the k - 1 ranks are at most c
    upto = Window.partitionBy("attr_id").orderBy("v")
    sums = prefix_sums(hist.where("v IS NOT NULL"), ["attr_id"]).select("attr_id", "v", "l_cnt", "t_cnt", F.lag("l_cnt", 1, 0).over(upto).alias("before"))
    here = F.array_compact(F.array(*(F.when(reached(k, "l_cnt") > reached(k, "before"), F.lit(k)) for k in bins)))
    hits = sums.select("attr_id", "v", F.explode(here).alias("bins")).collect()  # fewer than bins^2 rows an attribute
    return {k: {a.name: sorted(r["v"] for r in hits if r["attr_id"] == i and r["bins"] == k) for i, a in numeric} for k in bins}


def folded(hist: DataFrame, attributes: list[Attribute], cuts: list[dict[str, list[float]]]) -> DataFrame:
    """The profile with numbers raised to the least cut of any of the sets, as all their bins can be summed from; checkpointed."""
    edges = {i: sorted({v for c in cuts for v in c[a.name]}) for i, a in enumerate(attributes) if a.kind == "numeric"}
    v = F.coalesce(*(F.when((F.col("attr_id") == i) & F.col("v").isNotNull(), on_grid(F.col("v"), e)) for i, e in edges.items() if e), F.col("v"))
    return cut(hist.withColumn("v", v).groupBy("attr_id", "v", "lv").agg(*merge()))


def uniform_cuts(df: DataFrame, attributes: list[Attribute], bins: int) -> dict[str, list[float]]:
    numeric = [a for a in attributes if a.kind == "numeric"]
    row = df.agg(*(F.min(F.expr(a.levels[0]).cast("double")).alias(f"lo_{a.name}") for a in numeric), *(F.max(F.expr(a.levels[0]).cast("double")).alias(f"hi_{a.name}") for a in numeric)).first()
    return {a.name: [row[f"lo_{a.name}"] + (row[f"hi_{a.name}"] - row[f"lo_{a.name}"]) * i / bins for i in range(1, bins)] for a in numeric}


def render_tree(catalog: Catalog, attr: str) -> str:
    """The tree of an attribute as indented text."""
    from .items import pretty

    own = [i for i in catalog.items if i.attr == attr]

    def lines(item: Item, depth: int) -> list[str]:
        d = catalog.divergence(item)
        head = f"{'  ' * depth}{pretty(item)}  n={item.acc.cnt}  divergence={'-' if d is None else f'{d:+.4f}'}"
        return [head, *(x for c in own if c.parent_id == item.item_id for x in lines(c, depth + 1))]

    return "\n".join(x for i in own if i.parent_id is None for x in lines(i, 0))


def joint_tree(df: DataFrame, attributes: list[Attribute], tree_support: float = 0.1, criterion: str = "divergence", o: str = "o", max_depth: int = 32) -> list[dict]:
    """One tree over all attributes: a node is cut on the attribute of largest gain (numeric: value at most a; categorical: one
    value against the rest). Levels are rounds of one scan; nodes are bounded by 2/s_t. Ties: attribute order, then least cut or value."""
    totals = totals_of(df, o)
    _check(df, criterion, o, totals)
    sums = accumulate(whole(df, o, totals.digits), wide(df, o))
    least = least_count(tree_support, totals.cnt)
    nodes = [{"node": 0, "parent": None, "level": 0, "tests": (), "acc": totals, "split": None}]
    open_nodes = [0]
    numeric = [(i, a.levels[0]) for i, a in enumerate(attributes) if a.kind == "numeric"]
    categorical = [(i, a.levels[0]) for i, a in enumerate(attributes) if a.kind == "categorical"]

    def place(open_ids) -> Column:
        out = F.lit(None).cast("int")
        for n in open_ids:
            hit = F.lit(True)
            for test in nodes[n]["tests"]:
                hit = hit & F.expr(test)
            out = F.when(hit, F.lit(n)).otherwise(out)
        return out

    while open_nodes and nodes[open_nodes[0]]["level"] < max_depth:
        structs = [F.struct(F.lit(i).alias("attr_id"), F.expr(e).cast("double").alias("v"), F.lit(None).cast("string").alias("value")) for i, e in numeric]
        structs += [F.struct(F.lit(i).alias("attr_id"), F.lit(None).cast("double").alias("v"), F.expr(e).cast("string").alias("value")) for i, e in categorical]
        long = df.withColumn("node", place(open_nodes)).where("node IS NOT NULL").select("node", F.explode(F.array(*structs)).alias("c"), whole(df, o, totals.digits).alias("o")).select("node", "c.*", "o")
        hist = cut(long.groupBy("node", "attr_id", "v", "value").agg(*accumulate("o", wide(df, o))))
        by_value = best_split(hist.where("v IS NOT NULL"), ["node", "attr_id"], totals.cnt, least, criterion).select("node", "attr_id", "v", F.lit(None).cast("string").alias("value"), "gain")
        of_node = Window.partitionBy("node", "attr_id")
        ones = hist.where("value IS NOT NULL").select("node", "attr_id", "value", *(F.col(c).alias(f"l_{c}") for c in ("cnt", "n_def", "o_sum")), *(F.sum(c).over(of_node).alias(f"t_{c}") for c in ("cnt", "n_def", "o_sum")))
        fits = (F.col("l_cnt") >= least) & (F.col("t_cnt") - F.col("l_cnt") >= least) & (F.col("l_n_def") > 0) & (F.col("t_n_def") > F.col("l_n_def"))
        ones = ones.where(fits).select("node", "attr_id", F.lit(None).cast("double").alias("v"), "value", F.round(gain(criterion, totals.cnt), 12).alias("gain"))
        order = Window.partitionBy("node").orderBy(F.desc("gain"), "attr_id", "v", "value")
        chosen = by_value.union(ones).withColumn("_r", F.row_number().over(order)).where("_r = 1").collect()  # a row a node
        fresh = []
        for r in sorted(chosen, key=lambda r: r["node"]):
            e = attributes[r["attr_id"]].levels[0]
            if r["v"] is not None:
                tests = (f"({e}) <= {r['v']!r}D", f"({e}) > {r['v']!r}D")
            else:
                quoted = r["value"].replace("\\", "\\\\").replace("'", "\\'")
                tests = (f"CAST({e} AS STRING) = '{quoted}'", f"CAST({e} AS STRING) <> '{quoted}'")
            nodes[r["node"]]["split"] = (attributes[r["attr_id"]].name, r["v"] if r["v"] is not None else r["value"], r["gain"])
            for t in tests:
                nodes.append({"node": len(nodes), "parent": r["node"], "level": nodes[r["node"]]["level"] + 1, "tests": (*nodes[r["node"]]["tests"], t), "acc": None, "split": None})
                fresh.append(len(nodes) - 1)
        if fresh:
            placed = df.withColumn("node", place(fresh)).where("node IS NOT NULL").groupBy("node").agg(*sums).collect()
            for r in placed:
                nodes[r["node"]]["acc"] = acc_of(r, totals.digits)
        open_nodes = fresh
    return nodes
