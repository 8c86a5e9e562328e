"""Queries of baselines, workloads and experiments."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines, discretize, measures
from ..operators import cells as cell_ops
from ..operators import explore as ex
from ..session import cut
from .held import memo

from . import oracles as sql
from .queries_core import (
    _CUT_SQL, _CUTS, NUM_SCR, REP, SCR, base_patterns, catalog, patterns, prepared, profiled, pruned_patterns, quantile_sql, uniform_sql, verdict,
)
from .workloads import ALL, BANK, CONTAMINATION, CONVERSATIONS, DOCUMENTS, EMBEDDINGS, EVENTS, ORDERS, PAGES, PEAK, REVENUE, SCREENING, Workload, generated, rows

Q: dict = {}
O: dict[str, str] = {}


def query(key: str, oracle: str | None = None):
    def put(f):
        Q[key] = f
        if oracle is not None:
            O[key] = oracle
        return f

    return put


# --- baselines ------------------------------------------------------------------------------------


def binned_patterns(spark, d, w: Workload, cuts, s, max_len=3) -> DataFrame:
    c = discretize.binned(rows(spark, d, w), list(w.attributes), cuts(rows(spark, d, w), list(w.attributes)), min(0.01, s))
    return ex.explore_base(rows(spark, d, w), c, s, max_len=max_len).patterns


query("base_manual", sql.explored(NUM_SCR, 0.1, 0.05, 3, leaves=True, bins=_CUT_SQL) + REP)(lambda spark, d: measures.reported(binned_patterns(spark, d, NUM_SCR, lambda df, a: _CUTS, 0.05)))
query("base_uniform", sql.explored(PEAK, 0.1, 0.05, 3, leaves=True, bins=uniform_sql(PEAK, 4)) + REP)(lambda spark, d: measures.reported(binned_patterns(spark, d, PEAK, lambda df, a: discretize.uniform_cuts(df, a, 4), 0.05)))


def quantile_best(spark, d, s=0.05, bins=range(2, 11)) -> DataFrame:
    """Best divergence of the base explorer over equal-frequency bins of each number."""
    grid, out = _quantile_grid(spark, d, tuple(bins)), None
    for at, (k, c) in enumerate(zip(bins, grid.catalogs, strict=True)):
        kept = c.frequent(s, leaves_only=True)
        p = ex.mine_cells(grid.under(at, kept, roll_up=False, held=False), c, s, 3, "growth", kept=kept, leaves_only=True).patterns.agg(F.round(F.max("divergence"), 6).alias("max_divergence")).select(F.lit(k).alias("bins"), "max_divergence")
        out = p if out is None else out.union(p)
    return out


def _quantile_grid(spark, d, bins: tuple[int, ...]) -> cell_ops.Grid:
    """Cells of all numbers of bins, by one scan after that of the histogram."""

    def make():
        df, a, hist = rows(spark, d, PEAK), list(PEAK.attributes), profiled(spark, d, PEAK)
        cuts = discretize.quantile_cuts_of(hist, a, list(bins))
        few = discretize.folded(hist, a, list(cuts.values()))
        return cell_ops.Grid.of(df, [discretize.binned(df, a, cuts[k], 0.01, hist=few) for k in bins])

    return memo(spark, ("quantile-grid", d, bins), make)


def _quantile_sql(s: float, bins=range(2, 11)) -> str:
    return " UNION ALL ".join(f"SELECT CAST({k} AS INT) AS bins, (SELECT max(divergence) FROM ({sql.explored(PEAK, 0.1, s, 3, leaves=True, bins=quantile_sql(PEAK, k))} SELECT * FROM p)) AS max_divergence" for k in bins)


@query("base_quantile_best", f"SELECT * FROM ({_quantile_sql(0.05)}) ORDER BY max_divergence DESC, bins LIMIT 1")
def base_quantile_best(spark, d):
    return quantile_best(spark, d).orderBy(F.desc("max_divergence"), "bins").limit(1)


def _leaf_cells(spark, d):
    """Cells of all leaves, whatever their support; of the table at each call, whatever other queries hold."""
    c = catalog(spark, d, PEAK)
    return c, cut(cell_ops.build(rows(spark, d, PEAK), c, c.frequent(0.0, leaves_only=True), roll_up=False))


def _effect_sql(threshold: float) -> str:
    """Slices over the threshold that extend none found at a shorter length, at the first lengths that bring one."""
    s, n = "CAST(sum(o) AS DOUBLE)", "CAST(count(o) AS DOUBLE)"
    e, c = f"({s} / {n})", f"(((SELECT s FROM t) - {s}) / ((SELECT d FROM t) - {n}))"
    effect = f"sqrt(2) * ({e} - {c}) / sqrt({e} * (1 - {e}) + {c} * (1 - {c}))"
    parts = []
    for k in (1, 2, 3):
        labels = ", ".join(f"l{i}.label" for i in range(k))
        joins = "l AS l0" + "".join(f" JOIN l AS l{i} ON l{i}.rid = l0.rid AND l{i}.a > l{i - 1}.a" for i in range(1, k))
        parts.append(f"SELECT concat_ws(' & ', {labels}) AS pattern, CAST({k} AS INT) AS found_at, CAST(count(*) AS BIGINT) AS cnt, round({effect}, 6) AS effect FROM {joins} JOIN b ON b.rid = l0.rid GROUP BY {labels}")
    return (
        "WITH " + ",\n".join(sql.ctes(PEAK, 0.1) + sql.long_table(PEAK, 0.0, leaves=True)) + ", e AS MATERIALIZED (" + " UNION ALL ".join(parts) + f") SELECT pattern, found_at, cnt, effect FROM e WHERE effect >= {threshold} "
        f"AND found_at = (SELECT min(found_at) FROM e WHERE effect >= {threshold}) ORDER BY effect DESC, cnt DESC, pattern LIMIT 1"
    )


for _key, _t in (("base_effect_size", 0.4), ("base_effect_size_low", 0.25), ("base_effect_size_strict", 1.0)):

    @query(_key, _effect_sql(_t))
    def _effect(spark, d, t=_t):
        c, cells = _leaf_cells(spark, d)
        return baselines.effect_size_search(cells, c, t, k=1).select(F.col("key").alias("pattern"), "found_at", "cnt", F.round("effect", 6).alias("effect"))


@query("w_fig6", " UNION ALL ".join(f"SELECT {t}::DOUBLE AS threshold, * FROM ({_effect_sql(t)})" for t in (0.4, 1.0)))
def w_fig6(spark, d):
    """What the effect-size search stops at, by default and with a strict threshold."""
    return _all(Q[key](spark, d).select(F.lit(t).alias("threshold"), "*") for key, t in (("base_effect_size", 0.4), ("base_effect_size_strict", 1.0)))


@query("base_effect_size_invest")
def base_effect_size_invest(spark, d):
    c, cells = _leaf_cells(spark, d)
    return baselines.effect_size_search(cells, c, 0.25, k=3, invest=0.05).select(F.col("key").alias("pattern"), "found_at", "cnt", F.round("effect", 6).alias("effect"))


_ALPHAS = (0.5, 0.8, 0.9, 0.95, 0.99, 1.0)


def _score_expr(alpha: float) -> str:
    return f"{alpha} * (value0 / (SELECT CAST(s AS DOUBLE) / d FROM t) - 1) - {1 - alpha} * ((SELECT CAST(n AS DOUBLE) FROM t) / cnt - 1)"


def _score_sql(s: float, alphas, leaves: bool = True) -> str:
    e = sql.explored(PEAK, 0.1, s, 3, leaves=leaves).rstrip()
    exact = "x AS MATERIALIZED (SELECT *, round(value, 6) AS value0 FROM p)"
    picks = " UNION ALL ".join(f"SELECT * FROM (SELECT {a}::DOUBLE AS alpha, cnt, value AS error FROM x ORDER BY round({_score_expr(a)}, 4) DESC, pattern LIMIT 1)" for a in alphas)
    return f"{e},\n{exact} {picks}"


def _scores(spark, d, s, alphas, leaves=True, bound=True):
    c = catalog(spark, d, PEAK)
    if leaves:
        cells = memo(spark, ("leaf-cells", d, s), lambda: cut(cell_ops.build(rows(spark, d, PEAK), c, c.frequent(s, True), roll_up=False)))
    else:
        cells = prepared(spark, d, PEAK, s)[1]
    out = None
    for a in alphas:
        p = baselines.score_search(cells, c, a, s, leaves_only=leaves, bound=bound).select(F.lit(a).alias("alpha"), "cnt", F.round("error", 6).alias("error"))
        out = p if out is None else out.union(p)
    return out


query("base_score", _score_sql(0.05, (0.95,)))(lambda spark, d: _scores(spark, d, 0.05, (0.95,)))
query("base_score_alpha_sweep", _score_sql(0.025, _ALPHAS))(lambda spark, d: _scores(spark, d, 0.025, _ALPHAS))
query("base_score_generalized", _score_sql(0.05, (0.95,), False))(lambda spark, d: _scores(spark, d, 0.05, (0.95,), False))


@query("w_alpha", _score_sql(0.05, _ALPHAS))
def w_alpha(spark, d):
    return _scores(spark, d, 0.05, _ALPHAS)


@query("base_score_check", sql.zero("base_score_check"))
def base_score_check(spark, d):
    a, b = _scores(spark, d, 0.025, (0.8, 0.95)), _scores(spark, d, 0.025, (0.8, 0.95), bound=False)
    return verdict("base_score_check", a.exceptAll(b).union(b.exceptAll(a)).select("alpha"))


_TWO = PEAK.only("qty", "ship")
@query("base_bruteforce", sql.explored(_TWO, 0.3, 0.1, 2) + REP)
def base_bruteforce(spark, d):
    return measures.reported(baselines.brute_force(rows(spark, d, _TWO), catalog(spark, d, _TWO, 0.3), 0.1, max_len=2))


# --- workloads ------------------------------------------------------------------------------------

#: Supports of the searches of all attributes and lengths.
_WL = {
    "wl_screening": (SCREENING, 0.05), "wl_revenue": (REVENUE, 0.05), "wl_orders_rule": (ORDERS, 0.05), "wl_bank_shape": (BANK, 0.1),
    "wl_documents": (DOCUMENTS, 0.2), "wl_events": (EVENTS, 0.1), "wl_embeddings": (EMBEDDINGS, 0.05),
}
#: Greatest length and attributes of the forms that an oracle can follow within seconds; where these are fewer than a workload
#: has, the form is registered as ``_bounded`` and the workload's own key searches all of it.
_SHAPES = {
    "wl_screening": (SCREENING, 0.05, 2), "wl_revenue": (REVENUE.only("qty", "ship_day", "flag", "nation", "pname", "segment"), 0.05, 2), "wl_peak": (PEAK, 0.05, 3), "wl_peak_generated": (generated(), 0.05, 3),
    "wl_orders_rule": (ORDERS, 0.05, 2), "wl_bank_shape": (BANK, 0.1, 2), "wl_documents": (DOCUMENTS, 0.1, 2), "wl_events": (EVENTS, 0.1, 2), "wl_embeddings": (EMBEDDINGS, 0.05, 2),
    "wl_pages": (PAGES, 0.05, 2), "wl_conversations": (CONVERSATIONS, 0.05, 3), "wl_contamination": (CONTAMINATION, 0.05, 3),
}
_ST = {"wl_bank_shape": 0.2, "wl_documents": 0.2, "wl_events": 0.2}  # of the bounded forms
for _key, (_w, _s, _len) in _SHAPES.items():
    _st = _ST.get(_key, 0.1)
    query(_key + "_bounded" * (_key in _WL), sql.explored(_w, _st, _s, _len) + REP)(lambda spark, d, w=_w, s=_s, n=_len, st=_st: measures.reported(patterns(spark, d, w, s, st, max_len=n)))
for _key, (_w, _s) in _WL.items():
    query(_key)(lambda spark, d, w=_w, s=_s: measures.reported(patterns(spark, d, w, s)))


@query("wl_orders_rf")
def wl_orders_rf(spark, d):
    """Error rate, on held-out rows, of a forest of default parameters that predicts the order's status from all attributes."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    a = [x for x in ORDERS.attributes if x.name != "ostatus"]
    words = [x.levels[0] for x in a if x.kind != "numeric"]
    df = rows(spark, d, ORDERS).withColumn("label", (F.col("ostatus") == "F").cast("double"))
    held = F.pmod(F.xxhash64(*(x.levels[0] for x in a)), F.lit(2)) == 0
    steps = [StringIndexer(inputCols=words, outputCols=[f"{c}_index" for c in words], handleInvalid="keep")]
    steps += [VectorAssembler(inputCols=[x.levels[0] for x in a if x.kind == "numeric"] + [f"{c}_index" for c in words], outputCol="features"), RandomForestClassifier(seed=7)]
    model = Pipeline(stages=steps).fit(df.where(~held))
    scored = model.transform(df.where(held)).withColumn("o", (F.col("prediction") != F.col("label")).cast("int"))
    scored = cut(scored.select(*dict.fromkeys(e for x in a for e in x.levels), "o"))
    return measures.reported(ex.explore(scored, discretize.discretize(scored, a, 0.1, min_support=0.05), 0.05).patterns)


# --- experiments ----------------------------------------------------------------------------------


def _mode(spark, d, w, s, mode, max_len, s_t=0.1, criterion="divergence") -> DataFrame:
    if mode == "base":
        return base_patterns(spark, d, w, s, s_t, criterion, max_len)
    if mode == "pruned":
        return pruned_patterns(spark, d, w, s, "both", "tree", max_len)
    return patterns(spark, d, w, s, s_t, criterion, max_len)


def _top(p: DataFrame, **lits) -> DataFrame:
    """The pattern of largest divergence, the first by name on ties, with its support and t, and how many patterns there are."""
    p = measures.reported(p)
    first = F.struct((-F.col("divergence")).alias("minus"), "pattern", "length", "support", "t")
    one = p.agg(F.min(F.when(F.col("divergence").isNotNull(), first)).alias("b"), F.count("*").alias("patterns"))
    return one.select(*(F.lit(v).alias(k) for k, v in lits.items()), "b.pattern", "b.length", "b.support", (F.lit(0.0) - F.col("b.minus")).alias("max_divergence"), "b.t", "patterns")


def _top_sql(own: str) -> str:
    return f"b.pattern, CAST(b.length AS INT) AS length, b.support, b.divergence AS max_divergence, b.t, (SELECT count(*) FROM ({own})) AS patterns FROM (SELECT * FROM ({own}) ORDER BY divergence DESC NULLS LAST, pattern LIMIT 1) AS b"


def _all(parts) -> DataFrame:
    out = None
    for p in parts:
        out = p if out is None else out.union(p)
    return out


def _modes_sql(w: Workload, supports, modes, max_len: int, s_t: float = 0.1, criterion: str = "divergence", name: str | None = None) -> str:
    parts, picks = sql.ctes(w, s_t, criterion), []
    for k, s in enumerate(supports):
        for mode in modes:
            tag = f"{mode[0]}{k}"
            signs = (1, -1) if mode == "pruned" else (0,)
            for j, sign in enumerate(signs):
                parts += [x.replace("l AS MATERIALIZED", f"l{tag}{j} AS MATERIALIZED", 1) for x in sql.long_table(w, s, mode == "base", sign)]
                parts += sql.patterns(s, max_len, w.scale, f"p{tag}{j}", f"l{tag}{j}")
            own = " UNION ".join(f"SELECT * FROM p{tag}{j}" for j in range(len(signs)))
            picks.append(f"SELECT '{name or w.name}' AS dataset, '{mode}' AS mode, {s}::DOUBLE AS min_support, {_top_sql(own)}")
    return "WITH " + ",\n".join(parts) + " " + " UNION ALL ".join(picks)


def _sweep(key, w, supports, modes, max_len, s_t=0.1, criterion="divergence"):
    own = replace(w, least=min(supports))
    query(key, _modes_sql(w, supports, modes, max_len, s_t, criterion))(
        lambda spark, d: _all(_top(_mode(spark, d, own, s, m, max_len, s_t, criterion), dataset=w.name, mode=m, min_support=s) for s in supports for m in modes)
    )


_S3 = (0.05, 0.025, 0.01)
_REV = REVENUE.only("qty", "ship_day", "nation", "pname")
_sweep("w_fig5", PEAK, (0.05, 0.025), ("base", "hierarchical"), 3)
_sweep("w_table4_bounded", _REV, _S3, ("base", "hierarchical"), 2)
for _w, _n, _l, _st in ((SCR, "screening", 2, 0.1), (PEAK, "peak", 3, 0.1), (ORDERS, "orders", 2, 0.1), (EMBEDDINGS, "embeddings", 2, 0.1), (EVENTS, "events", 2, 0.2), (DOCUMENTS, "documents", 1, 0.2), (BANK, "bank", 1, 0.2)):
    _sweep(f"w_fig2_{_n}_bounded", _w, (0.1, 0.05), ("base", "hierarchical"), _l, _st)
for _w, _n, _l in ((SCR, "screening", 2), (PEAK, "peak", 3), (EMBEDDINGS, "embeddings", 2), (ORDERS, "orders", 2)):
    _sweep(f"w_fig4_{_n}_bounded", _w, (0.05,), ("hierarchical", "pruned"), _l)
_sweep("w_fig2", PEAK, _S3, ("base", "hierarchical"), 3)
_sweep("w_fig4", PEAK, _S3, ("hierarchical", "pruned"), 3)
for _w, _n, _l in ((SCR, "screening", 2), (PEAK, "peak", 3), (EMBEDDINGS, "embeddings", 2)):
    _sweep(f"w_fig3b_{_n}_entropy_bounded", _w, (0.05,), ("hierarchical",), _l, 0.1, "entropy")
    _sweep(f"w_fig3b_{_n}_divergence_bounded", _w, (0.05,), ("hierarchical",), _l, 0.1, "divergence")


def _whole(key, w, supports, modes, s_t=0.1, criterion="divergence"):
    """A sweep over all attributes and lengths; no oracle ends on these within seconds."""
    own = replace(w, least=min(supports))
    query(key)(lambda spark, d: _all(_top(_mode(spark, d, own, s, m, None, s_t, criterion), dataset=w.name, mode=m, min_support=s) for s in supports for m in modes))


#: The datasets S1 to S8 with the supports they are explored at. With 15 to 17 attributes, many of them near to one another, patterns pass a million
#: below these (README); larger ones are taken there.
_DATASETS = (
    (SCREENING, _S3), (REVENUE, _S3), (PEAK, _S3), (ORDERS, _S3), (BANK, (0.1, 0.05, 0.025)), (DOCUMENTS, (0.2, 0.1)), (EVENTS, (0.1, 0.05)), (EMBEDDINGS, (0.1, 0.05, 0.025)),
)
_BOOLEAN = tuple(x for x in _DATASETS if x[0] is not REVENUE)
_whole("w_table4", REVENUE, _S3, ("base", "hierarchical"))
_whole("w_fig3a", REVENUE, _S3, ("base", "hierarchical"))
for _w, _supports in _DATASETS:
    _whole(f"w_fig2_{_w.name}", _w, _supports, ("base", "hierarchical"))
    _whole(f"w_fig4_{_w.name}", _w, _supports, ("hierarchical", "pruned"))
for _w, _supports in _BOOLEAN:
    for _c in ("entropy", "divergence"):
        _whole(f"w_fig3b_{_w.name}_{_c}", _w, _supports[:1], ("hierarchical",), 0.1, _c)


@query("w_fig3b")
def w_fig3b(spark, d):
    both = ("divergence", "entropy")
    return _all(_top(patterns(spark, d, replace(w, together=tuple((0.1, x) for x in both)), s[0], 0.1, c), dataset=w.name, criterion=c, min_support=s[0]) for w, s in _BOOLEAN for c in both)


_LENGTH = 3


def _manual_sql(s: float) -> str:
    own = f"{sql.explored(NUM_SCR, 0.1, s, _LENGTH, leaves=True, bins=_CUT_SQL)} SELECT * FROM p"
    return f"SELECT 'manual' AS mode, {s}::DOUBLE AS min_support, {_top_sql(own)}"


def _three(spark, d, w: Workload, max_len) -> DataFrame:
    """Manual bins, tree leaves and hierarchical items at three supports."""
    trees = [_top(_mode(spark, d, w, s, m, max_len), mode=m, min_support=s) for s in _S3 for m in ("base", "hierarchical")]
    return _all([*trees, *(_top(binned_patterns(spark, d, w, lambda df, a: _CUTS, s, max_len), mode="manual", min_support=s) for s in _S3)])


query("w_table3")(lambda spark, d: _three(spark, d, SCREENING, None))
query("w_table3_bounded", _modes_sql(NUM_SCR, _S3, ("base", "hierarchical"), _LENGTH).replace("SELECT 'screening' AS dataset,", "SELECT") + " UNION ALL " + " UNION ALL ".join(map(_manual_sql, _S3)))(
    lambda spark, d: _three(spark, d, NUM_SCR, _LENGTH)
)


@query("w_fig7", " UNION ALL ".join(f"SELECT {s}::DOUBLE AS min_support, 'quantile' AS mode, * FROM ({_quantile_sql(s)})" for s in _S3)
       + " UNION ALL " + " UNION ALL ".join(f"SELECT min_support, mode, CAST(NULL AS INT) AS bins, max_divergence FROM ({_modes_sql(PEAK, (s,), ('hierarchical',), 3)})" for s in _S3))
def w_fig7(spark, d):
    """The base explorer on 2 to 10 equal-frequency bins against the hierarchical one."""
    bins = [quantile_best(spark, d, s).select(F.lit(s).alias("min_support"), F.lit("quantile").alias("mode"), "bins", "max_divergence") for s in _S3]
    trees = [_top(patterns(spark, d, PEAK, s)).select(F.lit(s).alias("min_support"), F.lit("hierarchical").alias("mode"), F.lit(None).cast("int").alias("bins"), "max_divergence") for s in _S3]
    return _all(bins + trees)


_GRID = (0.05, 0.1, 0.15, 0.2, 0.25, 0.3)
@query("w_fig8_bounded", " UNION ALL ".join(
    f"SELECT {st}::DOUBLE AS tree_support, * EXCLUDE (dataset, min_support) FROM ({_modes_sql(PEAK, (0.025,), ('base', 'hierarchical'), 3, st)})" for st in _GRID))
def w_fig8_bounded(spark, d):
    w = replace(PEAK, together=tuple((st, "divergence") for st in _GRID), least=0.025)
    return _all(_top(_mode(spark, d, w, 0.025, m, 3, st), tree_support=st, mode=m) for st in _GRID for m in ("base", "hierarchical"))


_FULL_GRID = (0.01, 0.025, *_GRID)
@query("w_fig8")
def w_fig8(spark, d):
    """Sensitivity to the trees' support, below the exploration's support too, where base searches lose leaves."""
    both = (replace(w, together=tuple((st, "divergence") for st in _FULL_GRID), least=0.025) for w in (SCREENING, PEAK))
    return _all(_top(_mode(spark, d, w, 0.025, m, None, st), dataset=w.name, tree_support=st, mode=m) for w in both for st in _FULL_GRID for m in ("base", "hierarchical"))


_DIMS = (2, 3, 4, 5)
@query("w_dims", " UNION ALL ".join(f"SELECT CAST({n} AS INT) AS dims, mode, length, max_divergence, patterns FROM ({_modes_sql(generated(n), (0.05,), ('base', 'hierarchical'), n)})" for n in _DIMS))
def w_dims(spark, d):
    """Growth with dimension: a point a customer, patterns of all lengths."""
    return _all(_top(_mode(spark, d, generated(n), 0.05, m, None), dims=n, mode=m).select("dims", "mode", "length", "max_divergence", "patterns") for n in _DIMS for m in ("base", "hierarchical"))


@query("w_table2", " UNION ALL ".join(f"SELECT '{n}' AS dataset, count(*) AS rows, CAST({sum(a.kind == 'numeric' for a in w.attributes)} AS INT) AS n_numeric, CAST({sum(a.kind != 'numeric' for a in w.attributes)} AS INT) AS n_categorical FROM ({sql.duck(w)})" for n, w in ALL.items()))
def w_table2(spark, d):
    return _all(rows(spark, d, w).agg(F.count("*").alias("rows")).select(F.lit(n).alias("dataset"), "rows", F.lit(sum(a.kind == "numeric" for a in w.attributes)).alias("n_numeric"), F.lit(sum(a.kind != "numeric" for a in w.attributes)).alias("n_categorical")) for n, w in ALL.items())


