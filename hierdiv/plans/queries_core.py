"""Queries of the methods: outcomes, items, hierarchies, discretization, exploration, polarity, measures, lattice."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import outcomes as out
from ..functions.stats import welch_p
from ..operators import cells as cell_ops
from ..operators import discretize as disc
from ..operators import explore as ex
from ..operators import hierarchy as hier
from ..operators import histogram as hist_ops
from ..operators import lattice, measures, mining
from ..operators.items import Catalog, literal_array, range_predicate
from ..session import cut, table
from .held import memo
from ..spec import Attribute, least_count
from . import oracles as sql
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


def _settings(w: Workload, s_t, criterion) -> tuple:
    return w.together if (s_t, criterion) in w.together else ((s_t, criterion),)


def catalog(spark: SparkSession, d: str, w: Workload, s_t=0.1, criterion="divergence", least=0.01) -> Catalog:
    """The catalog of a setting of trees; those of the workload's settings that go together are made at once."""
    settings = _settings(w, s_t, criterion)
    key = ("catalogs", d, w.name, tuple(w.names), tuple((str(x), y) for x, y in settings), least)
    return memo(spark, key, lambda: disc.discretize_each(rows(spark, d, w), list(w.attributes), list(settings), least, hist=profiled(spark, d, w)))[settings.index((s_t, criterion))]


def profiled(spark: SparkSession, d: str, w: Workload) -> DataFrame:
    """The histogram that all trees and bins of a workload come from."""
    df = rows(spark, d, w)
    return memo(spark, ("profile", d, w.name, tuple(w.names)), lambda: cut(hist_ops.profile(df, list(w.attributes), "o", out.digits_of(df))))


def gridded(spark, d, w, s_t=0.1, criterion="divergence", least=0.01) -> tuple[cell_ops.Grid, int]:
    """The grid of cells of a setting of trees, with the setting's place in it; the workload's settings that go together have one grid."""
    settings = _settings(w, s_t, criterion)
    key = ("grid", d, w.name, tuple(w.names), tuple((str(x), y) for x, y in settings), least)
    return memo(spark, key, lambda: cell_ops.Grid.of(rows(spark, d, w), [catalog(spark, d, w, x, y, least) for x, y in settings])), settings.index((s_t, criterion))


def prepared(spark, d, w, s, s_t=0.1, criterion="divergence") -> tuple[Catalog, DataFrame]:
    c = catalog(spark, d, w, s_t, criterion, min(0.01, s))

    def make():
        grid, k = gridded(spark, d, w, s_t, criterion, min(0.01, s))
        return grid.under(k, c.frequent(s))

    return c, memo(spark, ("cells", d, w.name, tuple(w.names), str(s_t), criterion, s), make)


def _above(found: DataFrame, c: Catalog, s: float) -> DataFrame:
    """Of the patterns of a smaller support, under the same catalog, those of support ``s``. They hold only items of that support,
    and rolling cells up to fewer items changes no sum of theirs, so a search at ``s`` finds the same."""
    return found.where(F.col("cnt") >= least_count(s, c.totals.cnt))


def patterns(spark, d, w, s, s_t=0.1, criterion="divergence", max_len=None, strategy="auto") -> DataFrame:
    if w.least is not None and 0.01 <= w.least < s:
        return _above(patterns(spark, d, w, w.least, s_t, criterion, max_len, strategy), catalog(spark, d, w, s_t, criterion), s)

    def make():
        c, cells = prepared(spark, d, w, s, s_t, criterion)
        return cut(ex.mine_cells(cells, c, s, max_len, strategy, w.scale).patterns)

    return memo(spark, ("patterns", d, w.name, tuple(w.names), s, str(s_t), criterion, max_len, strategy), make)


def base_patterns(spark, d, w, s, s_t=0.1, criterion="divergence", max_len=None) -> DataFrame:
    if w.least is not None and 0.01 <= w.least <= s:  # patterns of leaves are the hierarchical ones without another item
        c = catalog(spark, d, w, s_t, criterion)
        leaves = literal_array(sorted(c.frequent(s, leaves_only=True)))
        return _above(patterns(spark, d, w, w.least, s_t, criterion, max_len), c, s).where(F.forall("items", lambda i: F.array_contains(leaves, i)))

    def make():
        grid, k = gridded(spark, d, w, s_t, criterion, min(0.01, s))
        c = grid.catalogs[k]
        kept = c.frequent(s, leaves_only=True)
        return cut(ex.mine_cells(grid.under(k, kept, roll_up=False), c, s, max_len, scale=w.scale, kept=kept, leaves_only=True).patterns)

    return memo(spark, ("base", d, w.name, tuple(w.names), s, str(s_t), criterion, max_len), make)


def pruned_patterns(spark, d, w, s, direction="both", scope="tree", max_len=None) -> DataFrame:
    if w.least is not None and 0.01 <= w.least < s:  # an item's sign doesn't depend on the support
        return _above(pruned_patterns(spark, d, w, w.least, direction, scope, max_len), catalog(spark, d, w), s)

    def make():
        c, cells = prepared(spark, d, w, s)
        return cut(ex.pruned(cells, c, s, direction, scope, max_len, scale=w.scale).patterns)

    return memo(spark, ("pruned", d, w.name, tuple(w.names), s, direction, scope, max_len), make)


def verdict(key: str, wrong: DataFrame) -> DataFrame:
    return wrong.agg(F.count("*").alias("violations")).select(F.lit(key).alias("check_name"), "violations")


REP = "SELECT pattern, length, cnt, n_def, support, value, divergence, t FROM p"
SCR = SCREENING.only("qty", "price", "disc", "flag", "status")
NUM_SCR = SCREENING.only("qty", "price", "disc")
REV3 = REVENUE.only("qty", "nation", "pname")

# --- outcomes -------------------------------------------------------------------------------------

_OUT = {
    "out_fpr": (out.fpr, "CASE WHEN NOT truth THEN CAST(pred AS INT) END"),
    "out_fnr": (out.fnr, "CASE WHEN truth THEN 1 - CAST(pred AS INT) END"),
    "out_tpr": (out.tpr, "CASE WHEN truth THEN CAST(pred AS INT) END"),
    "out_tnr": (out.tnr, "CASE WHEN NOT truth THEN 1 - CAST(pred AS INT) END"),
    "out_precision": (out.precision, "CASE WHEN pred THEN CAST(truth AS INT) END"),
    "out_error": (out.error_rate, "CAST(truth <> pred AS INT)"),
    "out_accuracy": (out.accuracy, "CAST(truth = pred AS INT)"),
    "out_fdr": (out.fdr, "CASE WHEN pred THEN 1 - CAST(truth AS INT) END"),
    "out_positive_rate": (lambda truth, pred: out.positive_rate(pred), "CAST(pred AS INT)"),
    "out_threshold": (lambda truth, pred: out.threshold(F.col("score"), 8).cast("int"), "CAST(score >= 8 AS INT)"),
    "out_custom": (lambda truth, pred: out.custom("CASE WHEN score > 4 THEN score END"), "CASE WHEN score > 4 THEN score END"),
}


def _summary(df: DataFrame, by: str, scale: float = 1.0) -> DataFrame:
    return df.groupBy(by).agg(F.count("*").alias("cnt"), F.count("o").alias("n_def"), F.round(F.avg(F.col("o").cast("double")) / scale, 6).alias("value"))


def _summary_sql(expr: str, by: str, source: str, scale: float = 1.0) -> str:
    return f"SELECT {by}, count(*) AS cnt, count(oo) AS n_def, round(CAST(sum(oo) AS DOUBLE) / nullif(count(oo), 0) / {scale}, 6) AS value FROM (SELECT *, {expr} AS oo FROM ({source})) GROUP BY {by}"


for _key, (_f, _sql) in _OUT.items():
    query(_key, _summary_sql(_sql, "flag", sql.duck(SCREENING)))(lambda spark, d, f=_f: _summary(rows(spark, d, SCREENING).withColumn("o", f(F.col("truth"), F.col("pred"))), "flag"))


@query("out_numeric", _summary_sql("CAST(round(c_acctbal * 100) AS BIGINT)", "c_mktsegment", "SELECT * FROM customer", 100.0))
def out_numeric(spark, d):
    return _summary(table(spark, d, "customer").withColumn("o", out.numeric(F.col("c_acctbal"), 2)), "c_mktsegment", 100.0)


@query("out_rank_topk", """SELECT c_mktsegment, count(*) AS cnt, count(*) AS n_def, round(avg(CAST(r <= 0.1 * n AS INT)), 6) AS value FROM
    (SELECT *, count(*) OVER () AS n, count(*) OVER (ORDER BY c_acctbal DESC RANGE UNBOUNDED PRECEDING) AS r FROM customer) GROUP BY 1""")
def out_rank_topk(spark, d):
    return _summary(out.rank_topk(table(spark, d, "customer"), "c_acctbal", 0.1, exact=True), "c_mktsegment")


_REAL = "SELECT *, c_acctbal / 7 + 0.25 AS r FROM customer"
_REAL_ITEMS = (("c_mktsegment", "'c_mktsegment=' || c_mktsegment"), ("c_nationkey", "'c_nationkey=' || c_nationkey"))
_REAL_ONE = "SELECT {} AS pattern, count(*) AS cnt, round(avg(r), 6) AS value, round(avg(r) - (SELECT avg(r) FROM w), 6) AS divergence, round(abs(avg(r) - (SELECT avg(r) FROM w)) / sqrt(var_samp(r) / count(*) + (SELECT var_samp(r) / count(*) FROM w)), 3) AS t FROM w GROUP BY ALL HAVING count(*) >= (SELECT ceil(0.02 * count(*)) FROM w)"


@query("out_real", f"WITH w AS ({_REAL}) " + " UNION ALL ".join(_REAL_ONE.format(e) for e in (*(e for _, e in _REAL_ITEMS), " || ' & ' || ".join(e for _, e in _REAL_ITEMS))))
def out_real(spark, d):
    """A real-valued outcome, with fractions and negative values: means as of the rows."""
    df = table(spark, d, "customer").withColumn("o", F.col("c_acctbal") / 7 + F.lit(0.25))
    c = disc.discretize(df, [Attribute.categorical(n) for n, _ in _REAL_ITEMS], min_support=0.02)
    near = lambda n, k: F.round(n, k).alias(n)
    return ex.explore(df, c, 0.02).patterns.select("pattern", "cnt", near("value", 6), near("divergence", 6), near("t", 3))


_PREDICATES = {"all": "TRUE", "qty>17": "qty > 17", "qty>34": "qty > 34", "disc>=.07": "disc >= CAST(0.07 AS DOUBLE)", "both": "qty > 34 AND disc >= CAST(0.07 AS DOUBLE)"}
_F_ALL = "(SELECT avg(o) FROM w)"
_PREDICATE_SQL = f"WITH w AS MATERIALIZED ({sql.duck(SCREENING)}) " + " UNION ALL ".join(
    f"SELECT '{n}' AS name, count(*) AS cnt, count(o) AS n_def, round(avg(o), 6) AS value, round(count(*) / (SELECT CAST(count(*) AS DOUBLE) FROM w), 6) AS support, round(avg(o) - {_F_ALL}, 6) AS divergence FROM w WHERE {p}"
    for n, p in _PREDICATES.items()
)


@query("divergence_of_predicate", _PREDICATE_SQL)
@query("w_table1", _PREDICATE_SQL)
def divergence_of_predicate(spark, d):
    return out.divergence_of(rows(spark, d, SCREENING), _PREDICATES)


# --- items and hierarchies ------------------------------------------------------------------------


@query("items_categorical", f"SELECT flag AS value, count(*) AS cnt, count(o) AS n_def, CAST(sum(o) AS BIGINT) AS o_sum FROM ({sql.duck(SCREENING)}) GROUP BY 1")
def items_categorical(spark, d):
    from ..operators.items import value_counts

    return value_counts(rows(spark, d, SCREENING), [(0, 0, "flag")]).select("value", "cnt", "n_def", "o_sum")


_SHAPES = {"open": (10, 20, False, False), "closed": (10, 20, True, True), "left": (10, 20, True, False), "right": (10, 20, False, True), "below": (None, 20, False, True), "above": (10, None, True, False), "everything": (None, None, False, False)}


def _shape_sql(lo, hi, lc, hc):
    return " AND ".join(["qty IS NOT NULL", *([f"qty {'>=' if lc else '>'} {lo}"] if lo is not None else []), *([f"qty {'<=' if hc else '<'} {hi}"] if hi is not None else [])])


@query("items_range", f"WITH w AS MATERIALIZED ({sql.duck(SCREENING)}) " + " UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS cnt FROM w WHERE {_shape_sql(*s)}" for n, s in _SHAPES.items()))
def items_range(spark, d):
    df = rows(spark, d, SCREENING)
    one = df.agg(*(F.count_if(range_predicate(F.col("qty"), *s)).alias(n) for n, s in _SHAPES.items()))
    return one.unpivot([], list(_SHAPES), "name", "cnt")


@query("hier_flat", f"SELECT 'type=' || type AS label, CAST(0 AS INT) AS level, TRUE AS is_leaf, count(*) AS cnt FROM ({sql.duck(SCREENING)}) GROUP BY type")
def hier_flat(spark, d):
    return catalog(spark, d, SCREENING.only("type")).frame(spark).select("label", "level", "is_leaf", "cnt")


@query("hier_taxonomy_geo", "SELECT n_name AS child, r_name AS ancestor, CAST(1 AS INT) AS dist FROM nation JOIN region ON r_regionkey = n_regionkey UNION ALL SELECT n_name, 'WORLD', 2 FROM nation UNION ALL SELECT r_name, 'WORLD', 1 FROM region")
def hier_taxonomy_geo(spark, d):
    n, r = table(spark, d, "nation"), table(spark, d, "region")
    edges = n.join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey")).select(F.col("n_name").alias("child"), F.col("r_name").alias("parent"))
    return hier.closure(edges.union(r.select("r_name", F.lit("WORLD"))))


_CAL = "CAST(CAST(o_orderdate AS DATE) AS VARCHAR)", "strftime(o_orderdate, '%Y-%m')", "year(o_orderdate) || '-Q' || quarter(o_orderdate)", "CAST(year(o_orderdate) AS VARCHAR)"


def _levels_sql(levels, source) -> str:
    return " UNION ".join(f"SELECT DISTINCT CAST({i} AS INT) AS level, {a} AS child, {b} AS parent FROM {source}" for i, (a, b) in enumerate(zip(levels[:-1], levels[1:], strict=True)))


@query("hier_columns", _levels_sql(["n_name", "r_name"], "customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"))
def hier_columns(spark, d):
    c, n, r = (table(spark, d, t) for t in ("customer", "nation", "region"))
    df = c.join(F.broadcast(n), F.col("n_nationkey") == F.col("c_nationkey")).join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey"))
    return hier.level_edges(df, ["n_name", "r_name"])


@query("hier_calendar", _levels_sql(_CAL, "orders"))
def hier_calendar(spark, d):
    return hier.level_edges(table(spark, d, "orders"), hier.calendar("o_orderdate"))


_FD_ATTRS = ["nation", "region", "pname", "noun", "flag"]


def _fd_sql(rest: str) -> str:
    pairs = " UNION ALL ".join(f"SELECT '{a}' AS determinant, '{b}' AS dependent, CAST({a} AS VARCHAR) AS x, CAST({b} AS VARCHAR) AS y FROM w" for a in _FD_ATTRS for b in _FD_ATTRS if a != b)
    return f"""WITH w AS MATERIALIZED ({sql.duck(REVENUE)}), c AS (SELECT determinant, dependent, x, y, count(*) AS n FROM ({pairs}) GROUP BY ALL),
    m AS (SELECT determinant, dependent, x, max(n) AS most, sum(n) AS n FROM c GROUP BY ALL), g AS (SELECT determinant, dependent, round(1 - CAST(sum(most) AS DOUBLE) / sum(n), 9) AS g3, count(*) AS values FROM m GROUP BY ALL) {rest}"""


@query("hier_fd_discovery", _fd_sql("SELECT determinant, dependent, g3, values FROM g WHERE g3 <= 0"))
def hier_fd_discovery(spark, d):
    return hier.dependencies(rows(spark, d, REVENUE), _FD_ATTRS)


@query("hier_fd_chain", _fd_sql("SELECT determinant || '>' || dependent AS chain FROM g WHERE g3 <= 0"))
def hier_fd_chain(spark, d):
    df = rows(spark, d, REVENUE)
    found = [(r["determinant"], r["dependent"]) for r in hier.dependencies(df, _FD_ATTRS).collect()]  # at most attributes squared
    row = df.agg(*(F.count_distinct(a).alias(a) for a in _FD_ATTRS)).first()
    return spark.createDataFrame([(">".join(c),) for c in hier.chains(found, row.asDict())], "chain string")


_ADDRESS = "SELECT concat_ws('.', CAST(user_id % 7 AS STRING), CAST(user_id % 13 AS STRING), CAST(user_id % 5 AS STRING), CAST(user_id % 3 AS STRING)) AS ip FROM {}"


@query("hier_prefix", "WITH w AS (SELECT string_split(ip, '.') AS b FROM (" + _ADDRESS.format("events") + ")) SELECT CAST(n AS INT) AS bytes, array_to_string(b[1:n], '.') AS value, count(*) AS cnt FROM w, (SELECT unnest([1, 2, 3, 4]) AS n) GROUP BY ALL")
def hier_prefix(spark, d):
    df = spark.sql(_ADDRESS.format("{events}"), events=table(spark, d, "events"))
    levels = hier.prefix("ip", ".", 4)
    structs = [F.struct(F.lit(4 - i).alias("bytes"), F.expr(e).alias("value")) for i, e in enumerate(levels)]
    return df.select(F.explode(F.array(*structs)).alias("s")).groupBy("s.bytes", "s.value").agg(F.count("*").alias("cnt"))


@query("hier_supercategory", _levels_sql(["p_name", "split_part(p_name, ' ', 2)"], "part"))
def hier_supercategory(spark, d):
    return hier.level_edges(table(spark, d, "part"), hier.delimited("p_name", " ", 2))


@query("hier_product", _levels_sql(["concat_ws('/', p_type, p_brand)", "p_type"], "part"))
def hier_product(spark, d):
    return hier.level_edges(table(spark, d, "part"), hier.product("p_type", "p_brand"))


@query("hier_check_acyclic", sql.zero("hier_check_acyclic"))
def hier_check_acyclic(spark, d):
    return verdict("hier_check_acyclic", hier.cyclic(hier_calendar(spark, d).select("child", "parent").where("child <> parent")))


@query("hier_check_cover", sql.zero("hier_check_cover"))
def hier_check_cover(spark, d):
    return verdict("hier_check_cover", hier.uncovered(catalog(spark, d, PEAK).frame(spark)))


@query("hier_check_disjoint", sql.zero("hier_check_disjoint"))
def hier_check_disjoint(spark, d):
    return verdict("hier_check_disjoint", hier.overlapping(catalog(spark, d, SCREENING).frame(spark)))


_HOST = "split_part(split_part(url, '://', 2), '/', 1)"
_HOST_LEVELS = [_HOST, f"split_part({_HOST}, '.', -2) || '.' || split_part({_HOST}, '.', -1)", f"split_part({_HOST}, '.', -1)"]


@query("hier_collapse", f"WITH e AS ({_levels_sql(_HOST_LEVELS, 'pages')}), c AS (" + " UNION ".join(f"SELECT {x} AS value, count(*) AS cnt FROM pages GROUP BY 1" for x in _HOST_LEVELS)
       + ") SELECT DISTINCT child, parent FROM e JOIN (SELECT value, max(cnt) AS c FROM c GROUP BY 1) AS a ON a.value = child JOIN (SELECT value, max(cnt) AS p FROM c GROUP BY 1) AS b ON b.value = parent WHERE c < p")
def hier_collapse(spark, d):
    pages = table(spark, d, "pages").withColumn("host", F.split_part(F.split_part("url", F.lit("://"), F.lit(2)), F.lit("/"), F.lit(1)))
    levels = ["host", "concat(split_part(host, '.', -2), '.', split_part(host, '.', -1))", "split_part(host, '.', -1)"]
    edges = hier.level_edges(pages, levels).select("child", "parent").distinct()
    counts = pages.select(F.explode(F.array_distinct(F.array(*map(F.expr, levels)))).alias("value")).groupBy("value").agg(F.count("*").alias("cnt"))
    return hier.collapse(edges, counts)


@query("hier_closure", " UNION ".join(f"SELECT {_CAL[a]} AS child, {_CAL[b]} AS ancestor, CAST({b - a} AS INT) AS dist FROM orders" for a in range(4) for b in range(a + 1, 4)))
def hier_closure(spark, d):
    return hier.closure(hier_calendar(spark, d).select("child", "parent").distinct())


_STATS = "round(CAST(o_sum AS DOUBLE) / n_def, 6) AS value, round(CAST(o_sum AS DOUBLE) / n_def - (SELECT CAST(s AS DOUBLE) / d FROM t), 6) AS divergence, CAST(sign(CAST(o_sum AS HUGEINT) * (SELECT d FROM t) - (SELECT s FROM t) * n_def) AS INT) AS polarity"
_PEAK_TREES = "WITH " + ",\n".join(sql.ctes(PEAK, 0.1))
_ALL_ITEMS = " UNION ALL ".join(f"SELECT * FROM i{k}" for k in range(3))


def _with_stats(spark, c: Catalog) -> DataFrame:
    t = c.totals
    return c.frame(spark).select(
        "label", "cnt", "n_def", F.round(F.col("cnt") / t.cnt, 6).alias("support"), F.round(measures.value(), 6).alias("value"), F.round(measures.divergence(t), 6).alias("divergence"),
        F.signum(F.col("o_sum").cast("decimal(38,0)") * t.n_def - F.lit(t.o_sum).cast("decimal(38,0)") * F.col("n_def")).cast("int").alias("polarity"),
    )


@query("items_stats", f"{_PEAK_TREES} SELECT label, cnt, n_def, round(cnt / CAST((SELECT n FROM t) AS DOUBLE), 6) AS support, {_STATS} FROM ({_ALL_ITEMS})")
def items_stats(spark, d):
    return _with_stats(spark, catalog(spark, d, PEAK))


@query("pol_items", f"{_PEAK_TREES} SELECT label, {_STATS} FROM ({_ALL_ITEMS}) WHERE lvl > 0")
def pol_items(spark, d):
    return _with_stats(spark, catalog(spark, d, PEAK).without_root()).select("label", "value", "divergence", "polarity")


@query("items_satisfy", f"SELECT region, nation, count(*) AS cnt, count(o) AS n_def FROM ({sql.duck(REVENUE)}) WHERE (nation = 'ASIA' OR region = 'ASIA') AND qty > 10 AND qty <= 30 GROUP BY ALL")
def items_satisfy(spark, d):
    hit = hier.matches(["nation", "region"], "ASIA") & range_predicate(F.col("qty"), 10, 30)
    return rows(spark, d, REVENUE).where(hit).groupBy("region", "nation").agg(F.count("*").alias("cnt"), F.count("o").alias("n_def"))


@query("items_label", f"{_PEAK_TREES} SELECT label, CAST(lvl AS INT) AS level, leaf AS is_leaf FROM ({_ALL_ITEMS})")
def items_label(spark, d):
    return catalog(spark, d, PEAK).frame(spark).select("label", "level", "is_leaf")


@query("items_rollup_infrequent", f"WITH w AS ({sql.duck(REVENUE)}), n AS (SELECT CAST(ceil(0.045 * count(*)) AS BIGINT) AS m FROM w), f AS (SELECT nation, region, count(*) OVER (PARTITION BY nation) AS cn, count(*) OVER (PARTITION BY region) AS cr FROM w) "
       "SELECT CASE WHEN cn >= m THEN 'nation=' || nation WHEN cr >= m THEN 'nation=' || region END AS label, count(*) AS cnt FROM f, n GROUP BY 1")  # fmt: skip
def items_rollup_infrequent(spark, d):
    w = REVENUE.only("nation")
    c = catalog(spark, d, w)
    coded = cell_ops.encode(rows(spark, d, w), c, c.frequent(0.045))
    return coded.groupBy(F.try_element_at(c.labels(), F.col("c0")).alias("label")).agg(F.count("*").alias("cnt"))


# --- discretization -------------------------------------------------------------------------------


def _hist(spark, d, w=PEAK):
    numeric = [(i, a.levels[0]) for i, a in enumerate(w.attributes) if a.kind == "numeric"]
    return hist_ops.histogram(rows(spark, d, w), numeric)


_PEAK_HISTS = "WITH " + ",\n".join(sql.base(PEAK) + [sql.hist(str(k), a.levels[0]) for k, a in enumerate(PEAK.attributes)])


@query("disc_histogram", _PEAK_HISTS + " ".join((" SELECT" if k == 0 else " UNION ALL SELECT") + f" CAST({k} AS INT) AS attr_id, CAST(round(v * 1000000) AS BIGINT) AS v, c AS cnt, d AS n_def, s AS o_sum FROM h{k}" for k in (0, 2)))
def disc_histogram(spark, d):
    return _hist(spark, d).where("attr_id IN (0, 2)").select("attr_id", F.round(F.col("v") * 1000000).cast("long").alias("v"), "cnt", "n_def", "o_sum")


def _candidates_sql(criterion: str, k: int, w: Workload = SCREENING) -> str:
    a = w.attributes[k]
    m = sql.least(0.1)
    return (
        "WITH " + ",\n".join(sql.base(w) + [sql.hist("0", a.levels[0])])
        + f", c AS (SELECT v, sum(c) OVER w AS lc, sum(d) OVER w AS ld, sum(s) OVER w AS ls, sum(c) OVER () AS tc, sum(d) OVER () AS td, sum(s) OVER () AS ts FROM h0 WINDOW w AS (ORDER BY v ROWS UNBOUNDED PRECEDING)) "
        f"SELECT CAST(round(v * 1000000) AS BIGINT) AS v, CAST(lc AS BIGINT) AS l_cnt, round({sql.gain(criterion)}, 9) AS gain FROM c WHERE lc >= {m} AND tc - lc >= {m} AND ld > 0 AND td > ld"
    )


for _c in ("divergence", "entropy", "entropy_defined"):

    @query(f"disc_gain_{_c}", _candidates_sql(_c, 0))
    def _gain(spark, d, c=_c):
        df = rows(spark, d, SCREENING)
        n = df.count()
        h = hist_ops.histogram(df, [(0, "qty")])
        return disc.candidates(h, ["attr_id"], n, least_count(0.1, n), c).select(F.round(F.col("v") * 1000000).cast("long").alias("v"), "l_cnt", F.round("gain", 9).alias("gain"))


@query("disc_best_split", _PEAK_HISTS + ",\n" + ",\n".join(x for k, a in enumerate(PEAK.attributes) for x in sql.tree(str(k), a, 0.1, depth=1)[1:4])
       + " ".join((" SELECT" if k == 0 else " UNION ALL SELECT") + f" CAST({k} AS INT) AS attr_id, CAST(round(v * 1000000) AS BIGINT) AS v, round(g, 9) AS gain FROM s{k}_0" for k in range(3)))
def disc_best_split(spark, d):
    n = catalog(spark, d, PEAK).totals.cnt
    return disc.best_split(_hist(spark, d), ["attr_id"], n, least_count(0.1, n)).select("attr_id", F.round(F.col("v") * 1000000).cast("long").alias("v"), F.round("gain", 9).alias("gain"))


def _tree_sql(w: Workload, s_t: float, criterion: str) -> str:
    ks = [k for k, a in enumerate(w.attributes) if a.kind == "numeric"]
    body = " UNION ALL ".join(f"SELECT label, CAST(lvl AS INT) AS level, leaf AS is_leaf, cnt, n_def, o_sum, CAST(round(split_at * 1000000) AS BIGINT) AS split_micro, round(gain, 9) AS gain FROM i{k}" for k in ks)
    return "WITH " + ",\n".join(sql.ctes(w, s_t, criterion)) + " " + body


def _tree_rows(spark, c: Catalog) -> DataFrame:
    f = c.frame(spark).where("kind IN ('root', 'range')")
    return f.select("label", "level", "is_leaf", "cnt", "n_def", "o_sum", F.round(F.col("split_at") * 1000000).cast("long").alias("split_micro"), F.round("gain", 9).alias("gain"))


_REV_NUM = REVENUE.only("qty", "ship_day")
for _key, _w, _s, _c in (
    ("disc_tree_divergence", PEAK, 0.1, "divergence"), ("disc_tree_entropy", PEAK, 0.1, "entropy"), ("disc_tree_numeric", _REV_NUM, 0.1, "divergence"), ("disc_tree_variance", _REV_NUM, 0.2, "variance"),
    ("disc_all", NUM_SCR, 0.1, "divergence"), ("disc_month", BANK.only("month"), 0.1, "divergence"), ("disc_entropy_defined", NUM_SCR, 0.2, "entropy_defined"),
):
    query(_key, _tree_sql(_w, _s, _c))(lambda spark, d, w=_w, s=_s, c=_c: _tree_rows(spark, catalog(spark, d, w, s, c)))


@query("disc_tree_levels", _tree_sql(PEAK, 0.2, "divergence"))
def disc_tree_levels(spark, d):
    n = catalog(spark, d, PEAK).totals.cnt
    parts = [disc.grow_levels(_hist(spark, d), n, least_count(0.2, n))]
    grown = parts[0].withColumn("attr", F.element_at(F.array(*map(F.lit, PEAK.names)), F.col("attr_id") + 1))
    micro = lambda c, none: F.coalesce(F.round(F.col(c) * 1000000).cast("long").cast("string"), F.lit(none))
    label = F.concat("attr", F.lit(":("), micro("lo", "-inf"), F.lit(","), micro("hi", "inf"), F.lit("]"))
    sums = catalog(spark, d, PEAK, 0.2).frame(spark).select("label", "n_def", "o_sum")
    return grown.select(label.alias("label"), "level", F.col("split_at").isNull().alias("is_leaf"), "cnt", F.round(F.col("split_at") * 1000000).cast("long").alias("split_micro"), F.round("gain", 9).alias("gain")).join(sums, "label")


@query("disc_tree_terminates", sql.zero("disc_tree_terminates"))
def disc_tree_terminates(spark, d):
    """No leaf has an admissible cut left; no node is below the support."""
    c = catalog(spark, d, PEAK)
    n, m = c.totals.cnt, least_count(0.1, c.totals.cnt)
    leaves = c.frame(spark).where("is_leaf").select("attr_id", "lo", "hi")
    h = _hist(spark, d).join(F.broadcast(leaves), "attr_id").where((F.col("lo").isNull() | (F.col("v") > F.col("lo"))) & (F.col("hi").isNull() | (F.col("v") <= F.col("hi"))))
    more = disc.candidates(h, ["attr_id", "lo", "hi"], n, m, "divergence").select("v")
    return verdict("disc_tree_terminates", more.union(c.frame(spark).where(F.col("cnt") < m).select("gain")))


@query("disc_tree_limits", _tree_sql(PEAK, 0.1, "divergence").replace("SELECT label,", "SELECT label,", 1))
def disc_tree_limits(spark, d):
    """Limits that do not bind leave the tree as it is."""
    df = rows(spark, d, PEAK)
    return _tree_rows(spark, disc.discretize(df, list(PEAK.attributes), 0.1, max_depth=32, min_gain=0.0, max_leaves=1000))


@query("disc_leaves", f"{_PEAK_TREES} SELECT label, cnt FROM ({_ALL_ITEMS}) WHERE leaf")
def disc_leaves(spark, d):
    return catalog(spark, d, PEAK).frame(spark).where("is_leaf").select("label", "cnt")


_OWN_S = {"qty": 0.2, "price": 0.25, "ship": 0.3}
@query("disc_per_attr_support", "WITH " + ",\n".join(sql.base(PEAK) + [x for k, a in enumerate(PEAK.attributes) for x in sql.tree(str(k), a, _OWN_S[a.name])]) + f" SELECT label, cnt FROM ({_ALL_ITEMS})")
def disc_per_attr_support(spark, d):
    return memo(spark, ("own", d), lambda: disc.discretize(rows(spark, d, PEAK), list(PEAK.attributes), _OWN_S)).frame(spark).select("label", "cnt")


_CUTS = {"qty": [17.0, 34.0], "disc": [0.02, 0.06], "price": [20000.0, 50000.0]}
_CUT_SQL = {k: [f"CAST({x} AS DOUBLE)" for x in v] for k, v in _CUTS.items()}
_BIN_BODY = " UNION ALL ".join(f"SELECT label, cnt, n_def, o_sum FROM i{k}" for k in range(3))


def _bins(c: Catalog, spark) -> DataFrame:
    return c.frame(spark).where("kind = 'range'").select("label", "cnt", "n_def", "o_sum")


@query("disc_manual", "WITH " + ",\n".join(sql.ctes(NUM_SCR, 0.1, bins=_CUT_SQL)) + " " + _BIN_BODY)
def disc_manual(spark, d):
    return _bins(disc.binned(rows(spark, d, NUM_SCR), list(NUM_SCR.attributes), _CUTS), spark)


def quantile_sql(w: Workload, k: int) -> dict[str, list[str]]:
    """Cut i: the least value whose running count reaches ceil(i n / k)."""
    return {
        a.name: [f"(SELECT min(v) FROM (SELECT v, sum(c) OVER (ORDER BY v ROWS UNBOUNDED PRECEDING) AS r FROM h{j}) WHERE r >= ceil({i} * (SELECT sum(c) FROM h{j}) / {k}.0))" for i in range(1, k)]
        for j, a in enumerate(w.attributes) if a.kind == "numeric"
    }


@query("disc_quantile", "WITH " + ",\n".join(sql.ctes(PEAK, 0.1, bins=quantile_sql(PEAK, 5))) + " " + _BIN_BODY)
def disc_quantile(spark, d):
    df, a = rows(spark, d, PEAK), list(PEAK.attributes)
    return _bins(disc.binned(df, a, disc.quantile_cuts(df, a, 5)), spark)


def uniform_sql(w: Workload, k: int) -> dict[str, list[str]]:
    return {a.name: [f"((SELECT min(v) FROM h{j}) + ((SELECT max(v) FROM h{j}) - (SELECT min(v) FROM h{j})) * {i} / {k})" for i in range(1, k)] for j, a in enumerate(w.attributes) if a.kind == "numeric"}


@query("disc_uniform", "WITH " + ",\n".join(sql.ctes(PEAK, 0.1, bins=uniform_sql(PEAK, 5))) + " " + _BIN_BODY)
def disc_uniform(spark, d):
    df, a = rows(spark, d, PEAK), list(PEAK.attributes)
    return _bins(disc.binned(df, a, disc.uniform_cuts(df, a, 5)), spark)


def _joint(spark, d, depth=2):
    """The joint tree's nodes by their place: the children of node n are 2n + 1 and 2n + 2."""

    def make():
        nodes, place = disc.joint_tree(rows(spark, d, SCR), list(SCR.attributes), 0.1, max_depth=depth), {0: 0}
        for n in nodes:
            for k, child in enumerate(x for x in nodes if x["parent"] == n["node"]):
                place[child["node"]] = 2 * place[n["node"]] + 1 + k
        return [n | {"place": place[n["node"]]} for n in nodes]

    return memo(spark, ("joint", d, depth), make)


@query("disc_joint_tree", sql.joint_tree(SCR, 0.1, 2) + "SELECT place, level, cnt, n_def, o_sum, split_on, split_micro, split_value FROM nodes")
def disc_joint_tree(spark, d):
    out = []
    for n in _joint(spark, d):
        on, at, _ = n["split"] or (None, None, None)
        out.append((n["place"], n["level"], n["acc"].cnt, n["acc"].n_def, n["acc"].o_sum, on, round(at * 1_000_000) if isinstance(at, float) else None, at if isinstance(at, str) else None))
    return spark.createDataFrame(out, "place int, level int, cnt long, n_def long, o_sum long, split_on string, split_micro long, split_value string")


@query("base_joint_tree", sql.joint_tree(SCR, 0.1, 8) + "SELECT place, cnt, round(CAST(o_sum AS DOUBLE) / n_def - (SELECT CAST(s AS DOUBLE) / d FROM t), 6) AS divergence FROM nodes WHERE split_on IS NULL AND n_def > 0")
def base_joint_tree(spark, d):
    """The joint tree's leaves as subgroups, ranked by divergence."""
    nodes = _joint(spark, d, 8)
    f = nodes[0]["acc"].value
    leaves = [n for n in nodes if n["split"] is None]
    return spark.createDataFrame([(n["place"], n["acc"].cnt, round(n["acc"].value - f, 6)) for n in leaves if n["acc"].n_def], "place int, cnt long, divergence double").orderBy(F.desc("divergence"))


@query("disc_joint_report", sql.joint_tree(SCR, 0.1, 8) + ", names AS (SELECT unnest([" + ", ".join(f"'{n}'" for n in SCR.names) + "]) AS attr) SELECT attr, CAST(count(split_on) AS INT) AS splits, count(split_on) > 0 AS used FROM names LEFT JOIN nodes ON split_on = attr GROUP BY attr")
def disc_joint_report(spark, d):
    nodes = _joint(spark, d, 8)
    used = [n["split"][0] for n in nodes if n["split"]]
    return spark.createDataFrame([(a.name, used.count(a.name), a.name in used) for a in SCR.attributes], "attr string, splits int, used boolean")


@query("disc_tree_sketched", sql.zero("disc_tree_sketched"))
def disc_tree_sketched(spark, d):
    """Trees on a grid of quantiles against the exact ones: the root's gain is at most the exact one's and near it, as its cut is near in rows."""
    c = memo(spark, ("sketched", d), lambda: disc.discretize(rows(spark, d, PEAK), list(PEAK.attributes), 0.1, max_bins=100))
    exact = catalog(spark, d, PEAK)
    root = lambda x: x.frame(spark).where("kind = 'root'")
    pair = root(c).select("attr", F.col("gain").alias("a")).join(root(exact).select("attr", F.col("gain").alias("b")), "attr")
    return verdict("disc_tree_sketched", pair.where("a IS NULL OR a > b + 1e-9 OR a < 0.98 * b").select("attr").union(c.frame(spark).where(F.col("cnt") < int(0.099 * c.totals.cnt)).select("attr")))


@query("disc_encode", f"{_PEAK_TREES} SELECT i0.label AS qty, i2.label AS ship, count(*) AS cnt FROM b JOIN i0 ON i0.leaf AND (i0.lo IS NULL OR qty > i0.lo) AND (i0.hi IS NULL OR qty <= i0.hi) JOIN i2 ON i2.leaf AND (i2.lo IS NULL OR ship > i2.lo) AND (i2.hi IS NULL OR ship <= i2.hi) GROUP BY ALL")
def disc_encode(spark, d):
    c = catalog(spark, d, PEAK)
    coded = cell_ops.encode(rows(spark, d, PEAK), c)
    return coded.groupBy("c0", "c2").agg(F.count("*").alias("cnt")).select(F.try_element_at(c.labels(), "c0").alias("qty"), F.try_element_at(c.labels(), "c2").alias("ship"), "cnt")


@query("win_prefix_two_level", _PEAK_HISTS + " SELECT CAST(round(v * 1000000) AS BIGINT) AS v, CAST(sum(c) OVER (ORDER BY v ROWS UNBOUNDED PRECEDING) AS BIGINT) AS l_cnt, CAST(sum(s) OVER (ORDER BY v ROWS UNBOUNDED PRECEDING) AS BIGINT) AS l_o_sum FROM h2")
def win_prefix_two_level(spark, d):
    return hist_ops.two_level_prefix(_hist(spark, d)).where("attr_id = 2").select(F.round(F.col("v") * 1000000).cast("long").alias("v"), "l_cnt", "l_o_sum")


# --- exploration ----------------------------------------------------------------------------------


@query("exp_cells", f"{_PEAK_TREES} SELECT i0.label AS qty, i1.label AS price, i2.label AS ship, count(*) AS cnt, CAST(sum(o) AS BIGINT) AS o_sum FROM b "
       + " ".join(f"JOIN i{k} ON i{k}.leaf AND (i{k}.lo IS NULL OR {a.name} > i{k}.lo) AND (i{k}.hi IS NULL OR {a.name} <= i{k}.hi)" for k, a in enumerate(PEAK.attributes)) + " GROUP BY ALL")
def exp_cells(spark, d):
    c, cells = prepared(spark, d, PEAK, 0.05)
    return cells.select(*(F.try_element_at(c.labels(), F.col(f"c{k}")).alias(n) for k, n in enumerate(PEAK.names)), "cnt", "o_sum")


query("exp_base", sql.explored(PEAK, 0.1, 0.025, leaves=True) + REP)(lambda spark, d: measures.reported(base_patterns(spark, d, PEAK, 0.025)))
query("base_tree_leaves", sql.explored(SCREENING, 0.1, 0.05, 3, leaves=True) + REP)(lambda spark, d: measures.reported(base_patterns(spark, d, SCREENING, 0.05, max_len=3)))
query("exp_generalized", sql.explored(PEAK, 0.1, 0.025) + REP)(lambda spark, d: measures.reported(patterns(spark, d, PEAK, 0.025)))
for _s in ("cube", "levelwise", "growth"):
    query(f"exp_{_s}", sql.explored(PEAK, 0.1, 0.05) + REP)(lambda spark, d, s=_s: measures.reported(patterns(spark, d, PEAK, 0.05, strategy=s)))
query("exp_auto", sql.explored(SCREENING, 0.1, 0.05, 2) + REP)(lambda spark, d: measures.reported(patterns(spark, d, SCREENING, 0.05, max_len=2)))
query("exp_maxlen", sql.explored(PEAK, 0.1, 0.05, 2) + REP)(lambda spark, d: measures.reported(patterns(spark, d, PEAK, 0.05, max_len=2)))
query("exp_taxonomy_mix", sql.explored(REV3, 0.1, 0.05, 3) + REP)(lambda spark, d: measures.reported(patterns(spark, d, REV3, 0.05, max_len=3)))
for _k, _o, _by in (("exp_top_pos", "divergence DESC", "divergence"), ("exp_top_neg", "divergence", "negative"), ("exp_top_abs", "abs(divergence) DESC", "absolute")):
    query(_k, sql.explored(SCR, 0.1, 0.05, 2) + REP + f" ORDER BY {_o}, pattern LIMIT 10")(
        lambda spark, d, by=_by: measures.reported(measures.best(patterns(spark, d, SCR, 0.05, max_len=2), by, 10))
    )


@query("exp_support_levels", sql.explored(PEAK, 0.1, 0.01) + " UNION ALL ".join(f"SELECT {s}::DOUBLE AS min_support, length, count(*) AS patterns, max(divergence) AS max_divergence FROM p WHERE cnt >= {sql.least(s)} GROUP BY length" for s in (0.05, 0.025, 0.01)))
def exp_support_levels(spark, d):
    """One exploration at the least support serves all."""
    p, n = patterns(spark, d, PEAK, 0.01), catalog(spark, d, PEAK).totals.cnt
    parts = [p.where(F.col("cnt") >= least_count(s, n)).groupBy(F.lit(s).alias("min_support"), "length").agg(F.count("*").alias("patterns"), F.round(F.max("divergence"), 6).alias("max_divergence")) for s in (0.05, 0.025, 0.01)]
    return parts[0].union(parts[1]).union(parts[2])


@query("exp_check_one_per_attr", sql.zero("exp_check_one_per_attr"))
def exp_check_one_per_attr(spark, d):
    c = catalog(spark, d, SCR)
    from ..operators.items import literal_map

    attrs = literal_map({i.item_id: i.attr_id for i in c.items})
    of = F.transform("items", lambda i: F.element_at(attrs, i))
    return verdict("exp_check_one_per_attr", patterns(spark, d, SCR, 0.05, max_len=2).where(F.size(F.array_distinct(of)) < F.size("items")))


@query("exp_check_superset", sql.zero("exp_check_superset"))
def exp_check_superset(spark, d):
    base, full = base_patterns(spark, d, PEAK, 0.025), patterns(spark, d, PEAK, 0.025)
    lower = full.agg(F.max("divergence").alias("a")).crossJoin(base.agg(F.max("divergence").alias("b"))).where("a < b").select(F.lit("max").alias("pattern"))
    return verdict("exp_check_superset", base.join(full, "items", "left_anti").select(F.col("key").alias("pattern")).union(lower))


@query("exp_root_excluded", sql.zero("exp_root_excluded"))
def exp_root_excluded(spark, d):
    return verdict("exp_root_excluded", patterns(spark, d, PEAK, 0.05).where(F.contains("key", F.lit("(-inf,inf]"))))


@query("exp_check_strategies", sql.zero("exp_check_strategies"))
def exp_check_strategies(spark, d):
    own = catalog(spark, d, PEAK)
    cells = ex.prepared_cells(rows(spark, d, PEAK), own, 0.05)  # of the table, whatever other queries hold
    a, b, c = (cut(ex.mine_cells(cells, own, 0.05, None, s).patterns.select("items", "cnt", "n_def", "o_sum")) for s in ("cube", "levelwise", "growth"))
    return verdict("exp_check_strategies", a.exceptAll(b).union(b.exceptAll(a)).union(a.exceptAll(c)).union(c.exceptAll(a)))


@query("exp_multi_outcome", f"SELECT flag, count(*) AS cnt, round(avg(CASE WHEN NOT truth THEN CAST(pred AS INT) END), 6) AS fpr, round(avg(CASE WHEN truth THEN 1 - CAST(pred AS INT) END), 6) AS fnr, round(avg(CAST(truth <> pred AS INT)), 6) AS error FROM ({sql.duck(SCREENING)}) GROUP BY flag")
def exp_multi_outcome(spark, d):
    t, p = F.col("truth"), F.col("pred")
    return rows(spark, d, SCREENING).groupBy("flag").agg(F.count("*").alias("cnt"), F.round(F.avg(out.fpr(t, p)), 6).alias("fpr"), F.round(F.avg(out.fnr(t, p)), 6).alias("fnr"), F.round(F.avg(out.error_rate(t, p)), 6).alias("error"))


@query("exp_merge_cells", sql.explored(PEAK, 0.1, 0.05) + REP)
def exp_merge_cells(spark, d):
    """Cells of two halves of the rows, merged, give the whole's patterns."""
    c, df = catalog(spark, d, PEAK), rows(spark, d, PEAK)
    kept = c.frequent(0.05)
    halves = [cell_ops.build(df.where(w), c, kept) for w in ("truth", "NOT truth")]
    return measures.reported(ex.mine_cells(cell_ops.merge_cells(*halves), c, 0.05, kept=kept).patterns)


@query("exp_export", f"{_PEAK_TREES} SELECT label AS item, cnt FROM ({_ALL_ITEMS}) WHERE leaf")
def exp_export(spark, d):
    return catalog(spark, d, PEAK).frame(spark).where("is_leaf").select(F.col("label").alias("item"), "cnt")


# --- polarity -------------------------------------------------------------------------------------

query("pol_positive", sql.explored(PEAK, 0.1, 0.025, polarity=1) + REP)(lambda spark, d: measures.reported(pruned_patterns(spark, d, PEAK, 0.025, "positive")))
query("pol_negative", sql.explored(PEAK, 0.1, 0.025, polarity=-1) + REP)(lambda spark, d: measures.reported(pruned_patterns(spark, d, PEAK, 0.025, "negative")))
_BOTH = (
    "WITH " + ",\n".join(sql.ctes(SCR, 0.1) + [x.replace("l AS MATERIALIZED", f"l{n} AS MATERIALIZED", 1) for n, s in (("a", 1), ("b", -1)) for x in sql.long_table(SCR, 0.05, polarity=s)]
    + sql.patterns(0.05, 2, name="pa", long="la") + sql.patterns(0.05, 2, name="pb", long="lb") + ["p AS (SELECT * FROM pa UNION SELECT * FROM pb)"]) + " "
)
query("pol_both", _BOTH + REP)(lambda spark, d: measures.reported(pruned_patterns(spark, d, SCR, 0.05, "both", max_len=2)))
query("pol_scope_all", sql.explored(SCR, 0.1, 0.05, 2, polarity=1, scope_all=True) + REP)(lambda spark, d: measures.reported(pruned_patterns(spark, d, SCR, 0.05, "positive", "all", max_len=2)))


@query("pol_check_subset", sql.zero("pol_check_subset"))
def pol_check_subset(spark, d):
    full, part = patterns(spark, d, PEAK, 0.025), pruned_patterns(spark, d, PEAK, 0.025)
    return verdict("pol_check_subset", ex.compare(full, part).where("d_part IS NOT NULL AND NOT d_full <=> d_part"))


def _signed(w: Workload, s: float, max_len: int) -> str:
    return (
        "WITH " + ",\n".join(sql.ctes(w, 0.1) + sql.long_table(w, s) + [x.replace("l AS MATERIALIZED", f"l{n} AS MATERIALIZED", 1) for n, p in (("a", 1), ("b", -1)) for x in sql.long_table(w, s, polarity=p)]
        + sql.patterns(s, max_len, w.scale, "pf", "l") + sql.patterns(s, max_len, w.scale, "pa", "la") + sql.patterns(s, max_len, w.scale, "pb", "lb") + ["pp AS (SELECT * FROM pa UNION SELECT * FROM pb)"]) + " "
    )


@query("pol_loss", _signed(PEAK, 0.025, 3) + "SELECT (SELECT max(divergence) FROM pf) AS complete, (SELECT max(divergence) FROM pp) AS pruned, round((SELECT max(divergence) FROM pf) - (SELECT max(divergence) FROM pp), 6) AS loss")
def pol_loss(spark, d):
    a, b = patterns(spark, d, PEAK, 0.025), pruned_patterns(spark, d, PEAK, 0.025)
    m = lambda p, n: p.agg(F.round(F.max("divergence"), 6).alias(n))
    return m(a, "complete").crossJoin(m(b, "pruned")).select("complete", "pruned", F.round(F.col("complete") - F.col("pruned"), 6).alias("loss"))


@query("pol_speedup", _signed(PEAK, 0.01, 3) + "SELECT (SELECT count(*) FROM pf) AS complete, (SELECT count(*) FROM pp) AS pruned")
def pol_speedup(spark, d):
    a, b = patterns(spark, d, PEAK, 0.01), pruned_patterns(spark, d, PEAK, 0.01)
    return a.agg(F.count("*").alias("complete")).crossJoin(b.agg(F.count("*").alias("pruned")))


# --- measures -------------------------------------------------------------------------------------

_P = sql.explored(PEAK, 0.1, 0.05)
for _key, _cols in (("m_support", ["support"]), ("m_value", ["value"]), ("m_divergence", ["divergence"]), ("m_welch_t", ["t"])):
    query(_key, _P + f"SELECT pattern, {', '.join(_cols)} FROM p")(lambda spark, d, c=_cols: measures.reported(patterns(spark, d, PEAK, 0.05)).select("pattern", *c))


@query("m_welch_p")
def m_welch_p(spark, d):
    p, t = patterns(spark, d, PEAK, 0.05), catalog(spark, d, PEAK).totals
    return p.select(F.col("key").alias("pattern"), F.round("t", 4).alias("t"), F.round(welch_p("t", measures.welch_dof(t)), 9).alias("p"))


_K = "CAST(sum(o) AS DOUBLE)", "CAST(count(o) AS DOUBLE)"


def _per_pattern(expr: str) -> str:
    """A measure over the rows of each pattern of one or two items."""
    return (
        "WITH " + ",\n".join(sql.ctes(PEAK, 0.1) + sql.long_table(PEAK, 0.05)) + f" SELECT l0.label AS pattern, {expr} FROM l AS l0 JOIN b USING (rid) GROUP BY 1 HAVING count(*) >= {sql.least(0.05)} "
        f"UNION ALL SELECT l0.label || ' & ' || l1.label, {expr} FROM l AS l0 JOIN l AS l1 ON l1.rid = l0.rid AND l1.a > l0.a JOIN b ON b.rid = l0.rid GROUP BY ALL HAVING count(*) >= {sql.least(0.05)}"
    )


_S, _N = _K
_SD, _ND = "(SELECT CAST(s AS DOUBLE) FROM t)", "(SELECT CAST(d AS DOUBLE) FROM t)"
_MOM = lambda k, n: (f"(({k} + 1) / ({n} + 2))", f"(({k} + 1) * ({n} - {k} + 1) / (({n} + 2) * ({n} + 2) * ({n} + 3)))")
(_M1, _V1), (_M2, _V2) = _MOM(_S, _N), _MOM(_SD, _ND)


@query("m_welch_beta", _per_pattern(f"round(abs({_M1} - {_M2}) / sqrt({_V1} + {_V2}), 4) AS t"))
def m_welch_beta(spark, d):
    t = catalog(spark, d, PEAK).totals
    return patterns(spark, d, PEAK, 0.05, max_len=2).select(F.col("key").alias("pattern"), F.round(measures.welch_t(t, posterior=True), 4).alias("t"))


_ER, _ERC = f"({_S} / {_N})", f"(({_SD} - {_S}) / ({_ND} - {_N}))"
@query("m_effect_size", _per_pattern(f"round(sqrt(2) * ({_ER} - {_ERC}) / sqrt({_ER} * (1 - {_ER}) + {_ERC} * (1 - {_ERC})), 6) AS effect"))
def m_effect_size(spark, d):
    t = catalog(spark, d, PEAK).totals
    return patterns(spark, d, PEAK, 0.05, max_len=2).select(F.col("key").alias("pattern"), F.round(measures.effect_size(t), 6).alias("effect"))


@query("m_slice_score", _per_pattern(f"round(0.95 * ({_ER} / ({_SD} / {_ND}) - 1) - 0.05 * ((SELECT CAST(n AS DOUBLE) FROM t) / count(*) - 1), 6) AS score"))
def m_slice_score(spark, d):
    t = catalog(spark, d, PEAK).totals
    return patterns(spark, d, PEAK, 0.05, max_len=2).select(F.col("key").alias("pattern"), F.round(F.lit(0.95) * (measures.value() / F.lit(t.value) - 1) - F.lit(0.05) * (F.lit(t.cnt) / F.col("cnt") - 1), 6).alias("score"))


@query("m_entropy", f"SELECT flag, round({sql._entropy('sum(o)', 'count(o)')}, 6) AS entropy FROM ({sql.duck(SCREENING)}) GROUP BY flag")
def m_entropy(spark, d):
    return rows(spark, d, SCREENING).groupBy("flag").agg(F.sum("o").alias("s"), F.count("o").alias("n")).select("flag", F.round(disc.entropy(F.col("s"), F.col("n")), 6).alias("entropy"))


@query("m_max_divergence", sql.explored(PEAK, 0.1, 0.025) + "SELECT 'hierarchical' AS mode, max(divergence) AS max_divergence FROM p")
def m_max_divergence(spark, d):
    return patterns(spark, d, PEAK, 0.025).agg(F.round(F.max("divergence"), 6).alias("max_divergence")).select(F.lit("hierarchical").alias("mode"), "max_divergence")


@query("m_extremes", sql.explored(SCR, 0.1, 0.05, 2) + "SELECT max(divergence) AS max_divergence, min(divergence) AS min_divergence, max(abs(divergence)) AS max_abs_divergence, count(*) AS patterns FROM p")
def m_extremes(spark, d):
    return measures.extremes(measures.reported(patterns(spark, d, SCR, 0.05, max_len=2)))


@query("m_item_counts", f"{_PEAK_TREES} " + " UNION ALL ".join(f"SELECT '{n}' AS attr, CAST(count(*) AS INT) AS items, CAST(sum(CAST(leaf AS INT)) AS INT) AS leaves, CAST(max(lvl) AS INT) AS depth FROM i{k} WHERE lvl > 0" for k, n in enumerate(PEAK.names)))
def m_item_counts(spark, d):
    return measures.item_counts(catalog(spark, d, PEAK), spark)


@query("m_pattern_counts", sql.explored(PEAK, 0.1, 0.01) + "SELECT length, count(*) AS patterns FROM p GROUP BY length")
def m_pattern_counts(spark, d):
    return measures.pattern_counts(patterns(spark, d, PEAK, 0.01))


@query("m_best_ranges", sql.explored(PEAK, 0.1, 0.025) + "SELECT unnest(string_split((SELECT pattern FROM p ORDER BY divergence DESC, pattern LIMIT 1), ' & ')) AS label")
def m_best_ranges(spark, d):
    return measures.best_ranges(patterns(spark, d, PEAK, 0.025), catalog(spark, d, PEAK), spark).select("label")


_BEST = "best AS (SELECT string_split(pattern, ' & ') AS parts, divergence FROM p ORDER BY divergence DESC, pattern LIMIT 1)"
_WITHIN = " AND ".join(
    f"coalesce((SELECT (lo IS NULL OR {n} > lo) AND (hi IS NULL OR {n} <= hi) FROM i{k}, best WHERE lvl > 0 AND list_contains(parts, label)), TRUE)" for k, n in enumerate(PEAK.names)
)


@query("m_planted_overlap", sql.explored(PEAK, 0.1, 0.025).rstrip() + f", {_BEST}, f AS (SELECT {_WITHIN} AS found, (qty - 1) * (qty - 1) + (price - 0.5) * (price - 0.5) + (ship - 2) * (ship - 2) <= 2 AS planted FROM b), "
       "c AS (SELECT count(*) FILTER (found AND planted) AS x, count(*) FILTER (found) AS y, count(*) FILTER (planted) AS z FROM f) "
       "SELECT x AS both, y AS found, z AS planted, round(x / y, 6) AS precision, round(x / z, 6) AS recall, round(x / (y + z - x), 6) AS jaccard FROM c")  # fmt: skip
def m_planted_overlap(spark, d):
    """Rows of the best pattern against rows within a unit of the planted centre."""
    c = catalog(spark, d, PEAK)
    found = F.lit(True)
    for r in measures.best(patterns(spark, d, PEAK, 0.025)).select(F.explode("items").alias("i")).collect():  # one pattern
        i = c[r["i"]]
        found = found & range_predicate(F.col(i.attr), i.lo, i.hi)
    planted = F.expr("(qty - 1) * (qty - 1) + (price - 0.5) * (price - 0.5) + (ship - 2) * (ship - 2) <= 2")
    return measures.overlap(rows(spark, d, PEAK), found, planted)


_RATIO = sql.explored(PEAK, 0.1, 0.025)
@query("m_gain_ratio", _RATIO.rstrip() + ",\n" + ",\n".join(x.replace("l AS MATERIALIZED", "lb AS MATERIALIZED", 1) for x in sql.long_table(PEAK, 0.025, leaves=True)) + ",\n" + sql.patterns(0.025, 3, name="pb", long="lb")[0]
       + " SELECT (SELECT max(divergence) FROM pb) AS base, (SELECT max(divergence) FROM p) AS hierarchical, round((SELECT max(divergence) FROM p) / (SELECT max(divergence) FROM pb), 4) AS ratio")
def m_gain_ratio(spark, d):
    m = lambda p, n: measures.reported(p).agg(F.max("divergence").alias(n))
    return m(base_patterns(spark, d, PEAK, 0.025), "base").crossJoin(m(patterns(spark, d, PEAK, 0.025), "hierarchical")).select("base", "hierarchical", F.round(F.col("hierarchical") / F.col("base"), 4).alias("ratio"))


@query("m_bh")
def m_bh(spark, d):
    return measures.benjamini_hochberg(m_welch_p(spark, d), 0.05)


# --- lattice --------------------------------------------------------------------------------------


@query("lat_parents", sql.explored(PEAK, 0.1, 0.05) + "SELECT c.pattern AS child, q.pattern AS parent FROM p AS c JOIN p AS q ON q.length = c.length - 1 AND list_has_all(string_split(c.pattern, ' & '), string_split(q.pattern, ' & '))")
def lat_parents(spark, d):
    c = catalog(spark, d, PEAK)
    return lattice.named(lattice.edges(patterns(spark, d, PEAK, 0.05), c).where("step = 'drop'"), c).select("child", "parent")


_GENERAL = ", ".join(f"u{k} AS (SELECT c.label AS low, q.label AS up FROM i{k} AS c JOIN i{k} AS q ON q.lvl = c.lvl - 1 AND q.lvl > 0 AND (q.lo IS NULL OR q.lo <= c.lo) AND (q.hi IS NULL OR q.hi >= c.hi))" for k in range(3))
@query("lat_children", sql.explored(PEAK, 0.1, 0.05).rstrip() + ", " + _GENERAL + ", u AS (" + " UNION ALL ".join(f"SELECT * FROM u{k}" for k in range(3)) + ") SELECT q.pattern AS parent, c.pattern AS child FROM p AS c, u JOIN p AS q ON TRUE "
       "WHERE list_contains(string_split(c.pattern, ' & '), u.low) AND q.length = c.length AND array_to_string(list_transform(string_split(c.pattern, ' & '), lambda x: CASE WHEN x = u.low THEN u.up ELSE x END), ' & ') = q.pattern")  # fmt: skip
def lat_children(spark, d):
    c = catalog(spark, d, PEAK)
    return lattice.named(lattice.edges(patterns(spark, d, PEAK, 0.05), c).where("step = 'generalise'"), c).select("parent", "child")


@query("lat_path", sql.explored(PEAK, 0.1, 0.025).rstrip() + f", {_BEST}, s AS (SELECT CAST(unnest(range(1, len(parts) + 1)) AS INT) AS step, parts FROM best) SELECT step, p.pattern, p.divergence FROM s JOIN p ON p.pattern = array_to_string(parts[1:step], ' & ')")
def lat_path(spark, d):
    p = patterns(spark, d, PEAK, 0.025)
    return lattice.path(measures.reported(p).select(F.col("pattern").alias("key"), "divergence").join(p.select("items", "key"), "key"), catalog(spark, d, PEAK), measures.best(p).first()["items"]).select("step", F.col("key").alias("pattern"), "divergence")


@query("lat_marginals", sql.explored(PEAK, 0.1, 0.05) + "SELECT c.pattern, x.item, CAST(round(c.divergence * 1000000) AS BIGINT) - CAST(round(q.divergence * 1000000) AS BIGINT) AS contribution_micro FROM p AS c, (SELECT pattern AS pp, unnest(string_split(pattern, ' & ')) AS item FROM p) AS x JOIN p AS q ON TRUE "
       "WHERE x.pp = c.pattern AND q.length = c.length - 1 AND array_to_string(list_filter(string_split(c.pattern, ' & '), lambda y: y <> x.item), ' & ') = q.pattern")  # fmt: skip
def lat_marginals(spark, d):
    p = patterns(spark, d, PEAK, 0.05)
    shown = measures.reported(p).select(F.col("pattern").alias("key"), "divergence").join(p.select("items", "key", "pattern"), "key")
    return lattice.marginals(shown, catalog(spark, d, PEAK)).select(F.col("key").alias("pattern"), "item", F.round(F.col("contribution") * 1000000).cast("long").alias("contribution_micro"))


_UP = ", ".join(f"u{k} AS (SELECT c.label AS low, q.label AS up FROM i{k} AS c JOIN i{k} AS q ON q.lvl = c.lvl - 1 AND q.lvl > 0 AND (q.lo IS NULL OR q.lo <= c.lo) AND (q.hi IS NULL OR q.hi >= c.hi))" for k in range(3))


@query("lat_nonredundant", sql.explored(PEAK, 0.1, 0.05).rstrip() + f", {_UP}, u AS (SELECT * FROM u0 UNION ALL SELECT * FROM u1 UNION ALL SELECT * FROM u2), "
       "x AS (SELECT pattern, divergence, string_split(pattern, ' & ') AS parts, unnest(string_split(pattern, ' & ')) AS item FROM p), "
       "k AS (SELECT pattern, divergence, array_to_string(list_filter(parts, lambda y: y <> item), ' & ') AS parent FROM x "
       "UNION ALL SELECT pattern, divergence, array_to_string(list_transform(parts, lambda y: CASE WHEN y = item THEN up ELSE y END), ' & ') FROM x JOIN u ON u.low = x.item) "
       "SELECT pattern, divergence FROM p WHERE pattern NOT IN (SELECT k.pattern FROM k JOIN p AS q ON q.pattern = k.parent WHERE round(abs(abs(k.divergence) - abs(q.divergence)), 6) <= 0.01)")  # fmt: skip
def lat_nonredundant(spark, d):
    """Patterns none of whose parents is within a hundredth, by divergences of six places."""
    p, c = patterns(spark, d, PEAK, 0.05), catalog(spark, d, PEAK)
    shown = measures.reported(p).select(F.col("pattern").alias("key"), "divergence").join(p.select("items", "key"), "key")
    return lattice.nonredundant(shown, c, 0.01).select(F.col("key").alias("pattern"), "divergence")
