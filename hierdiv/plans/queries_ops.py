"""Queries of the sources, relational operators, functions and streams around the methods."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..functions.ml import HierarchicalDiscretizer
from ..functions.outcomes import accumulate
from ..functions.stats import welch_p
from ..operators import explore as ex
from ..operators import measures
from ..operators.discretize import discretize
from ..session import cut, table
from ..sources import sinks
from ..sources.peak import PeakSource
from ..spec import Attribute
from ..streaming import windows
from . import oracles as sql
from .queries_core import catalog, patterns, prepared
from .workloads import PEAK, REVENUE, SCREENING, duck, rows

Q: dict = {}
O: dict[str, str] = {}


def query(key: str, oracle: str | None = None):
    def put(f):
        Q[key] = f
        if oracle is not None:
            O[key] = oracle
        return f

    return put


def _t(spark, d, *names):
    return [table(spark, d, n) for n in names]


_REP05 = sql.explored(PEAK, 0.1, 0.05)
_COLS = ["pattern", "length", "cnt", "n_def", "support", "value", "divergence", "t"]


def _rep(spark, d) -> DataFrame:
    return measures.reported(patterns(spark, d, PEAK, 0.05))


# --- sources and sinks ----------------------------------------------------------------------------

_TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query("src_parquet", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in _TABLES))
def src_parquet(spark, d):
    out = None
    for t in _TABLES:
        p = table(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = p if out is None else out.union(p)
    return out


for _kind in ("csv", "json", "orc"):
    query(f"src_roundtrip_{_kind}", _REP05 + f"SELECT {', '.join(_COLS)} FROM p")(lambda spark, d, k=_kind: sinks.round_trip(_rep(spark, d), k))


@query("sink_partitioned", _REP05 + "SELECT pattern, cnt FROM p WHERE length = 2")
def sink_partitioned(spark, d):
    return sinks.partitioned(_rep(spark, d), "length").where("length = 2").select("pattern", "cnt")


@query("src_sql_view", _REP05 + "SELECT pattern, divergence FROM p WHERE divergence > 0.05 AND length <= 2")
def src_sql_view(spark, d):
    return spark.sql("SELECT pattern, divergence FROM {p} WHERE divergence > :least AND length <= :longest", {"least": 0.05, "longest": 2}, p=_rep(spark, d))


@query("src_peak_datasource", "WITH r AS (SELECT range AS id FROM range(2000)) SELECT id, CAST(round(1000000 * (10 * CAST(CAST('0x' || substr(md5(id || '|x0'), 1, 7) AS BIGINT) AS DOUBLE) / 268435456 - 5)) AS BIGINT) AS x0 FROM r")
def src_peak_datasource(spark, d):
    spark.dataSource.register(PeakSource)
    return spark.read.format("peak").option("rows", 2000).load().select("id", F.round(F.col("x0") * 1000000).cast("long").alias("x0"))


@query("src_json_props", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def src_json_props(spark, d):
    return table(spark, d, "events").select(F.from_json("props", "k long")["k"].alias("k")).groupBy("k").agg(F.count("*").alias("n"))


# --- joins ----------------------------------------------------------------------------------------

_WIDE = f"SELECT region, noun, count(*) AS cnt, CAST(sum(o) AS BIGINT) AS o_sum FROM ({duck(REVENUE)}) GROUP BY ALL"


@query("j_wide", _WIDE)
def j_wide(spark, d):
    return rows(spark, d, REVENUE).groupBy("region", "noun").agg(F.count("*").alias("cnt"), F.sum("o").alias("o_sum"))


_NR = "SELECT r_name, count(*) AS n FROM nation JOIN region ON r_regionkey = n_regionkey GROUP BY 1"


@query("j_broadcast", _NR)
def j_broadcast(spark, d):
    n, r = _t(spark, d, "nation", "region")
    return n.join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("r_name").agg(F.count("*").alias("n"))


_LO = "SELECT o_orderstatus, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY 1"
for _key, _hint in (("j_sort_merge", "merge"), ("j_shuffle_hash", "shuffle_hash")):

    @query(_key, _LO)
    def _hinted(spark, d, hint=_hint):
        li, o = _t(spark, d, "lineitem", "orders")
        return li.join(o.hint(hint), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("qty"))


@query("j_left_labels", "SELECT lang, count(*) AS cnt, count(toxic) AS n_def, CAST(coalesce(sum(toxic), 0) AS BIGINT) AS o_sum FROM documents AS d LEFT JOIN labels AS l ON l.doc_id = d.doc_id GROUP BY 1")
def j_left_labels(spark, d):
    docs, labels = _t(spark, d, "documents", "labels")
    return docs.select("doc_id", "lang").join(labels, "doc_id", "left").groupBy("lang").agg(F.count("*").alias("cnt"), F.count("toxic").alias("n_def"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("o_sum"))


@query("j_full_compare", _REP05.rstrip() + ",\n" + ",\n".join(x.replace("l AS MATERIALIZED", "lb AS MATERIALIZED", 1) for x in sql.long_table(PEAK, 0.05, leaves=True)) + ",\n" + sql.patterns(0.05, 3, name="pb", long="lb")[0]
       + " SELECT coalesce(p.pattern, pb.pattern) AS pattern, p.divergence AS d_full, pb.divergence AS d_part FROM p FULL JOIN pb ON pb.pattern = p.pattern")
def j_full_compare(spark, d):
    from .queries_core import base_patterns

    near = lambda c: F.round(F.col(c) + F.lit(1e-10), 6).alias(c)
    return ex.compare(patterns(spark, d, PEAK, 0.05), base_patterns(spark, d, PEAK, 0.05)).select(F.col("key").alias("pattern"), near("d_full"), near("d_part"))


@query("j_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def j_semi(spark, d):
    c, o = _t(spark, d, "customer", "orders")
    return c.join(o.where("o_totalprice > 400000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@query("j_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def j_anti(spark, d):
    c, o = _t(spark, d, "customer", "orders")
    return c.join(o, F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


_TREES = "WITH " + ",\n".join(sql.ctes(PEAK, 0.1))


@query("j_range_items", f"{_TREES} SELECT label, count(*) AS n FROM b JOIN i0 ON (lo IS NULL OR qty > lo) AND (hi IS NULL OR qty <= hi) WHERE lvl > 0 GROUP BY 1")
def j_range_items(spark, d):
    items = catalog(spark, d, PEAK).frame(spark).where("attr = 'qty' AND kind = 'range'").select("label", "lo", "hi")  # at most 2/s_t rows
    hit = (F.col("lo").isNull() | (F.col("qty") > F.col("lo"))) & (F.col("hi").isNull() | (F.col("qty") <= F.col("hi")))
    return rows(spark, d, PEAK).select("qty").join(F.broadcast(items), hit).groupBy("label").agg(F.count("*").alias("n"))


@query("j_theta_pairs", "SELECT a.n_name AS x, b.n_name AS y FROM nation AS a JOIN nation AS b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def j_theta_pairs(spark, d):
    n = table(spark, d, "nation")
    a, b = n.select("n_regionkey", F.col("n_nationkey").alias("i"), F.col("n_name").alias("x")), n.select("n_regionkey", F.col("n_nationkey").alias("j"), F.col("n_name").alias("y"))
    return a.join(b, "n_regionkey").where("i < j").select("x", "y")


@query("j_asof_events", "SELECT p.event_id, (SELECT max_by(e.event_type, struct_pack(t := e.ts, i := e.event_id)) FROM events AS e WHERE e.user_id = p.user_id AND e.event_type <> 'purchase' AND (e.ts < p.ts OR (e.ts = p.ts AND e.event_id < p.event_id))) AS before FROM events AS p WHERE p.event_type = 'purchase'")
def j_asof_events(spark, d):
    """The last other event before each purchase of a user: a window over both, no join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    other = F.when(F.col("event_type") != "purchase", F.col("event_type"))
    return table(spark, d, "events").withColumn("before", F.last(other, ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "before")


@query("j_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events AS a JOIN events AS b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def j_interval_events(spark, d):
    """Events of one user within an hour: equal user and hour bucket, each event in its own bucket and asked in two."""
    e = table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    a = e.select("user_id", F.col("event_id").alias("a"), F.col("us").alias("ua"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)).alias("h"))
    b = e.select("user_id", F.col("event_id").alias("b"), F.col("us").alias("ub"), F.floor(F.col("us") / hour).alias("h"))
    return a.join(b, ["user_id", "h"]).where(f"ub > ua AND ub <= ua + {hour}").select("a", "b")


@query("j_cross", "SELECT r_name, n_name FROM region, nation WHERE n_nationkey < 5")
def j_cross(spark, d):
    r, n = _t(spark, d, "region", "nation")
    return r.crossJoin(F.broadcast(n.where("n_nationkey < 5"))).select("r_name", "n_name")  # a handful of rows


@query("j_null_safe", "WITH w AS (SELECT nullif(n_regionkey, 0) AS k, n_name FROM nation) SELECT a.n_name AS x, b.n_name AS y FROM w AS a JOIN w AS b ON a.k IS NOT DISTINCT FROM b.k WHERE a.n_name < b.n_name")
def j_null_safe(spark, d):
    w = table(spark, d, "nation").select(F.nullif("n_regionkey", F.lit(0)).alias("k"), "n_name")
    a, b = w.select("k", F.col("n_name").alias("x")), w.select(F.col("k").alias("j"), F.col("n_name").alias("y"))
    return a.join(b, F.col("k").eqNullSafe(F.col("j"))).where("x < y").select("x", "y")


@query("j_lateral", "SELECT n_name, part FROM (SELECT n_name, unnest(string_split(n_name, ' ')) AS part FROM nation)")
def j_lateral(spark, d):
    n = table(spark, d, "nation")
    return n.lateralJoin(spark.tvf.explode(F.split(F.col("n_name").outer(), " "))).select("n_name", F.col("col").alias("part"))


# --- aggregation ----------------------------------------------------------------------------------

_LI = "lineitem"
_GS = "count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty"


def _agg():
    return F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("qty")


@query("f_predicates", "SELECT count(*) AS n FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type IN (SELECT p_type FROM part WHERE p_size = 1) AND p_name LIKE '%widget' AND regexp_matches(p_brand, '[13]$')")
def f_predicates(spark, d):
    p = table(spark, d, "part")
    return p.where(F.col("p_size").between(10, 20) & F.col("p_name").like("%widget") & F.col("p_brand").rlike("[13]$")).join(p.where("p_size = 1").select("p_type").distinct(), "p_type", "left_semi").agg(F.count("*").alias("n"))


@query("a_hash", f"SELECT l_returnflag, l_linestatus, {_GS} FROM lineitem GROUP BY ALL")
def a_hash(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(*_agg())


@query("a_max_by", "SELECT l_returnflag, max_by(l_partkey, struct_pack(a := l_extendedprice, b := l_orderkey, c := l_linenumber, e := l_partkey)) AS part FROM lineitem GROUP BY 1")
def a_max_by(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.max_by("l_partkey", F.struct("l_extendedprice", "l_orderkey", "l_linenumber", "l_partkey")).alias("part"))


@query("a_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def a_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("a_approx")
def a_approx(spark, d):
    k = F.kll_sketch_agg_double(F.col("l_extendedprice").cast("double"))
    return table(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("median"), F.kll_sketch_get_quantile_double(k, F.lit(0.5)).alias("kll_median"))


for _key, _spark_f, _sql_g in (
    ("a_grouping_sets", lambda t: t.groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus"), "GROUPING SETS ((l_returnflag), (l_linestatus))"),
    ("a_cube", lambda t: t.cube("l_returnflag", "l_linestatus"), "CUBE (l_returnflag, l_linestatus)"),
    ("a_rollup", lambda t: t.rollup("l_returnflag", "l_linestatus"), "ROLLUP (l_returnflag, l_linestatus)"),
):

    @query(_key, f"SELECT l_returnflag, l_linestatus, {_GS} FROM lineitem GROUP BY {_sql_g}")
    def _sets(spark, d, f=_spark_f):
        return f(table(spark, d, "lineitem")).agg(*_agg()).select("l_returnflag", "l_linestatus", "n", "qty")


@query("a_pivot", "SELECT l_returnflag, count_if(l_linestatus = 'O') AS O, count_if(l_linestatus = 'F') AS F FROM lineitem GROUP BY 1")
def a_pivot(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count(F.lit(1)))


@query("a_unpivot", "SELECT r_regionkey, 'r_name' AS field, r_name AS v FROM region UNION ALL SELECT r_regionkey, 'upper', upper(r_name) FROM region")
def a_unpivot(spark, d):
    return table(spark, d, "region").select("r_regionkey", "r_name", F.upper("r_name").alias("upper")).unpivot("r_regionkey", ["r_name", "upper"], "field", "v")


@query("a_moments", "SELECT event_type, round(avg(value), 6) AS mean, round(var_samp(value), 4) AS var, round(stddev_samp(value), 4) AS sd FROM events GROUP BY 1")
def a_moments(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.round(F.avg("value"), 6).alias("mean"), F.round(F.var_samp("value"), 4).alias("var"), F.round(F.stddev_samp("value"), 4).alias("sd"))


@query("a_count_if", f"SELECT flag, count_if(o = 1) AS k_pos, count_if(o = 0) AS k_neg, count_if(o IS NULL) AS bottom FROM ({duck(SCREENING)}) GROUP BY 1")
def a_count_if(spark, d):
    return rows(spark, d, SCREENING).groupBy("flag").agg(F.count_if(F.col("o") == 1).alias("k_pos"), F.count_if(F.col("o") == 0).alias("k_neg"), F.count_if(F.col("o").isNull()).alias("bottom"))


@query("a_collect", "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation JOIN region ON r_regionkey = n_regionkey GROUP BY 1")
def a_collect(spark, d):
    n, r = _t(spark, d, "nation", "region")
    return n.join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("r_name").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("nations"))


# --- windows, sorting, sets, subqueries -----------------------------------------------------------


@query("win_prefix", "SELECT n_regionkey, n_nationkey, sum(n_nationkey) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey ROWS UNBOUNDED PRECEDING)::BIGINT AS upto FROM nation")
def win_prefix(spark, d):
    w = Window.partitionBy("n_regionkey").orderBy("n_nationkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, d, "nation").select("n_regionkey", "n_nationkey", F.sum("n_nationkey").over(w).cast("long").alias("upto"))


_W = "OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey)"
_WR = "OVER (PARTITION BY p_brand ORDER BY p_size)"


@query("win_ranking", f"SELECT p_partkey, row_number() {_W} AS rn, rank() {_WR} AS rk, dense_rank() {_WR} AS dr, ntile(4) {_W} AS nt, round(percent_rank() {_WR}, 9) AS pr, round(cume_dist() {_WR}, 9) AS cd FROM part")
def win_ranking(spark, d):
    w, r = Window.partitionBy("p_brand").orderBy("p_size", "p_partkey"), Window.partitionBy("p_brand").orderBy("p_size")
    return table(spark, d, "part").select(
        "p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(r).alias("rk"), F.dense_rank().over(r).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(r), 9).alias("pr"), F.round(F.cume_dist().over(r), 9).alias("cd")
    )


@query("win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query("win_range", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
def win_range(spark, d):
    return table(spark, d, "part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-2, 2)).alias("near"))


@query("win_last", "SELECT event_id, first_value(event_type) OVER w AS first_type, last_value(event_type) OVER w AS last_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_last(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, d, "events").select("event_id", F.first("event_type").over(w).alias("first_type"), F.last("event_type").over(w).alias("last_type"))


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_global(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("topk_per_group", "SELECT o_orderstatus, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def topk_per_group(spark, d):
    w = Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_orderstatus", "o_orderkey")


for _key, _name, _op in (("set_union", "UNION", lambda a, b: a.union(b).distinct()), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("set_except", "EXCEPT", lambda a, b: a.exceptAll(b))):

    @query(_key, f"SELECT c_nationkey AS k FROM customer {'EXCEPT ALL' if _name == 'EXCEPT' else _name} SELECT s_nationkey FROM supplier")
    def _set(spark, d, op=_op):
        c, s = _t(spark, d, "customer", "supplier")
        return op(c.select(F.col("c_nationkey").alias("k")), s.select(F.col("s_nationkey").alias("k")))


@query("samp_preview")
def samp_preview(spark, d):
    """A preview of an exploration on a sample; answers are never taken from it."""
    some = rows(spark, d, PEAK).sample(0.1, seed=7)
    return measures.reported(measures.best(ex.explore(some, discretize(some, list(PEAK.attributes), 0.2), 0.1).patterns, k=5))


@query("dedup_items", "SELECT DISTINCT p_type, p_brand FROM part")
def dedup_items(spark, d):
    return table(spark, d, "part").select("p_type", "p_brand").dropDuplicates()


@query("sub_scalar", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
def sub_scalar(spark, d):
    return spark.sql("SELECT c_custkey FROM {c} WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {c})", c=table(spark, d, "customer"))


@query("sub_exists", "SELECT p_partkey FROM part AS a WHERE EXISTS (SELECT 1 FROM part AS b WHERE b.p_brand = a.p_brand AND b.p_size > a.p_size AND b.p_retailprice < a.p_retailprice)")
def sub_exists(spark, d):
    return spark.sql("SELECT p_partkey FROM {p} AS a WHERE EXISTS (SELECT 1 FROM {p} AS b WHERE b.p_brand = a.p_brand AND b.p_size > a.p_size AND b.p_retailprice < a.p_retailprice)", p=table(spark, d, "part"))


_CTE = "WITH RECURSIVE e(child, parent) AS (SELECT n_name, r_name FROM {n} JOIN {r} ON r_regionkey = n_regionkey UNION ALL SELECT r_name, 'WORLD' FROM {r}), c(child, ancestor) AS (SELECT child, parent FROM e UNION ALL SELECT c.child, e.parent FROM c JOIN e ON e.child = c.ancestor) SELECT child, ancestor FROM c"


@query("cte_closure", _CTE.format(n="nation", r="region"))
def cte_closure(spark, d):
    n, r = _t(spark, d, "nation", "region")
    return spark.sql(_CTE, n=n, r=r)


# --- scalar functions -----------------------------------------------------------------------------


@query("fn_math", "SELECT l_orderkey, l_linenumber, l_partkey, round(abs(l_quantity - 25) + sqrt(l_quantity) + ln(l_quantity) + exp(-l_quantity / 10) + pow(l_discount, 2), 6) AS v, CAST(floor(l_extendedprice / 1000) AS BIGINT) AS f, CAST(sign(l_quantity - 25) AS INT) AS s, greatest(l_tax, l_discount) AS g FROM lineitem")
def fn_math(spark, d):
    q = F.col("l_quantity")
    return table(spark, d, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", F.round(F.abs(q - 25) + F.sqrt(q) + F.log(q) + F.exp(-q / 10) + F.pow("l_discount", F.lit(2)), 6).alias("v"),
        F.floor(F.col("l_extendedprice") / 1000).alias("f"), F.signum(q - 25).cast("int").alias("s"), F.greatest("l_tax", "l_discount").alias("g"),
    )


@query("fn_string", "SELECT p_partkey, split_part(p_name, ' ', 1) AS a, concat_ws('/', p_type, p_brand) AS b, length(p_name) AS n, instr(p_name, ' ') AS i, lower(p_type) AS l, md5(p_name) AS m, regexp_extract(p_brand, '([0-9]+)', 1) AS x FROM part")
def fn_string(spark, d):
    return table(spark, d, "part").select(
        "p_partkey", F.split_part("p_name", F.lit(" "), F.lit(1)).alias("a"), F.concat_ws("/", "p_type", "p_brand").alias("b"), F.length("p_name").alias("n"), F.instr("p_name", " ").alias("i"), F.lower("p_type").alias("l"),
        F.md5("p_name").alias("m"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("x"),
    )


@query("fn_date", "SELECT o_orderkey, CAST(month(o_orderdate) AS INT) AS m, CAST(quarter(o_orderdate) AS INT) AS q, CAST(year(o_orderdate) AS INT) AS y, CAST(dayofweek(o_orderdate) + 1 AS INT) AS w, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS n, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS t FROM orders")
def fn_date(spark, d):
    c = F.col("o_orderdate")
    return table(spark, d, "orders").select(
        "o_orderkey", F.month(c).alias("m"), F.quarter(c).alias("q"), F.year(c).alias("y"), F.dayofweek(c).alias("w"), F.datediff(c, F.lit("1992-01-01").cast("date")).alias("n"), F.date_format(F.date_trunc("month", c), "yyyy-MM-dd").alias("t")
    )


@query("fn_array", "SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding[1:8], lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 6) AS norm, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
def fn_array(spark, d):
    e = F.col("embedding")
    norm = F.aggregate(F.transform(F.slice(e, 1, 8), lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return table(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(norm, 6).alias("norm"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"))


@query("fn_map", "SELECT p_partkey, p_brand AS brand, upper(p_type) AS type FROM part")
def fn_map(spark, d):
    m = F.map_from_arrays(F.array(F.lit("brand"), F.lit("type")), F.array("p_brand", "p_type"))
    m = F.transform_values(m, lambda k, v: F.when(k == "type", F.upper(v)).otherwise(v))
    return table(spark, d, "part").select("p_partkey", m["brand"].alias("brand"), F.element_at(m, "type").alias("type"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"id\":' || event_id || ',\"type\":\"' || event_type || '\"}' AS j FROM events")
def fn_json(spark, d):
    return table(spark, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"), F.to_json(F.struct(F.col("event_id").alias("id"), F.col("event_type").alias("type"))).alias("j"))


@query("fn_null", "SELECT n_nationkey, coalesce(nullif(n_regionkey, 0), -1) AS a, nullif(n_regionkey, 0) IS NULL AS b FROM nation")
def fn_null(spark, d):
    k = F.nullif("n_regionkey", F.lit(0))
    return table(spark, d, "nation").select("n_nationkey", F.coalesce(k, F.lit(-1)).alias("a"), F.isnull(k).alias("b"))


@query("fn_url_bits", "SELECT page_id, split_part(split_part(url, '://', 2), '/', 1) AS host, CAST(bit_count(page_id) AS INT) AS bits, (page_id << 2) AS shifted FROM pages")
def fn_url_bits(spark, d):
    return table(spark, d, "pages").select("page_id", F.try_parse_url("url", F.lit("HOST")).alias("host"), F.bit_count("page_id").alias("bits"), F.shiftleft("page_id", 2).alias("shifted"))


# --- UDFs -----------------------------------------------------------------------------------------


@query("udf_welch_p")
def udf_welch_p(spark, d):
    return spark.range(1, 200).select("id", F.round(welch_p(F.col("id") / 20.0, F.col("id") * 1.0), 12).alias("p"))


_STATS_SQL = f"SELECT flag, count(*) AS cnt, count(o) AS n_def, CAST(sum(o) AS BIGINT) AS o_sum FROM ({duck(SCREENING)}) GROUP BY 1"


@query("udaf_outcome_stats", _STATS_SQL)
def udaf_outcome_stats(spark, d):
    return rows(spark, d, SCREENING).groupBy("flag").agg(udfs.outcome_stats()).select("flag", "stats.cnt", "stats.n_def", "stats.o_sum")


@query("udaf_divergence", f"SELECT flag, round(avg(o), 6) AS value FROM ({duck(SCREENING)}) GROUP BY 1")
def udaf_divergence(spark, d):
    return rows(spark, d, SCREENING).groupBy("flag").agg(F.round(udfs.mean_outcome(F.col("o").cast("double")), 6).alias("value"))


@query("udtf_generalize", _REP05 + "SELECT pattern, cnt FROM p")
def udtf_generalize(spark, d):
    """The cube by a table function over each cell's paths; the slow path, equal to the others."""
    from ..operators.mining import _of

    udfs.register(spark)
    c, cells = prepared(spark, d, PEAK, 0.05)
    kept = c.frequent(0.05)
    paths = c.generalisations(kept)
    wide = cells.select("cnt", F.array(*(F.coalesce(_of(f"c{a}", paths, {i.item_id for i in c.of(a) if i.item_id in kept}), F.array().cast("array<int>")) for a in range(3))).alias("paths"))
    found = spark.sql("SELECT items, sum(cnt) AS cnt FROM {cells}, LATERAL generalized_items(paths) GROUP BY items", cells=wide).where(F.col("cnt") >= int(0.05 * c.totals.cnt))
    return found.select(F.array_join(F.transform("items", lambda i: F.element_at(c.labels(), i)), " & ").alias("pattern"), "cnt")


@query("sql_functions", f"SELECT flag, round(CAST(sum(o) AS DOUBLE) / count(o) - (SELECT CAST(sum(o) AS DOUBLE) / count(o) FROM ({duck(SCREENING)})), 6) AS divergence FROM ({duck(SCREENING)}) GROUP BY 1")
def sql_functions(spark, d):
    udfs.register(spark)
    return spark.sql("SELECT flag, round(divergence_of(s, n, ts, tn), 6) AS divergence FROM (SELECT flag, sum(o) AS s, count(o) AS n FROM {w} GROUP BY flag), (SELECT sum(o) AS ts, count(o) AS tn FROM {w})", w=rows(spark, d, SCREENING))


@query("ml_pipeline")
def ml_pipeline(spark, d):
    from pyspark.ml import Pipeline

    df = rows(spark, d, PEAK)
    model = Pipeline(stages=[HierarchicalDiscretizer(list(PEAK.attributes), tree_support=0.2)]).fit(df)
    return model.transform(df).groupBy("c0", "c1", "c2").agg(F.count("*").alias("cnt"))


Q["udf_tree"] = lambda spark, d: catalog(spark, d, PEAK).frame(spark).select("label", "cnt")
O["udf_tree"] = f"{_TREES} " + " UNION ALL ".join(f"SELECT label, cnt FROM i{k}" for k in range(3))
Q["udf_growth"] = lambda spark, d: measures.reported(patterns(spark, d, PEAK, 0.05, strategy="growth")).select("pattern", "cnt")
O["udf_growth"] = _REP05 + "SELECT pattern, cnt FROM p"


# --- streams --------------------------------------------------------------------------------------

_ERR = "CASE WHEN (event_type = 'purchase') <> (value > 35) THEN 1 ELSE 0 END"


@query("st_tumbling", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS cnt, CAST(sum({_ERR}) AS BIGINT) AS o_sum FROM events GROUP BY ALL")
def st_tumbling(spark, d):
    out = windows.finish(windows.tumbling(windows.stream(spark, d)))
    return out.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "cnt", "o_sum")


@query("st_sliding", f"SELECT strftime(time_bucket(INTERVAL 6 HOURS, ts) - k * INTERVAL 6 HOURS, '%Y-%m-%d %H') AS start, count(*) AS cnt, CAST(sum({_ERR}) AS BIGINT) AS o_sum FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY ALL")
def st_sliding(spark, d):
    out = windows.finish(windows.sliding(windows.stream(spark, d)))
    return out.select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "cnt", "o_sum")


@query("st_session", "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS cnt FROM s GROUP BY user_id, k")
def st_session(spark, d):
    out = windows.finish(windows.sessions(windows.stream(spark, d)))
    return out.select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "cnt")


@query("st_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def st_dedup(spark, d):
    return windows.finish(windows.deduplicated(windows.stream(spark, d)), "append").agg(F.count("*").alias("n"))


@query("st_encode", "SELECT CASE WHEN value <= 20 THEN 'low' WHEN value <= 60 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM events GROUP BY 1")
def st_encode(spark, d):
    items = spark.createDataFrame([("low", -1e300, 20.0), ("mid", 20.0, 60.0), ("high", 60.0, 1e300)], "band string, lo double, hi double")
    joined = windows.stream(spark, d).join(F.broadcast(items), F.expr("value > lo AND value <= hi"))
    return windows.finish(joined.select("event_id", "band"), "append").groupBy("band").agg(F.count("*").alias("n"))


_EVENT_BATCH = "CAST(floor(event_id * 4 / (SELECT max(event_id) + 1 FROM events)) AS INT)"


@query("st_drift", f"WITH e AS (SELECT event_type, {_EVENT_BATCH} AS batch, {_ERR} AS o FROM events), g AS (SELECT event_type, batch, count(*) AS c, sum(o) AS s FROM e GROUP BY ALL), "
       "r AS (SELECT event_type, batch, c, s, CAST(sum(c) OVER w AS BIGINT) AS n, CAST(sum(s) OVER w AS BIGINT) AS errors FROM g WINDOW w AS (PARTITION BY event_type ORDER BY batch)) "
       "SELECT batch, event_type, n, errors, round(s / c - CAST(errors - s AS DOUBLE) / nullif(n - c, 0), 9) AS drift FROM r")  # fmt: skip
def st_drift(spark, d):
    """Four micro-batches of events; each key's rate in a batch against its own past."""
    events = table(spark, d, "events")
    last = events.agg(F.max("event_id")).first()[0] + 1
    batch = F.floor(F.col("event_id") * 4 / last)
    stream = windows.in_batches(events, [batch == i for i in range(4)])
    out = windows.finish(windows.drift(stream), "update", rocks=True)
    return out.select(F.col("batch").cast("int").alias("batch"), "event_type", "n", "errors", F.round("drift", 9).alias("drift"))


_LATE = "event_id % 10 = 0"


@query("st_late", f"WITH x AS (SELECT quantile_disc(ts, 0.6) AS x FROM events), e AS (SELECT ts, {_ERR} AS o, {_LATE} AS late, ts < (SELECT x FROM x) AS old FROM events), "
       "m AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM e WHERE old AND NOT late) "
       "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS cnt, CAST(sum(o) AS BIGINT) AS o_sum FROM e, m WHERE NOT late OR date_trunc('day', ts) + INTERVAL 1 DAY > mark GROUP BY 1")  # fmt: skip
def st_late(spark, d):
    """Late data: a tenth of the events come last, in a micro-batch of their own; those of windows that were closed when it began are
    dropped, by the watermark that the first batch left (a batch drops by the mark that the one before it began with)."""
    events = table(spark, d, "events")
    n = events.count()
    x = events.orderBy("ts").select("ts").limit(max(1, math.ceil(0.6 * n))).agg(F.max("ts")).first()[0]
    late, old = F.pmod("event_id", F.lit(10)) == 0, F.col("ts") < F.lit(x)
    out = windows.finish(windows.tumbling(windows.in_batches(events, [old & ~late, ~old & ~late, late]), keys=()), "update")
    newest = out.groupBy("window").agg(F.max_by(F.struct("cnt", "o_sum"), F.col("batch").cast("int")).alias("last"))
    return newest.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "last.cnt", "last.o_sum")


@query("st_explore")
def st_explore(spark, d):
    """Exploration of each batch, by trees learned on the whole."""
    attributes = [Attribute.numeric("value"), Attribute.categorical("event_type")]
    c = discretize(windows.with_outcome(table(spark, d, "events")), attributes, 0.1, min_support=0.05)
    return windows.finish(windows.stream(spark, d), "append", lambda batch, n: measures.reported(ex.explore(cut(batch), c, 0.05).patterns))
