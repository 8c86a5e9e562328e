"""Instance tables: each workload is one SELECT, written once for Spark and for the oracle with a few dialect macros.

``{table}`` names a given table; macros: ``u[salt]`` portable 28-bit hash of a lineitem row, ``days[column,date]`` days since,
``num[x]`` cast to double. A row's outcome is ``o``: null where undefined, whole (scaled) numbers otherwise.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

from ..session import table
from .held import memo
from ..spec import Attribute

BITS = 1 << 28
#: Benchmark passages that meet a document at once.
BLOCK = 500
_LINE = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


def _hash(keys, salt: str, duck: bool) -> str:
    text = "md5(concat_ws('|', " + ", ".join(f"CAST({k} AS STRING)" for k in keys) + f", '{salt}'))"
    return f"CAST('0x' || substr({text}, 1, 7) AS BIGINT)" if duck else f"CAST(conv(substr({text}, 1, 7), 16, 10) AS BIGINT)"


def render(sql: str, duck: bool) -> str:
    sql = _dialect(sql, duck)
    sql = re.sub(r"u\[(\w+)\]", lambda m: _hash(_LINE, m[1], duck), sql)
    sql = re.sub(r"h\[([\w.]+),(\w+)\]", lambda m: _hash([m[1]], m[2], duck), sql)
    sql = re.sub(r"days\[([\w.]+),([\d-]+)\]", lambda m: f"date_diff('day', DATE '{m[2]}', CAST({m[1]} AS DATE))" if duck else f"datediff({m[1]}, DATE'{m[2]}')", sql)
    sql = re.sub(r"num\[([^\]]+)\]", r"CAST(\1 AS DOUBLE)", sql)
    sql = re.sub(r"elem\[([\w.]+),(\d+)\]", lambda m: f"CAST({m[1]}[{int(m[2]) + (1 if duck else 0)}] AS DOUBLE)", sql)
    sql = re.sub(r"rex<(\w+)\|(.+?)>", lambda m: f"regexp_matches({m[1]}, '{m[2]}')" if duck else f"{m[1]} RLIKE '{m[2]}'", sql)
    return sql


@dataclass(frozen=True)
class Workload:
    name: str
    sql: str
    attributes: tuple[Attribute, ...]
    scale: float = 1.0
    tables: tuple[str, ...] = ("lineitem",)
    #: Settings of trees, (support, criterion), that are explored from the same scan of the rows.
    together: tuple[tuple[float, str], ...] = ()
    #: The least of the supports that are searched; those of larger supports, and leaves alone, are read off its patterns.
    least: float | None = None

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """The rows in Spark; a declarative plan over the given tables."""
        frames = {t: table(spark, sf_dir, t) for t in self.tables}
        return spark.sql(render(self.sql, False), **frames)

    def duck(self) -> str:
        return render(self.sql, True).format(**{t: t for t in self.tables})

    @property
    def names(self) -> list[str]:
        return [a.name for a in self.attributes]

    def only(self, *names: str) -> Workload:
        return replace(self, attributes=tuple(a for a in self.attributes if a.name in names))


_N, _C = Attribute.numeric, Attribute.categorical

PEAK = Workload(
    "peak",
    f"""SELECT qty, price, ship, CASE WHEN u_flip < {BITS} * exp(-((qty-1)*(qty-1) + (price-0.5)*(price-0.5) + (ship-2)*(ship-2)) / 2) THEN 1 ELSE 0 END AS o,
        u_truth < {BITS // 2} AS truth, (u_truth < {BITS // 2}) <> (u_flip < {BITS} * exp(-((qty-1)*(qty-1) + (price-0.5)*(price-0.5) + (ship-2)*(ship-2)) / 2)) AS pred
        FROM (SELECT (num[l_quantity] - 1) / 49 * 10 - 5 AS qty, (num[l_extendedprice] - 900) / 104100 * 10 - 5 AS price,
                     num[days[l_shipdate,1995-01-02]] / 2500 * 10 - 5 AS ship, u[flip] AS u_flip, u[truth] AS u_truth FROM {{lineitem}}) AS x""",
    (_N("qty"), _N("price"), _N("ship")),
)
SCREENING = Workload(
    "screening",
    f"""SELECT qty, price, disc, flag, status, type, score, truth, score >= 8 AS pred, CASE WHEN truth THEN NULL WHEN score >= 8 THEN 1 ELSE 0 END AS o
        FROM (SELECT num[l_quantity] AS qty, num[l_extendedprice] AS price, num[l_discount] AS disc, l_returnflag AS flag, l_linestatus AS status, p_type AS type,
                     num[u[truth]] < 0.45 * {BITS} AS truth,
                     1 + CAST(floor(6 * num[u[score]] / {BITS}) AS INT) + CASE WHEN l_quantity >= 35 THEN 2 ELSE 0 END + CASE WHEN l_discount >= num[0.07] THEN 2 ELSE 0 END + CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END AS score
              FROM {{lineitem}} JOIN {{part}} ON p_partkey = l_partkey) AS x""",
    (_N("qty"), _N("price"), _N("disc"), _C("flag"), _C("status"), _C("type")), tables=("lineitem", "part"),
)
REVENUE = Workload(
    "revenue",
    """SELECT num[l_quantity] AS qty, num[days[l_shipdate,1992-01-01]] AS ship_day, l_returnflag AS flag, l_linestatus AS status, o_orderpriority AS priority, o_orderstatus AS ostatus,
              c_mktsegment AS segment, p_type AS type, n_name AS nation, r_name AS region, p_name AS pname, split_part(p_name, ' ', 2) AS noun,
              CAST(round(num[l_extendedprice] * 100) AS BIGINT) + CASE WHEN l_quantity >= 30 THEN 2000000 ELSE 0 END + CASE WHEN r_name = 'ASIA' THEN 2000000 ELSE 0 END
              + CASE WHEN split_part(p_name, ' ', 2) = 'widget' THEN 2000000 ELSE 0 END AS o
       FROM {lineitem} JOIN {orders} ON o_orderkey = l_orderkey JOIN {customer} ON c_custkey = o_custkey JOIN {nation} ON n_nationkey = c_nationkey
       JOIN {region} ON r_regionkey = n_regionkey JOIN {part} ON p_partkey = l_partkey""",
    (_N("qty"), _N("ship_day"), _C("flag"), _C("status"), _C("priority"), _C("ostatus"), _C("segment"), _C("type"), _C("nation", "nation", "region"), _C("pname", "pname", "noun")),
    100.0, ("lineitem", "orders", "customer", "nation", "region", "part"),
)
_CUSTOMER = "{orders} JOIN {customer} ON c_custkey = o_custkey JOIN {nation} ON n_nationkey = c_nationkey JOIN {region} ON r_regionkey = n_regionkey"
ORDERS = Workload(
    "orders",
    f"""SELECT num[o_totalprice] AS total, num[c_acctbal] AS balance, num[days[o_orderdate,1992-01-01]] AS order_day, num[coalesce(lines, 0)] AS n_lines, o_orderpriority AS priority, c_mktsegment AS segment,
              n_name AS nation, r_name AS region, CAST(extract(year FROM o_orderdate) AS STRING) AS year, CAST(extract(dow FROM o_orderdate) AS STRING) AS weekday, o_orderstatus AS ostatus,
              CASE WHEN (o_orderstatus = 'F') <> (o_totalprice > 250000) THEN 1 ELSE 0 END AS o
       FROM {_CUSTOMER} LEFT JOIN (SELECT l_orderkey, count(*) AS lines FROM {{lineitem}} GROUP BY l_orderkey) AS c ON l_orderkey = o_orderkey""",
    (_N("total"), _N("balance"), _N("order_day"), _N("n_lines"), _C("priority"), _C("segment"), _C("nation", "nation", "region"), _C("ostatus")), tables=("orders", "customer", "nation", "region", "lineitem"),
)
BANK = Workload(
    "bank",
    """SELECT num[l_quantity] AS qty, num[l_extendedprice] AS price, num[l_discount] AS disc, num[l_tax] AS tax, num[o_totalprice] AS total, num[p_size] AS size, num[extract(month FROM o_orderdate)] AS month,
              l_linestatus AS status, o_orderpriority AS priority, o_orderstatus AS ostatus, c_mktsegment AS segment, p_type AS type, p_brand AS brand, r_name AS region,
              CASE WHEN (l_discount > num[0.05]) <> (l_returnflag = 'R') THEN 1 ELSE 0 END AS o
       FROM {lineitem} JOIN {orders} ON o_orderkey = l_orderkey JOIN {customer} ON c_custkey = o_custkey JOIN {nation} ON n_nationkey = c_nationkey
       JOIN {region} ON r_regionkey = n_regionkey JOIN {part} ON p_partkey = l_partkey""",
    tuple(map(_N, ("qty", "price", "disc", "tax", "total", "size", "month"))) + tuple(map(_C, ("status", "priority", "ostatus", "segment", "type", "brand", "region"))),
    tables=("lineitem", "orders", "customer", "nation", "region", "part"),
)
#: Marks that at least three in a hundred documents have; the absence of a rarer one holds nearly everywhere, so it only doubles the patterns.
_FLAGS = {"digits": "[0-9]{4}", "dollar": "[$]", "hash": "#", "upper": "[A-Z]{5}", "bang": "!", "lines": "\\n"}
_LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def _marks(of: str) -> str:
    return f"num[length(text) - length(translate(text, '{of}', ''))]"


DOCUMENTS = Workload(
    "documents",
    f"""SELECT num[length(text)] AS chars, {_marks(' ')} AS words, num[length(text)] / nullif({_marks(' ')}, 0) AS word_length, {_marks('0123456789')} / nullif(num[length(text)], 0) AS digit_share,
              {_marks(_LETTERS)} / nullif(num[length(text)], 0) AS upper_share, {_marks('.,;:!?')} / nullif(num[length(text)], 0) AS mark_share, num[length(text) - length(replace(text, chr(10), ''))] AS line_count,
              lang, source, """ + ", ".join(f"CASE WHEN rex<text|{p.replace('{', '{{').replace('}', '}}')}> THEN 'y' ELSE 'n' END AS f_{n}" for n, p in _FLAGS.items()) + """, toxic, quality,
              CASE WHEN quality IS NULL THEN NULL WHEN (quality = 1) <> (length(text) > 1500) THEN 1 ELSE 0 END AS o
       FROM {documents} AS d LEFT JOIN {labels} AS l ON l.doc_id = d.doc_id""",
    tuple(map(_N, ("chars", "words", "word_length", "digit_share", "upper_share", "mark_share", "line_count"))) + (_C("lang"), _C("source"), *(_C(f"f_{n}") for n in _FLAGS)), tables=("documents", "labels"),
)
EVENTS = Workload(
    "events",
    """SELECT value, log_value, num[extract(hour FROM ts)] AS hour, num[extract(minute FROM ts)] AS minute, num[extract(day FROM ts)] AS day, k, num[running] AS running, coalesce(num[value] - before, 0) AS step, user_mean, user_max, num[extract(dow FROM ts)] AS weekday,
              CAST(mod(user_id, 7) AS STRING) AS user_group, CASE WHEN extract(dow FROM ts) IN (0, 6) THEN 'y' ELSE 'n' END AS edge_day, CASE WHEN mod(CAST(k AS BIGINT), 2) = 0 THEN 'even' ELSE 'odd' END AS parity,
              CASE WHEN running = 1 THEN 'y' ELSE 'n' END AS first_event, CASE WHEN before IS NULL OR num[value] > before THEN 'up' ELSE 'down' END AS trend, CASE WHEN extract(hour FROM ts) < 12 THEN 'am' ELSE 'pm' END AS half,
              CASE WHEN (event_type = 'purchase') <> (value > 35) THEN 1 ELSE 0 END AS o
       FROM (SELECT ts, user_id, event_type, num[value] AS value, ln(1 + num[value]) AS log_value, num[K(props)] AS k,
                    row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS running, lag(num[value]) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before,
                    CAST(sum(CAST(round(value * 1000000) AS BIGINT)) OVER (PARTITION BY user_id) AS DOUBLE) / count(*) OVER (PARTITION BY user_id) AS user_mean, max(num[value]) OVER (PARTITION BY user_id) AS user_max FROM {events}) AS x""",
    tuple(map(_N, ("value", "log_value", "hour", "minute", "day", "k", "running", "step", "user_mean", "user_max", "weekday"))) + tuple(map(_C, ("user_group", "edge_day", "parity", "first_event", "trend", "half"))),
    tables=("events",),
)
EMBEDDINGS = Workload(
    "embeddings",
    "SELECT " + ", ".join(f"elem[embedding,{i}] AS e{i}" for i in range(11)) + ", CASE WHEN (label > 4) <> (elem[embedding,0] + elem[embedding,1] - elem[embedding,2] > 0) THEN 1 ELSE 0 END AS o FROM {embeddings}",
    tuple(_N(f"e{i}") for i in range(11)), tables=("embeddings",),
)
PAGES = Workload(
    "pages",
    """SELECT num[length(html)] AS html_chars, host, split_part(host, '.', -2) || '.' || split_part(host, '.', -1) AS domain, split_part(host, '.', -1) AS tld, scheme, CASE WHEN scheme = 'https' THEN 1 ELSE 0 END AS o
       FROM (SELECT html, split_part(split_part(url, '://', 2), '/', 1) AS host, split_part(url, '://', 1) AS scheme FROM {pages}) AS x""",
    (_N("html_chars"), _C("host", "host", "domain", "tld")), tables=("pages",),
)
CONVERSATIONS = Workload(
    "conversations",
    "SELECT role, CAST(turn AS STRING) AS turn, num[length(text) - length(replace(text, ' ', ''))] AS spaces, CASE WHEN length(text) > 200 THEN 1 ELSE 0 END AS o FROM {conversations}",
    (_N("spaces"), _C("role"), _C("turn")), tables=("conversations",),
)
CONTAMINATION = Workload(
    "contamination",
    "SELECT lang, source, num[n_chars] AS n_chars, CASE WHEN HELD THEN 1 ELSE 0 END AS o FROM {documents} AS d",
    (_N("n_chars"), _C("lang"), _C("source")), tables=("documents", "benchmark"),
)


def generated(dims: int = 3) -> Workload:
    """A planted peak of error in uniform points, one for each customer; ids hash to coordinates, so both engines make the same points."""
    xs = [f"x{i}" for i in range(dims)]
    centre = [1.0, 0.5, 2.0, -1.0, 0.0][:dims]
    inner = ", ".join(f"10 * num[h[id,{x}]] / {BITS} - 5 AS {x}" for x in xs)
    power = " + ".join(f"({x} - {c}) * ({x} - {c})" for x, c in zip(xs, centre, strict=True))
    return Workload(
        f"generated{dims}",
        f"SELECT {', '.join(xs)}, CASE WHEN flip < {BITS} * exp(-({power}) / 2) THEN 1 ELSE 0 END AS o FROM (SELECT {inner}, h[id,flip] AS flip FROM (SELECT c_custkey AS id FROM {{customer}}) AS r) AS x",
        tuple(map(_N, xs)), tables=("customer",),
    )


ALL = {w.name: w for w in (PEAK, SCREENING, REVENUE, ORDERS, BANK, DOCUMENTS, EVENTS, EMBEDDINGS, PAGES, CONVERSATIONS, CONTAMINATION)}


def _dialect(sql: str, duck: bool) -> str:
    """Macros that differ by more than an expression."""
    sql = sql.replace("K(props)", "json_extract_string(props, '$.k')" if duck else "get_json_object(props, '$.k')")
    if not duck:
        sql = sql.replace("extract(dow FROM ts)", "(dayofweek(ts) - 1)").replace("extract(dow FROM o_orderdate)", "(dayofweek(o_orderdate) - 1)")
    return sql


def frame(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    """A workload's rows. Benchmark passages, however many, are put into blocks, and each document meets each block."""
    if "HELD" not in w.sql:
        return w.frame(spark, sf_dir)
    from pyspark.sql import functions as F

    items = table(spark, sf_dir, "benchmark").where("text IS NOT NULL").select("text").distinct()
    block = F.pmod(F.xxhash64("text"), F.ceil(F.lit(items.count() / BLOCK)))
    blocks = items.groupBy(block.alias("_block")).agg(F.collect_list("text").alias("_items"))
    docs = table(spark, sf_dir, "documents").select("lang", "source", F.col("n_chars").cast("double").alias("n_chars"), "text")
    met = docs.select("text").distinct().crossJoin(blocks).where(F.exists("_items", lambda x: F.contains(F.col("text"), x)))
    held = met.select(F.col("text").alias("_held")).distinct()
    return docs.join(held, F.col("text") == F.col("_held"), "left").select("lang", "source", "n_chars", F.col("_held").isNotNull().cast("int").alias("o"))


def duck(w: Workload) -> str:
    return w.duck().replace("HELD", "EXISTS (SELECT 1 FROM benchmark AS b WHERE contains(d.text, b.text))")


def rows(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    return memo(spark, ("rows", sf_dir, w.name, w.sql), lambda: frame(spark, sf_dir, w))
