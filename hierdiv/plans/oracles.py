"""Oracle SQL, for DuckDB: trees by unrolled levels over value histograms, patterns by self-joins of a long table.

Nothing here reads what the engine made; only the workloads' SELECTs are shared.
"""

from __future__ import annotations

from ..spec import Attribute
from .workloads import Workload, duck

REPORTED = """concat_ws(' & ', {labels}) AS pattern"""


def least(support: float) -> str:
    return f"greatest(1, CAST(ceil(CAST('{support}' AS DECIMAL(12,6)) * (SELECT n FROM t)) AS BIGINT))"


def _entropy(k: str, n: str) -> str:
    p = f"(CAST({k} AS DOUBLE) / nullif({n}, 0))"
    return f"(CASE WHEN {p} <= 0 OR {p} >= 1 THEN 0.0 ELSE -{p} * ln({p}) - (1 - {p}) * ln(1 - {p}) END)"


def gain(criterion: str) -> str:
    n = "CAST((SELECT n FROM t) AS DOUBLE)"
    f, f1, f2 = "(CAST(ts AS DOUBLE) / td)", "(CAST(ls AS DOUBLE) / nullif(ld, 0))", "(CAST(ts - ls AS DOUBLE) / nullif(td - ld, 0))"
    if criterion == "divergence":
        return f"lc / {n} * abs({f1} - {f}) + (tc - lc) / {n} * abs({f2} - {f})"
    if criterion == "variance":
        return f"(ld * {f1} * {f1} + (td - ld) * {f2} * {f2} - td * {f} * {f}) / {n}"
    w = ("tc", "lc", "(tc - lc)") if criterion == "entropy" else ("td", "ld", "(td - ld)")
    return f"{w[0]} / {n} * {_entropy('ts', 'td')} - {w[1]} / {n} * {_entropy('ls', 'ld')} - {w[2]} / {n} * {_entropy('(ts - ls)', '(td - ld)')}"


def base(w: Workload) -> list[str]:
    return [
        f"b AS MATERIALIZED (SELECT row_number() OVER () AS rid, * FROM ({duck(w)}) AS w)",
        "t AS MATERIALIZED (SELECT count(*) AS n, count(o) AS d, CAST(sum(o) AS HUGEINT) AS s, sum(CAST(o AS HUGEINT) * o) AS q FROM b)",
    ]


def range_label(attr: str, lo: str = "lo", hi: str = "hi") -> str:
    part = lambda c, none: f"coalesce(CAST(CAST(round({c} * 1000000) AS BIGINT) AS VARCHAR), '{none}')"
    return f"'{attr}:(' || {part(lo, '-inf')} || ',' || {part(hi, 'inf')} || ']'"


def hist(k: str, expr: str) -> str:
    return f"h{k} AS MATERIALIZED (SELECT CAST({expr} AS DOUBLE) AS v, count(*) AS c, count(o) AS d, CAST(coalesce(sum(o), 0) AS BIGINT) AS s FROM b WHERE {expr} IS NOT NULL GROUP BY 1)"


_KINDS = "WINDOW w AS (PARTITION BY n.lo, n.hi ORDER BY v ROWS UNBOUNDED PRECEDING), p AS (PARTITION BY n.lo, n.hi)"


def tree(k: str, attr: Attribute, support: float, criterion: str = "divergence", depth: int | None = None) -> list[str]:
    """CTEs ending in ``i{k}``: lo, hi, lvl, cnt, split_at, gain, leaf, label (the root has lvl 0)."""
    depth = int(1 / support) if depth is None else depth
    out = [hist(k, attr.levels[0]), f"n{k}_0 AS (SELECT CAST(NULL AS DOUBLE) AS lo, CAST(NULL AS DOUBLE) AS hi)"]
    m = least(support)
    for level in range(depth):
        out.append(
            f"c{k}_{level} AS MATERIALIZED (SELECT n.lo, n.hi, v, sum(c) OVER w AS lc, sum(d) OVER w AS ld, sum(s) OVER w AS ls, sum(c) OVER p AS tc, sum(d) OVER p AS td, sum(s) OVER p AS ts "
            f"FROM n{k}_{level} AS n JOIN h{k} ON (n.lo IS NULL OR v > n.lo) AND (n.hi IS NULL OR v <= n.hi) {_KINDS})"
        )
        out.append(
            f"s{k}_{level} AS MATERIALIZED (SELECT lo, hi, v, g FROM (SELECT *, row_number() OVER (PARTITION BY lo, hi ORDER BY g DESC, v) AS r FROM "
            f"(SELECT lo, hi, v, round({gain(criterion)}, 12) AS g FROM c{k}_{level} WHERE lc >= {m} AND tc - lc >= {m} AND ld > 0 AND td > ld)) WHERE r = 1)"
        )
        out.append(f"n{k}_{level + 1} AS MATERIALIZED (SELECT lo, v AS hi FROM s{k}_{level} UNION ALL SELECT v, hi FROM s{k}_{level})")
    nodes = " UNION ALL ".join(f"SELECT n.lo, n.hi, {level} AS lvl, " + (f"s.v AS split_at, s.g AS gain FROM n{k}_{level} AS n LEFT JOIN s{k}_{level} AS s ON s.lo IS NOT DISTINCT FROM n.lo AND s.hi IS NOT DISTINCT FROM n.hi" if level < depth else f"NULL, NULL FROM n{k}_{level} AS n") for level in range(depth + 1))
    out.append(
        f"i{k} AS MATERIALIZED (SELECT x.lo, x.hi, x.lvl, x.split_at, x.gain, x.split_at IS NULL AS leaf, {range_label(attr.name, 'x.lo', 'x.hi')} AS label, CAST(sum(c) AS BIGINT) AS cnt, CAST(sum(d) AS BIGINT) AS n_def, CAST(sum(s) AS BIGINT) AS o_sum "
        f"FROM ({nodes}) AS x JOIN h{k} ON (x.lo IS NULL OR v > x.lo) AND (x.hi IS NULL OR v <= x.hi) GROUP BY ALL)"
    )
    return out


def flat(k: str, attr: Attribute, cuts: list[str]) -> list[str]:
    """``i{k}`` from cut points that are SQL scalars, ascending and distinct."""
    values = ", ".join(cuts)
    return [
        hist(k, attr.levels[0]),
        f"q{k} AS MATERIALIZED (SELECT DISTINCT unnest([{values}]) AS v)",
        f"e{k} AS MATERIALIZED (SELECT lag(v) OVER (ORDER BY v NULLS LAST) AS lo, v AS hi FROM (SELECT v FROM q{k} UNION ALL SELECT NULL))",
        f"i{k} AS MATERIALIZED (SELECT lo, hi, 1 AS lvl, NULL AS split_at, NULL AS gain, TRUE AS leaf, {range_label(attr.name)} AS label, CAST(sum(c) AS BIGINT) AS cnt, CAST(sum(d) AS BIGINT) AS n_def, CAST(sum(s) AS BIGINT) AS o_sum "
        f"FROM e{k} JOIN h{k} ON (lo IS NULL OR v > lo) AND (hi IS NULL OR v <= hi) GROUP BY ALL)",
    ]


def ctes(w: Workload, support: float, criterion: str = "divergence", bins: dict[str, list[str]] | None = None) -> list[str]:
    out = base(w)
    for k, a in enumerate(w.attributes):
        if a.kind == "numeric":
            out += flat(str(k), a, bins[a.name]) if bins is not None else tree(str(k), a, support, criterion)
    return out


def long_table(w: Workload, s: float, leaves: bool = False, polarity: int = 0, scope_all: bool = False) -> list[str]:
    """``l``: row, attribute, item label; of frequent items, all levels or leaves only, of one polarity for tree items."""
    parts = []
    for k, a in enumerate(w.attributes):
        if a.kind == "numeric":
            sign = f" AND o_sum * (SELECT d FROM t) {'>=' if polarity > 0 else '<='} (SELECT s FROM t) * n_def" if polarity else ""
            parts.append(
                f"SELECT rid, {k} AS a, label FROM b JOIN i{k} ON (lo IS NULL OR {a.levels[0]} > lo) AND (hi IS NULL OR {a.levels[0]} <= hi) WHERE {a.levels[0]} IS NOT NULL AND lvl > 0 AND cnt >= {least(s)}"
                + (" AND leaf" if leaves else "") + sign
            )
            continue
        for d, e in enumerate(a.levels):
            if leaves and d:
                continue
            sign = ""
            if polarity and scope_all:
                sign = f" AND CAST(sum(o) OVER (PARTITION BY {e}) AS HUGEINT) * (SELECT d FROM t) {'>=' if polarity > 0 else '<='} (SELECT s FROM t) * count(o) OVER (PARTITION BY {e})"
            parts.append(f"SELECT rid, {k} AS a, '{a.name}=' || coalesce(CAST({e} AS VARCHAR), 'missing') AS label FROM b QUALIFY count(*) OVER (PARTITION BY {e}) >= {least(s)}{sign}")
    return ["l AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"]


def measures(scale: float = 1.0) -> str:
    n, d, s, q = "count(*)", "count(o)", "CAST(sum(o) AS DOUBLE)", "CAST(sum(CAST(o AS HUGEINT) * o) AS DOUBLE)"
    own = f"(({q} - {s} * {s} / {d}) / nullif({d} - 1, 0) / {d})"
    whole = "(SELECT (CAST(q AS DOUBLE) - CAST(s AS DOUBLE) * CAST(s AS DOUBLE) / d) / (d - 1) / d FROM t)"
    f = "(SELECT CAST(s AS DOUBLE) / d FROM t)"
    return (
        f"CAST({n} AS BIGINT) AS cnt, CAST({d} AS BIGINT) AS n_def, round({n} / CAST((SELECT n FROM t) AS DOUBLE) + 1e-10, 6) AS support, round({s} / nullif({d}, 0) / {scale} + 1e-10, 6) AS value, "
        f"round(({s} / nullif({d}, 0) - {f}) / {scale} + 1e-10, 6) AS divergence, round(abs({s} / nullif({d}, 0) - {f}) / nullif(sqrt({own} + {whole}), 0), 4) AS t"
    )


def patterns(s: float, max_len: int, scale: float = 1.0, name: str = "p", long: str = "l") -> list[str]:
    parts = []
    for n in range(1, max_len + 1):
        labels = ", ".join(f"l{i}.label" for i in range(n))
        joins = f"{long} AS l0" + "".join(f" JOIN {long} AS l{i} ON l{i}.rid = l0.rid AND l{i}.a > l{i - 1}.a" for i in range(1, n))
        parts.append(f"SELECT concat_ws(' & ', {labels}) AS pattern, {n} AS length, {measures(scale)} FROM {joins} JOIN b ON b.rid = l0.rid GROUP BY {labels} HAVING count(*) >= {least(s)}")
    return [f"{name} AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"]


def explored(w: Workload, support: float, s: float, max_len: int = 3, criterion: str = "divergence", leaves: bool = False, bins=None, polarity: int = 0, scope_all: bool = False) -> str:
    """WITH clause that ends in ``p``, the reported patterns."""
    parts = ctes(w, support, criterion, bins) + long_table(w, s, leaves, polarity, scope_all) + patterns(s, max_len, w.scale)
    return "WITH " + ",\n".join(parts) + "\n"


def zero(name: str) -> str:
    return f"SELECT '{name}' AS check_name, CAST(0 AS BIGINT) AS violations"


def joint_tree(w: Workload, support: float, depth: int) -> str:
    """WITH clause that ends in ``nodes``: one tree over all attributes, unrolled; the children of node n are 2n + 1 and 2n + 2."""
    m, out = least(support), base(w) + ["u0 AS (SELECT rid, CAST(0 AS INT) AS place FROM b)"]
    numbers = [(k, a.levels[0]) for k, a in enumerate(w.attributes) if a.kind == "numeric"]
    words = [(k, a.levels[0]) for k, a in enumerate(w.attributes) if a.kind != "numeric"]
    names = "CASE k " + " ".join(f"WHEN {k} THEN '{a.name}'" for k, a in enumerate(w.attributes)) + " END"
    fits = f"lc >= {m} AND tc - lc >= {m} AND ld > 0 AND td > ld"
    parts = []
    for level in range(depth + 1):
        own = f"(SELECT place, count(*) AS cnt, count(o) AS n_def, CAST(sum(o) AS BIGINT) AS o_sum FROM u{level} JOIN b USING (rid) GROUP BY place)"
        if level == depth:
            parts.append(f"SELECT place, {level} AS level, cnt, n_def, o_sum, NULL AS split_on, NULL AS split_micro, NULL AS split_value FROM {own}")
            break
        some = [f"SELECT place, {k} AS k, CAST({e} AS DOUBLE) AS v, CAST(NULL AS VARCHAR) AS val, o FROM u{level} JOIN b USING (rid)" for k, e in numbers]
        some += [f"SELECT place, {k}, NULL, CAST({e} AS VARCHAR), o FROM u{level} JOIN b USING (rid)" for k, e in words]
        out.append(f"h{level} AS MATERIALIZED (SELECT place, k, v, val, count(*) AS c, count(o) AS d, coalesce(sum(o), 0) AS s FROM ({' UNION ALL '.join(some)}) GROUP BY ALL)")
        out.append(
            f"c{level} AS MATERIALIZED (SELECT place, k, v, val, sum(c) OVER w AS lc, sum(d) OVER w AS ld, sum(s) OVER w AS ls, sum(c) OVER q AS tc, sum(d) OVER q AS td, sum(s) OVER q AS ts FROM h{level} WHERE v IS NOT NULL "
            f"WINDOW w AS (PARTITION BY place, k ORDER BY v ROWS UNBOUNDED PRECEDING), q AS (PARTITION BY place, k) "
            f"UNION ALL SELECT place, k, v, val, c, d, s, sum(c) OVER q, sum(d) OVER q, sum(s) OVER q FROM h{level} WHERE val IS NOT NULL WINDOW q AS (PARTITION BY place, k))"
        )
        out.append(f"s{level} AS MATERIALIZED (SELECT place, k, v, val FROM (SELECT *, row_number() OVER (PARTITION BY place ORDER BY g DESC, k, v NULLS FIRST, val) AS r FROM (SELECT *, round({gain('divergence')}, 12) AS g FROM c{level} WHERE {fits})) WHERE r = 1)")
        left = "CASE k " + " ".join([f"WHEN {k} THEN {e} <= v" for k, e in numbers] + [f"WHEN {k} THEN CAST({e} AS VARCHAR) = val" for k, e in words]) + " END"
        out.append(f"u{level + 1} AS MATERIALIZED (SELECT rid, CAST(CASE WHEN {left} THEN 2 * place + 1 ELSE 2 * place + 2 END AS INT) AS place FROM u{level} JOIN s{level} USING (place) JOIN b USING (rid))")
        parts.append(f"SELECT place, {level} AS level, cnt, n_def, o_sum, {names} AS split_on, CAST(round(v * 1000000) AS BIGINT) AS split_micro, val AS split_value FROM {own} LEFT JOIN s{level} USING (place)")
    out.append("nodes AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")")
    return "WITH " + ",\n".join(out) + " "
