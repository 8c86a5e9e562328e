"""Worked examples, edge cases, invariants and metamorphic properties of the methods."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from hierdiv.functions import outcomes
from hierdiv.functions.stats import two_sided_p
from hierdiv.operators import baselines, cells, discretize, explore, hierarchy, histogram, measures
from hierdiv.operators.items import range_predicate, totals_of
from hierdiv.spec import Attribute, infer_attributes, least_count

X, Y, G = Attribute.numeric("x"), Attribute.numeric("y"), Attribute.categorical("g")


def table(spark, rows, schema="x double, o int"):
    return spark.createDataFrame(rows, schema)


@pytest.fixture(scope="module")
def eight(spark):
    return table(spark, [(float(i + 1), o) for i, o in enumerate((0, 0, 0, 0, 1, 1, 1, 0))])


def random_rows(spark, n=600, seed=1):
    rng = random.Random(seed)
    rows = []
    for _ in range(n):
        x, y, g = rng.randrange(40), rng.randrange(30), rng.choice("abc")
        o = None if rng.random() < 0.1 else int(rng.random() < (0.8 if x > 25 and y < 12 else 0.1 + 0.2 * (g == "a")))
        rows.append((float(x), float(y), g, o))
    return table(spark, rows, "x double, y double, g string, o int").repartition(3)


def test_worked_tree(eight):
    c = discretize.discretize(eight, [X], 0.25)
    by = {(i.lo, i.hi): i for i in c.items}
    assert {k for k, i in by.items() if i.is_leaf} == {(None, 2.0), (2.0, 4.0), (4.0, 6.0), (6.0, None)}
    root, left, right = by[None, None], by[None, 4.0], by[4.0, None]
    assert (root.split_at, root.gain) == (4.0, 0.375) and (right.split_at, right.gain) == (6.0, 0.125) and (left.split_at, left.gain) == (2.0, 0.0)
    e = discretize.discretize(eight, [X], 0.25, "entropy")
    assert e.items[0].split_at == 4.0 and e.items[0].gain == pytest.approx(0.38039, abs=1e-5)


def test_gains_of_all_cuts(eight):
    got = {r["v"]: r["gain"] for r in discretize.candidates(histogram.histogram(eight, [(0, "x")]), ["attr_id"], 8, 2, "divergence").collect()}
    assert got == pytest.approx({2.0: 0.1875, 3.0: 0.28125, 4.0: 0.375, 5.0: 0.21875, 6.0: 0.0625})


def test_level_rounds_give_the_same_tree(spark, eight):
    grown = {(r["lo"], r["hi"]): r["split_at"] for r in discretize.grow_levels(histogram.histogram(eight, [(0, "x")]), 8, 2).collect()}
    assert grown == {(i.lo, i.hi): i.split_at for i in discretize.discretize(eight, [X], 0.25).items}


def test_thresholds_are_exact():
    assert [least_count(0.1, 60000), least_count(0.1, 20), least_count(0.15, 20), least_count(0.0, 9)] == [6000, 2, 3, 1]


def test_undefined_sides_and_constants(spark):
    half = table(spark, [(float(i), None if i < 5 else i % 2) for i in range(10)])
    assert all(i.split_at is None or i.split_at >= 5 for i in discretize.discretize(half, [X], 0.1).items)
    assert [i.kind for i in discretize.discretize(table(spark, [(1.0, 0), (1.0, 1)]), [X], 0.1).items] == ["root"]
    assert [i.kind for i in discretize.discretize(half, [X], 0.6).items] == ["root"]
    with pytest.raises(ValueError, match="defined"):
        discretize.discretize(table(spark, [(1.0, None)]), [X], 0.1)
    with pytest.raises(ValueError, match="boolean"):
        discretize.discretize(table(spark, [(1.0, 5), (2.0, 7)]), [X], 0.1, "entropy")


def test_missing_values(spark):
    rows = [(None if i % 4 == 0 else float("nan") if i % 4 == 1 else float(i), i % 2) for i in range(40)]
    df = table(spark, rows)
    c = discretize.discretize(df, [X], 0.2)
    assert next(i for i in c.items if i.kind == "missing").acc.cnt == 20
    p = {r["pattern"]: r["cnt"] for r in explore.explore(df, c, 0.2).patterns.collect()}
    assert p["x missing"] == 20
    assert not [i for i in discretize.discretize(df, [X], 0.2, null_policy="unmatched").items if i.kind == "missing"]
    nulls = discretize.discretize(table(spark, [(None, 1), ("a", 0), ("a", 0)], "g string, o int"), [G], 0.1)
    assert sorted(i.label for i in nulls.items) == ["g=a", "g=missing"]


@pytest.mark.parametrize("max_len", [None, 2])
def test_strategies_and_brute_force_agree(spark, max_len):
    df = random_rows(spark)
    c = discretize.discretize(df, [X, Y, G], 0.2)
    pick = lambda p: sorted((r["pattern"], r["cnt"], r["n_def"], r["o_sum"]) for r in p.collect())
    found = [pick(explore.explore(df, c, 0.1, strategy=s, max_len=max_len).patterns) for s in ("cube", "levelwise", "growth")]
    assert found[0] == found[1] == found[2] == pick(baselines.brute_force(df, c, 0.1, max_len=max_len or 3)) and found[0]


def test_hierarchical_covers_base_and_pruning_is_sound(spark):
    df = random_rows(spark, seed=2)
    c = discretize.discretize(df, [X, Y, G], 0.1)
    d = lambda p: {r["pattern"]: r["divergence"] for r in p.collect()}
    base, full, part = d(explore.explore_base(df, c, 0.05).patterns), d(explore.explore(df, c, 0.05).patterns), d(explore.explore(df, c, 0.05, direction="both").patterns)
    assert base.items() <= full.items() and part.items() <= full.items() and max(full.values()) >= max(base.values())
    assert len(part) < len(full)


def test_alternating_polarity_keeps_the_nearest_kept_ancestor(spark):
    from hierdiv.operators.items import Catalog, Item, Totals

    t = Totals(100, 100, 50, 50)
    acc = lambda n, s: Totals(n, n, s, s)
    items = [
        Item(0, 0, "x", None, 0, "root", "x", t, None, None, None, False), Item(1, 0, "x", 0, 1, "range", "a", acc(60, 40), None, 6.0, None, False), Item(2, 0, "x", 1, 2, "range", "b", acc(40, 15), None, 4.0, None, False),
        Item(3, 0, "x", 2, 3, "range", "c", acc(20, 15), None, 2.0), Item(4, 0, "x", 2, 3, "range", "d", acc(20, 0), 2.0, 4.0), Item(5, 0, "x", 1, 2, "range", "e", acc(20, 25 - 5), 4.0, 6.0), Item(6, 0, "x", 0, 1, "range", "f", acc(40, 10), 6.0, None),
    ]
    c = Catalog([X], items, t)
    kept = explore.polarity_kept(c, 0.1, 1)
    assert kept == {1, 3, 5} and c.generalisations(kept)[3] == [3, 1] and c.nearest(4, kept) == 1 and c.nearest(6, kept) is None


def test_metamorphic(spark):
    df = random_rows(spark, seed=3)
    run = lambda f: explore.explore(f, discretize.discretize(f, [X, Y], 0.2), 0.1).patterns
    d = lambda p: {r["pattern"]: (r["support"], r["divergence"], r["t"]) for r in p.collect()}
    plain, twice = d(run(df)), d(run(df.union(df)))
    assert plain.keys() == twice.keys()
    for k, (s, v, t) in plain.items():
        assert twice[k][:2] == pytest.approx((s, v)) and (t is None or twice[k][2] == pytest.approx(t * math.sqrt(2), rel=0.02))
    shifted, turned = d(run(df.withColumn("o", F.col("o") + 7))), d(run(df.withColumn("o", -F.col("o"))))
    for k, (s, v, t) in plain.items():
        assert shifted[k] == pytest.approx((s, v, t)) and turned[k][1] == pytest.approx(-v)
    assert d(run(df.orderBy(F.rand(5)).repartition(7))) == plain


def test_cells_merge(spark):
    df = random_rows(spark, seed=4)
    c = discretize.discretize(df, [X, Y, G], 0.2)
    kept = c.frequent(0.1)
    whole = cells.build(df, c, kept)
    both = cells.merge_cells(cells.build(df.where("x < 20"), c, kept), cells.build(df.where("x >= 20"), c, kept))
    as_set = lambda f: {tuple(r) for r in f.select(*whole.columns).collect()}
    assert as_set(whole) == as_set(both)


def test_outcomes(spark):
    df = spark.createDataFrame([(t, p) for t in (True, False) for p in (True, False)], "t boolean, p boolean")
    t, p = F.col("t"), F.col("p")
    got = {n: [r[0] for r in df.select(f(t, p)).collect()] for n, f in (("fpr", outcomes.fpr), ("fnr", outcomes.fnr), ("precision", outcomes.precision), ("fdr", outcomes.fdr), ("error", outcomes.error_rate))}
    assert got == {"fpr": [None, None, 1, 0], "fnr": [0, 1, None, None], "precision": [1, None, 0, None], "fdr": [0, None, 1, None], "error": [0, 1, 1, 0]}


def test_address_prefixes(spark):
    df = spark.createDataFrame([("118.114.119.88",)], "ip string").select(*(F.expr(e) for e in hierarchy.prefix("ip", ".", 4)))
    assert list(df.first()) == ["118.114.119.88", "118.114.119", "118.114", "118"]


def test_validators(spark):
    edges = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "a"), ("x", "y"), ("x", "z"), ("y", "w"), ("z", "w")], "child string, parent string")
    assert {r["value"] for r in hierarchy.cyclic(edges).collect()} == {"a", "b", "c"}
    up = hierarchy.closure(edges.where("child IN ('x', 'y', 'z')"))
    assert {(r["child"], r["ancestor"], r["dist"]) for r in up.collect()} == {("x", "y", 1), ("x", "z", 1), ("x", "w", 2), ("y", "w", 1), ("z", "w", 1)}
    items = spark.createDataFrame(
        [(0, 0, None, "range", None, None, 10, None), (0, 1, 0, "range", None, 5.0, 6, None), (0, 2, 0, "range", 4.0, None, 5, None)],
        "attr_id int, item_id int, parent_id int, kind string, lo double, hi double, cnt long, value string",
    )
    assert [r["item_id"] for r in hierarchy.uncovered(items).collect()] == [0] and [r["item_id"] for r in hierarchy.overlapping(items).collect()] == [2]


def test_dependencies(spark):
    df = spark.createDataFrame([("p", "FR", "EU"), ("p", "FR", "EU"), ("r", "IT", "EU"), ("n", "US", "NA")], "city string, country string, continent string")
    found = {(r["determinant"], r["dependent"]) for r in hierarchy.dependencies(df, df.columns).collect()}
    assert ("city", "country") in found and ("country", "continent") in found and ("continent", "country") not in found
    assert hierarchy.chains(sorted(found - {("country", "city")}), {"city": 4, "country": 3, "continent": 2}) == [["city", "country", "continent"]]


def test_measures(spark):
    assert measures.entropy_of(1, 1) == pytest.approx(math.log(2)) and measures.entropy_of(5, 0) == 0
    p = two_sided_p([2.0, 2.228, 0.0, 3.0], [10, 10, 5, 1e6])
    assert p[0] == pytest.approx(0.07339, abs=1e-5) and p[1] == pytest.approx(0.05, abs=1e-4) and p[2] == pytest.approx(1) and p[3] == pytest.approx(0.0027, abs=1e-4)
    hits = spark.range(4).select(F.array(F.lit(0.001), F.lit(0.02), F.lit(0.04), F.lit(0.9))[F.col("id")].alias("p"))
    assert [r["accepted"] for r in measures.benjamini_hochberg(hits, 0.05).orderBy("p").collect()] == [True, True, False, False]
    df = table(spark, [(1.0, 1), (2.0, 0)])
    assert totals_of(df.limit(0)).value is None
    assert df.where(range_predicate(F.col("x"), 1, 2, True, False)).count() == 1


def test_inference(spark):
    df = spark.range(200).select(F.col("id").cast("double").alias("a"), (F.col("id") % 3).alias("b"), F.lit("c").alias("c"))
    assert [a.kind for a in infer_attributes(df)] == ["numeric", "categorical", "categorical"]


def test_two_level_prefix(spark):
    h = histogram.histogram(random_rows(spark, seed=6), [(0, "x"), (1, "y")])
    key = lambda f: {(r["attr_id"], r["v"], r["l_cnt"], r["l_o_sum"], r["t_cnt"]) for r in f.collect()}
    assert key(histogram.two_level_prefix(h, 4)) == key(histogram.prefix_sums(h, ["attr_id"]))


def test_plans(spark):
    """Rows are read once for cells, aggregated before the shuffle, in generated code without Python."""
    df = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").withColumn("o", (F.col("l_tax") > 0.04).cast("int"))
    c = discretize.discretize(df, [Attribute.numeric("q", "l_quantity"), Attribute.categorical("l_returnflag")], 0.1)
    plan = cells.build(df, c, c.frequent(0.05))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and plan.count("HashAggregate") == 2 and "Python" not in plan and "NestedLoop" not in plan
    assert "ReadSchema: struct<l_quantity:double,l_tax:double,l_returnflag:string>" in plan


@pytest.mark.parametrize("criterion,limits", [("divergence", {}), ("entropy", {"max_depth": 2}), ("divergence", {"max_leaves": 4}), ("variance", {"min_gain": 0.001})])
def test_large_histograms_give_the_same_trees(spark, criterion, limits):
    """An attribute with more values than fit a task, once by its size and once by a lower limit."""
    df = spark.range(6000).selectExpr("CASE WHEN id % 50 = 0 THEN NULL ELSE (id * 7919 % 6007) / 10D END AS x", "CAST(id % 40 AS DOUBLE) AS y", "CASE WHEN id % 11 = 0 THEN NULL ELSE CAST(id * 7919 % 6007 BETWEEN 1200 AND 2500 OR id % 9 = 0 AS INT) END AS o")
    attributes = [Attribute.numeric("x"), Attribute.numeric("y")]
    plain = discretize.discretize(df, attributes, 0.07, criterion, **limits)
    for bins in (1000, 5):
        assert discretize.discretize(df, attributes, 0.07, criterion, task_bins=bins, **limits).items == plain.items
    assert len(plain.items) > 4


def test_more_than_a_million_values_are_not_cut_to_a_grid(spark):
    df = spark.range(1_300_000).selectExpr("CAST(id AS DOUBLE) AS x", "CAST(id >= 777777 AS INT) AS o")
    c = discretize.discretize(df, [Attribute.numeric("x")], 0.1, max_depth=1)
    assert c.items[0].split_at == 777776.0


def plain_patterns(rows, catalog, least, max_len, signs=None):
    """Frequent combinations of items by walking over rows: items -> (rows, sum, number defined, sum of squares)."""
    from itertools import combinations

    def holds(item, row):
        if item.kind == "range":
            v = row[item.attr]
            return v is not None and (item.lo is None or v > item.lo) and (item.hi is None or v <= item.hi)
        return row[catalog.attributes[item.attr_id].levels[item.depth]] == item.value

    single = [i for i in catalog.items if i.kind in ("range", "value", "group")]
    hit = {i.item_id: frozenset(k for k, r in enumerate(rows) if holds(i, r)) for i in single}
    out, level = {}, [(i,) for i in sorted(hit) if len(hit[i]) >= least]
    sets = {p: hit[p[0]] for p in level}
    while level:
        for p in level:
            values = [rows[k]["o"] for k in sets[p] if rows[k]["o"] is not None]
            out[p] = (len(sets[p]), len(values), sum(values), sum(v * v for v in values))
        if len(level[0]) >= max_len:
            break
        fresh = {}
        for p in level:
            for (i,) in (q for q in out if len(q) == 1):
                if catalog[i].attr_id > catalog[p[-1]].attr_id and not (signs and any(signs.get(x, 0) * signs.get(i, 0) < 0 for x in p)):
                    both = sets[p] & hit[i]
                    if len(both) >= least:
                        fresh[*p, i] = both
        level, sets = sorted(fresh), fresh
    return out


def mixed_rows(spark, kind, n=400, seed=5):
    rng = random.Random(seed)
    data = []
    for _ in range(n):
        a, b, c = rng.randrange(12), rng.randrange(9), rng.choice("pqr")
        o = None if kind != "full" and rng.random() < 0.1 else {"boolean": int(a > 6 and b < 4), "full": int(a > 6), "real": round(rng.gauss(a - 3, 2), 3) + 0.25, "large": rng.randrange(-10**9, 10**9) * (a + 1), "small": rng.randrange(-5, 6) + (b > 5)}[kind]
        data.append((float(a), float(b), c, c + str(rng.randrange(2)), rng.choice(["u", "v", None]), o))
    types = {"real": "double", "large": "long"}
    return spark.createDataFrame(data, f"a double, b double, g string, f string, h string, o {types.get(kind, 'int')}").repartition(3)


@pytest.mark.parametrize("kind", ["boolean", "full", "real", "large", "small"])
def test_strategies_against_rows(spark, kind, monkeypatch):
    """All strategies, complete and of both signs, against plain counting; blocks, shares of prefixes and tasks made small."""
    from hierdiv.operators import mining

    monkeypatch.setattr(mining, "BLOCK", 64)
    monkeypatch.setattr(mining, "PREFIXES", 30)
    df = mixed_rows(spark, kind)
    attributes = [Attribute.numeric("a"), Attribute.numeric("b"), Attribute.categorical("f", "f", "g"), Attribute.categorical("h")]
    c = discretize.discretize(df, attributes, 0.15, min_support=0.05)
    rows, least = [r.asDict() for r in df.collect()], least_count(0.05, 400)
    prepared = explore.prepared_cells(df, c, 0.05)
    signs = {i.item_id: c.polarity(i.item_id) for i in c.items if i.kind == "range"}
    for direction in ("complete", "both"):
        want = plain_patterns(rows, c, least, 4, signs if direction == "both" else None)
        want = {k: v for k, v in want.items() if not any(c[i].value is None and c[i].kind == "value" for i in k)}
        for how in ("cube", "levelwise", "growth"):
            found = explore.mine_cells(prepared, c, 0.05, strategy=how) if direction == "complete" else explore.pruned(prepared, c, 0.05, strategy=how)
            got = {tuple(r["items"]): r for r in found.patterns.collect() if not any(c[i].value is None and c[i].kind == "value" for i in r["items"])}
            assert got.keys() == want.keys(), (direction, how)
            overall = [r["o"] for r in rows if r["o"] is not None]
            for k, (n, d, s, q) in want.items():
                r = got[k]
                assert (r["cnt"], r["n_def"]) == (n, d)
                assert r["value"] == pytest.approx(s / d, rel=1e-9, abs=1e-9) and r["divergence"] == pytest.approx(s / d - sum(overall) / len(overall), rel=1e-9, abs=1e-9)
                if kind != "real":
                    assert (int(r["o_sum"]), int(r["o_sq"])) == (s, q)


def test_real_outcomes(spark):
    """Fractions, decimals, negatives, nulls and NaN: means are those of the rows; infinite ones are refused."""
    data = [(1.0 + i % 20, 0.25 if i % 20 < 10 else 0.75) for i in range(200)]
    df = table(spark, data, "x double, o double")
    c = discretize.discretize(df, [X], 0.25)
    got = {r["pattern"]: r["value"] for r in explore.explore(df, c, 0.1).patterns.collect()}
    assert got["x<=10.0"] == 0.25 and got["10.0<x"] == 0.75 and c.items[0].split_at == 10.0
    decimals = df.withColumn("o", F.expr("CAST(CASE WHEN x <= 10 THEN -1.05 WHEN x > 19 THEN NULL ELSE 0.10 END AS DECIMAL(12,2))"))
    got = {r["pattern"]: r["value"] for r in explore.explore(decimals, discretize.discretize(decimals, [X], 0.25), 0.1).patterns.collect()}
    assert got["x<=10.0"] == pytest.approx(-1.05)
    tiny = df.withColumn("o", F.expr("CASE WHEN x = 3 THEN double('NaN') ELSE o * 1e-7 END"))
    c = discretize.discretize(tiny, [X], 0.25)
    assert c.totals.n_def == 190 and c.totals.value / c.totals.unit == pytest.approx((90 * 0.25 + 100 * 0.75) * 1e-7 / 190, rel=1e-9)
    money = df.withColumn("o", F.lit(5 * 10**16))  # sums beyond 64 bits
    assert discretize.discretize(money, [X], 0.25).totals.o_sum == 200 * 5 * 10**16
    with pytest.raises(ValueError, match="infinite"):
        discretize.discretize(df.withColumn("o", F.lit(float("inf"))), [X], 0.25)
    flags = df.withColumn("o", F.col("o") > 0.5)
    assert discretize.discretize(flags, [X], 0.25, "entropy").items[0].split_at == 10.0


def test_levels_that_are_no_hierarchy(spark):
    """A value with several parents is refused, or named within each of them."""
    df = spark.createDataFrame([("a", "X", 1)] * 10 + [("a", "Y", 0)] * 10 + [("b", "Y", 1)] * 5, "city string, country string, o int")
    a = Attribute.categorical("city", "city", "country")
    with pytest.raises(ValueError, match="several parents"):
        discretize.discretize(df, [a], 0.1, min_support=0.1)
    rng = random.Random(3)
    rows = [(rng.choice("abcd"), rng.choice(["X", "Y", None]), rng.choice("MN"), rng.randrange(2)) for _ in range(300)]
    many = spark.createDataFrame(rows, "city string, country string, planet string, o int")
    for frame, attribute in ((df, a), (many, Attribute.categorical("city", "city", "country", "planet"))):
        c = discretize.discretize(frame, [attribute], 0.1, min_support=0.02, on_conflict="split")
        got = {r["pattern"]: r["cnt"] for r in explore.explore(frame, c, 0.02).patterns.collect()}
        want = {}
        for r in frame.collect():
            names = [str(v) if v is not None else "missing" for v in reversed([r[x] for x in attribute.levels])]
            for n in range(1, len(names) + 1):
                key = "city=" + "/".join(names[:n])
                want[key] = want.get(key, 0) + 1
        assert got == {k: v for k, v in want.items() if v >= least_count(0.02, c.totals.cnt)}
    values = spark.range(70_000).selectExpr("CAST(id AS STRING) AS g", "1 AS o")
    with pytest.raises(ValueError, match="min_support"):
        discretize.discretize(values, [G], 0.1)


def test_discretization_reads_rows_once(spark):
    """One scan for trees and values of all attributes; Python sees histograms only."""
    df = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").withColumn("o", (F.col("l_tax") > 0.04).cast("int"))
    attributes = [Attribute.numeric("l_quantity"), Attribute.numeric("l_discount"), Attribute.categorical("l_returnflag"), Attribute.categorical("l_linestatus")]
    plan = histogram.profile(df, attributes)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Scan parquet") == 1 and plan.count("Exchange hashpartitioning") == 1 and "Python" not in plan


def test_rendered_tree(eight):
    c = discretize.discretize(eight, [X], 0.25)
    lines = discretize.render_tree(c, "x").split("\n")
    assert lines[0].startswith("x  n=8") and lines[1].startswith("  x<=4.0  n=4  divergence=-0.3750") and len(lines) == 7


def test_stored_results_follow_the_folder(spark, tmp_path):
    """A folder whose files change isn't answered from what was held for it."""
    from hierdiv.plans.held import memo

    for n in (3, 5):
        spark.range(n).write.mode("overwrite").parquet(f"{tmp_path}/t.parquet")
        assert memo(spark, ("rows", str(tmp_path)), lambda: spark.read.parquet(f"{tmp_path}/t.parquet").count()) == n


def test_grid_serves_all_catalogs_supports_and_modes(spark):
    """Cells from one scan, under each of several catalogs, against those built from the rows."""
    from hierdiv.operators import cells
    from hierdiv.operators.discretize import binned, discretize, folded, quantile_cuts, quantile_cuts_of
    from hierdiv.operators.histogram import profile
    from hierdiv.session import cut
    from hierdiv.spec import Attribute

    data = [(None if i % 17 == 0 else float("nan") if i % 19 == 0 else (i * 37 % 101) / 7, float(i % 5), None if i % 23 == 0 else f"v{i % 6}", f"g{i % 6 % 2}" if i % 23 else "g0", None if i % 7 == 0 else int(i * 37 % 101 > 60) ^ (i % 11 == 0)) for i in range(600)]
    df = spark.createDataFrame(data, "x double, y double, z string, g string, o int")
    attributes = [Attribute.numeric("x"), Attribute.numeric("y"), Attribute.categorical("z", "z", "g")]
    hist = cut(profile(df, attributes))
    catalogs = [discretize(df, attributes, s, c, 0.1, hist=hist) for s in (0.02, 0.1, 0.3) for c in ("divergence", "entropy")]
    assert [[(i.label, i.acc) for i in c.items] for c in catalogs] == [[(i.label, i.acc) for i in discretize(df, attributes, s, x, 0.1).items] for s in (0.02, 0.1, 0.3) for x in ("divergence", "entropy")]
    cuts = {k: quantile_cuts(df, attributes, k, hist=hist) for k in (2, 5)}
    assert cuts == {k: quantile_cuts(df, attributes, k) for k in (2, 5)} == quantile_cuts_of(hist, attributes, [2, 5])
    bins = [binned(df, attributes, cuts[k], 0.1, hist=folded(hist, attributes, list(cuts.values()))) for k in (2, 5)]
    assert [[(i.label, i.acc) for i in c.items] for c in bins] == [[(i.label, i.acc) for i in binned(df, attributes, cuts[k], 0.1).items] for k in (2, 5)]
    for found in (catalogs, bins):
        grid = cells.Grid.of(df, found)
        for k, c in enumerate(found):
            for s in (0.05, 0.15):
                for leaves in (False, True):
                    kept = c.frequent(s, leaves)
                    rows = lambda d: sorted(map(repr, (tuple(r) for r in d.collect())))
                    assert rows(grid.under(k, kept, not leaves)) == rows(cells.build(df, c, kept, roll_up=not leaves))


def test_place_counts_the_cuts_below(spark):
    from pyspark.sql import functions as F

    from hierdiv.operators.cells import place

    for n in (0, 1, 2, 7, 64, 65, 80, 81, 200):
        cuts = [k / 3 for k in range(n)]
        got = spark.range(0, 450).select((F.col("id") / 6).alias("v")).select("v", place(F.col("v"), cuts).alias("p")).collect()
        assert all(r["p"] == sum(c < r["v"] for c in cuts) for r in got)


def test_growth_sums_by_digits_where_cells_stand_for_many_rows(spark):
    from hierdiv.operators.arrays import Weights
    from hierdiv.operators.items import Totals
    from hierdiv.operators.mining import Held

    rng = np.random.default_rng(3)
    ones = rng.integers(0, 2, (300, 9)).astype(np.uint8)
    n = rng.integers(1, 400, 300)
    d = rng.integers(0, n + 1)
    o = rng.integers(0, d + 1)
    for counted in (False, True):
        d1 = d if counted else n
        t = Totals(int(n.sum()), int(d1.sum()), int(o.sum()), int(o.sum()))
        w = Weights.of(t, False)
        held = Held(ones, np.stack([n, *([d1] if w.counted else []), o], axis=1).astype(np.float64), w, np.arange(9), np.arange(9), np.zeros(9))
        assert held.planes is not None and len(held.digits) == w.width == 2 + counted
        sets = held.items[:5] & held.items[4:9]
        inside = (ones[:, :5] & ones[:, 4:9]).astype(np.int64)
        assert held.rest(sets, held.counts(sets)).tolist() == np.stack([n @ inside, *([d1 @ inside] if counted else []), o @ inside], axis=1).tolist()


def test_cells_of_few_sums_are_counted_by_group():
    from hierdiv.operators.arrays import Weights
    from hierdiv.operators.items import Totals
    from hierdiv.operators.mining import Held

    rng = np.random.default_rng(5)
    for size in (1, 64, 1000):
        ones = rng.integers(0, 2, (size, 9)).astype(np.uint8)
        n = rng.choice([60, 120], size)
        for defined in (n, n - 60 * rng.integers(0, 2, size)):
            o = rng.integers(0, 2, size) * (defined // 60) * 60
            w = Weights.of(Totals(int(n.sum()), int(defined.sum()), int(o.sum()), int(o.sum())), False)
            sums = [n, *([defined] if w.counted else []), o]
            held = Held(ones, np.stack(sums, axis=1).astype(np.float64), w, np.arange(9), np.arange(9), np.zeros(9))
            assert held.groups is not None and (size < 1000 or len(held.groups) == len({*zip(*(x.tolist() for x in sums), strict=True)}))
            sets = held.items[:5] & held.items[4:9]
            inside = (ones[:, :5] & ones[:, 4:9]).astype(np.int64)
            assert held.counts(sets).tolist() == (n @ inside).tolist()
            assert held.rest(sets, held.counts(sets)).tolist() == np.stack([x @ inside for x in sums], axis=1).tolist()


def test_bits_of_columns_are_read_off_codes():
    from hierdiv.operators.mining import _item_bits

    attr, encoder = np.array([0, 0, 1]), np.array([[1, 1, 0], [0, 1, 0], [0, 0, 1], [0, 0, 0]], np.uint8)
    codes, order = np.array([[0, 2], [1, 3], [3, 2]]), np.array([2, 0, -1, 1])
    bits = np.unpackbits(_item_bits(codes, encoder, attr, order).view(np.uint8), axis=1)
    assert bits.shape == (3, 64) and not bits[:, 4:].any()
    assert bits[:, :4].tolist() == [[0, 1, 0, 0], [0, 1, 0, 1], [1, 1, 0, 0]]


def test_trees_of_several_settings_come_from_one_pass(spark, monkeypatch):
    rows = [(float(i % 37), float(i % 11) if i % 13 else None, "abc"[i % 3], int(i % 7 < 3)) for i in range(500)]
    df, attributes = table(spark, rows, "x double, y double, g string, o int"), [X, Y, G]
    settings = [(s, c) for s in (0.02, 0.1, 0.3) for c in ("divergence", "entropy")]
    grown, own = [], discretize.grow_trees
    monkeypatch.setattr(discretize, "grow_trees", lambda *a, **k: grown.append(1) or own(*a, **k))
    got = discretize.discretize_each(df, attributes, settings, 0.1)
    assert len(grown) == 1 and len({len(c.items) for c in got}) > 1
    assert [c.items for c in got] == [discretize.discretize(df, attributes, s, c, 0.1).items for s, c in settings]
    few = discretize.discretize_each(df, attributes, settings, 0.1, task_bins=20)
    assert [c.items for c in few] == [c.items for c in got]


def test_literals_in_text(spark):
    from hierdiv.operators.items import literal_array, literal_map

    words = ["plain", "it's", 'a"b', "back\\slash", "\\u0041", "line\nbreak", "é中\U0001f600", "", "{x} %s :p ?", "-- /* no comment"]
    one = spark.range(1).select(literal_map(dict(enumerate(words))).alias("m"), literal_map({w: i for i, w in enumerate(words)}).alias("n"), literal_array([3, None, -1]).alias("a"), literal_array([]).alias("e"))
    assert [f.dataType.simpleString() for f in one.schema] == ["map<int,string>", "map<string,int>", "array<int>", "array<int>"]
    r = one.first()
    assert r["m"] == dict(enumerate(words)) and r["n"] == {w: i for i, w in enumerate(words)} and r["a"] == [3, None, -1] and r["e"] == []


@pytest.mark.parametrize("outcomes", ["bits", "numbers"])
def test_growth_leaves_out_words_without_cells(monkeypatch, outcomes):
    """Sets within a pattern are as short as its cells, and the patterns' sums are those of plain counting."""
    from itertools import combinations

    from hierdiv.operators import mining
    from hierdiv.operators.arrays import Weights
    from hierdiv.operators.items import Totals

    monkeypatch.setattr(mining, "NARROW", 2)
    rng = np.random.default_rng(5)
    codes = rng.integers(0, 4, (3000, 3))
    codes = codes[mining._sorted(codes)]
    assert (np.diff(codes[:, 0]) >= 0).all()
    matrix = np.concatenate([codes[:, [a]] == np.arange(4) for a in range(3)], axis=1).astype(np.uint8)
    cnt, o = rng.integers(1, 9, 3000), rng.integers(0, 2, 3000) if outcomes == "bits" else rng.integers(-(10**6), 10**6, 3000)
    s, q = (np.minimum(cnt, o * 9), None) if outcomes == "bits" else (o * cnt, o * o * cnt)
    sums = np.stack([cnt, s] + ([q] if q is not None else []), axis=1).astype(float)
    weights = Weights(False, 1, 0 if q is None else 1, False)
    widths, rest = [], mining.Held.rest
    monkeypatch.setattr(mining.Held, "rest", lambda self, sets, counts: widths.append(sets.shape[1]) or rest(self, sets, counts))
    held = mining.Held(matrix, sums, weights, np.arange(12, dtype=np.int32), np.repeat(np.arange(3), 4), np.zeros(12, np.int8))
    items, found = [], []
    for first in range(12):
        for second in (-1, *range(first // 4 + 1, 3)):
            mining._grow(held, 1, 3, (first, second), items, found)
    got = {tuple(i): tuple(x) for i, x in zip(items, np.concatenate(found).tolist(), strict=True)}
    sets = [x for n in (1, 2, 3) for x in combinations(range(12), n) if len({i // 4 for i in x}) == n]
    want = {x: tuple(int(v) for v in sums[matrix[:, x].all(axis=1)].sum(axis=0)) for x in sets if matrix[:, x].all(axis=1).any()}
    assert got == want and min(widths) < max(widths) / 3
