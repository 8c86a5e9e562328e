"""A few queries of each kind against their oracle SQL, and the driver's contract."""

import duckdb
import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"
NAMES = ["out_fpr", "disc_tree_divergence", "disc_tree_entropy", "exp_generalized", "exp_base", "exp_taxonomy_mix", "pol_both", "w_fig5", "lat_parents", "st_tumbling", "j_interval_events", "base_effect_size", "out_real", "disc_joint_tree", "base_joint_tree", "m_planted_overlap", "lat_path", "lat_nonredundant", "st_drift", "st_late"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, duck, name):
    df = entry.queries()[name](spark, D)
    columns = sorted(df.columns)
    plain = lambda v: round(v, 6) + 0.0 if isinstance(v, float) else v
    got = sorted(repr([plain(r[c]) for c in columns]) for r in df.collect())
    found = duck.execute(entry.oracle_sql()[name])
    names = [c[0] for c in found.description]
    assert sorted(names) == columns
    assert got == sorted(repr([plain(r[names.index(c)]) for c in columns]) for r in found.fetchall())


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() == 10


def test_workload_searches_all_attributes_and_lengths(spark):
    """The registered search against every combination of items, counted on bits."""
    from collections import Counter

    from hierdiv.plans.queries_core import catalog
    from hierdiv.plans.workloads import SCREENING, rows

    c = catalog(spark, D, SCREENING)
    data = rows(spark, D, SCREENING).collect()
    least = -(-5 * len(data) // 100)
    per = []
    for a, attribute in enumerate(SCREENING.attributes):
        values = [r[attribute.name] for r in data]
        hit = lambda i, v: (i.lo is None or v > i.lo) and (i.hi is None or v <= i.hi) if i.kind == "range" else v == i.value
        per.append([sum(1 << k for k, v in enumerate(values) if hit(i, v)) for i in c.of(a) if i.kind != "root"])
    want = Counter()

    def extend(a, mask, length):
        if length:
            want[length, mask.bit_count()] += 1
        for b in range(a, len(per)):
            for m in per[b]:
                if (mask & m).bit_count() >= least:
                    extend(b + 1, mask & m, length + 1)

    extend(0, (1 << len(data)) - 1, 0)
    got = Counter((r["length"], r["cnt"]) for r in entry.queries()["wl_screening"](spark, D).collect())
    assert got == want and max(n for n, _ in want) > 2


def swept(monkeypatch, key):
    """What an experiment explores: (dataset, attributes, support, mode, greatest length, tree support, criterion)."""
    from unittest.mock import MagicMock

    from hierdiv.plans import queries_more as q

    calls = []
    monkeypatch.setattr(q, "_mode", lambda spark, d, w, s, mode, max_len, s_t=0.1, c="divergence": calls.append((w.name, len(w.attributes), s, mode, max_len, s_t, c)))
    monkeypatch.setattr(q, "patterns", lambda spark, d, w, s, s_t=0.1, c="divergence", max_len=None: calls.append((w.name, len(w.attributes), s, "hierarchical", max_len, s_t, c)))
    monkeypatch.setattr(q, "_top", lambda p, **lits: MagicMock())
    monkeypatch.setattr(q, "_all", list)
    entry.queries()[key](None, D)
    return calls


LOW = (0.05, 0.025, 0.01)
SUPPORTS = {"screening": LOW, "revenue": LOW, "peak": LOW, "orders": LOW, "bank": (0.1, 0.05, 0.025), "documents": (0.2, 0.1), "events": (0.1, 0.05), "embeddings": (0.1, 0.05, 0.025)}


def test_experiments_explore_whole_datasets(monkeypatch):
    for key in ("w_table4", "w_fig3a"):
        assert {c[1:6] for c in swept(monkeypatch, key)} == {(10, s, m, None, 0.1) for s in LOW for m in ("base", "hierarchical")}
    for name, n in (("documents", 15), ("bank", 14), ("orders", 8), ("events", 17), ("embeddings", 11)):
        assert {c[1:6] for c in swept(monkeypatch, f"w_fig2_{name}")} == {(n, s, m, None, 0.1) for s in SUPPORTS[name] for m in ("base", "hierarchical")}
    assert {c[4] for c in swept(monkeypatch, "w_dims")} == {None}


def test_experiments_cover_datasets_and_supports(monkeypatch):
    grid = {(c[0], c[5]) for c in swept(monkeypatch, "w_fig8")}
    assert grid == {(w, s) for w in ("screening", "peak") for s in (0.01, 0.025, 0.05, 0.1, 0.15, 0.2, 0.25, 0.3)}
    assert {(c[0], c[6]) for c in swept(monkeypatch, "w_fig3b")} == {(w, c) for w in set(SUPPORTS) - {"revenue"} for c in ("entropy", "divergence")}
    for name, supports in SUPPORTS.items():
        assert {(c[0], c[2], c[3]) for c in swept(monkeypatch, f"w_fig4_{name}")} == {(name, s, m) for s in supports for m in ("hierarchical", "pruned")}


def test_contamination_of_many_passages(spark, tmp_path):
    from hierdiv.plans.workloads import CONTAMINATION, frame

    items = [f"passage {i} end" for i in range(2500)]
    docs = [(f"l{i % 3}", f"s{i}", i, f"text with passage {i * 50} end" if i % 4 else f"passage {i}") for i in range(80)] + [("l0", "s", 1, None)]
    spark.createDataFrame([(i, t) for i, t in enumerate([*items, None, items[0]])], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(docs, "lang string, source string, n_chars long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = sorted((r["source"], r["o"]) for r in frame(spark, str(tmp_path), CONTAMINATION).collect())
    assert got == sorted((s, int(any(x in (t or "") for x in items))) for _, s, _, t in docs) and 0 < sum(o for _, o in got) < len(got)
    spark.createDataFrame([], "item_id long, text string").write.mode("overwrite").parquet(f"{tmp_path}/benchmark.parquet")
    assert {r["o"] for r in frame(spark, str(tmp_path), CONTAMINATION).collect()} == {0}


@pytest.mark.parametrize("key", ["w_fig2", "w_fig8_bounded", "w_fig7"])
def test_experiments_read_the_rows_twice(spark, monkeypatch, key):
    """All supports, modes, trees and bins come from one histogram and one aggregate of cells of the rows (of `w_fig7`, one more for its bins)."""
    from hierdiv.operators import cells, histogram
    from hierdiv.plans import held

    monkeypatch.setattr(held, "_HELD", {})
    scans = []
    for owner, name in ((cells, "build"), (histogram, "profile")):
        monkeypatch.setattr(owner, name, lambda *a, f=getattr(owner, name), n=name, **k: scans.append(n) or f(*a, **k))
    of = cells.Grid.of
    monkeypatch.setattr(cells.Grid, "of", lambda *a, **k: scans.append("grid") or of(*a, **k))
    entry.queries()[key](spark, D)
    assert sorted(scans) == ["grid"] * (1 + (key == "w_fig7")) + ["profile"]


def test_queries_read_their_table_whatever_is_held(spark, monkeypatch):
    from hierdiv.operators import cells
    from hierdiv.plans.workloads import generated, rows

    for key in ("base_effect_size_low", "exp_check_strategies"):
        entry.queries()[key](spark, D)
        built, build = [], cells.build
        monkeypatch.setattr(cells, "build", lambda *a, **k: built.append(a[0].inputFiles()) or build(*a, **k))
        assert entry.queries()[key](spark, D).count() == 1
        monkeypatch.undo()
        assert len(built) == 1 and "lineitem" in built[0][0]
    for n in (2, 5):
        points = rows(spark, D, generated(n))
        assert "customer" in points.inputFiles()[0] and points.count() == spark.read.parquet(f"{D}/customer.parquet").count()


@pytest.mark.parametrize(("key", "searches"), [("w_fig2", ["mine_cells"]), ("w_fig4", ["mine_cells", "pruned"])])
def test_experiments_search_once_for_all_supports(spark, monkeypatch, key, searches):
    """Searches of larger supports, and of leaves, are read off that of the least support, with the rows that they bring by themselves."""
    from hierdiv.operators import explore
    from hierdiv.plans import held, queries_more as q
    from hierdiv.plans.workloads import PEAK

    monkeypatch.setattr(held, "_HELD", {})
    done = []
    for name in ("mine_cells", "pruned"):
        monkeypatch.setattr(explore, name, lambda *a, f=getattr(explore, name), n=name, **k: done.append(n) or f(*a, **k))
    got = entry.queries()[key](spark, D).collect()
    assert sorted(done) == searches
    modes = ("base", "hierarchical") if key == "w_fig2" else ("hierarchical", "pruned")
    want = q._all(q._top(q._mode(spark, D, PEAK, s, m, 3), dataset=PEAK.name, mode=m, min_support=s) for s in LOW for m in modes).collect()
    assert sorted(map(str, got)) == sorted(map(str, want)) and len(got) == 6
