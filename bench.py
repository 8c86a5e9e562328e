"""Times the headline stages at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]`` and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"


def main() -> None:
    from pyspark.sql import SparkSession

    from hierdiv.operators import cells, discretize, explore, measures
    from hierdiv.plans.workloads import BANK, EMBEDDINGS, EVENTS, ORDERS, PEAK, REVENUE, SCREENING, rows
    from hierdiv.session import cut

    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "5g")).config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.checkpoint.dir", f"file://{tempfile.mkdtemp(prefix='bench-')}")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    facts: dict[str, float] = {}
    ratios: list[float] = []

    def stage(name, f):
        began = time.time()
        out = f()
        seconds[name] = round(time.time() - began, 3)
        return out

    def told(name, p):
        r = measures.extremes(p).first()
        facts[f"max_{name}"], facts[f"patterns_{name}"] = round(r["max_divergence"], 5), r["patterns"]

    # The first run of each kind of stage pays for compilation and worker start, which no dataset's figure should.
    warm = cut(rows(spark, "/root/testdata/sf0.001" if Path("/root/testdata/sf0.001").exists() else d, PEAK))
    c = discretize.discretize(warm, list(PEAK.attributes), 0.1)
    for how in ("complete", "both"):
        cut(explore.explore(warm, c, 0.1, direction=how).patterns)

    for w, supports in ((PEAK, (0.05, 0.025, 0.01)), (SCREENING, (0.05, 0.025, 0.01)), (REVENUE, (0.05, 0.025)), (ORDERS, (0.05, 0.025)), (BANK, (0.1, 0.05)), (EMBEDDINGS, (0.1, 0.05, 0.025)), (EVENTS, (0.1,))):
        n = w.name
        df = stage(f"{n}_rows", lambda w=w: cut(rows(spark, d, w)))
        a, least = list(w.attributes), min(supports)
        catalog = stage(f"{n}_trees", lambda: discretize.discretize(df, a, 0.1, min_support=least))
        if w is PEAK:
            stage(f"{n}_trees_entropy", lambda: discretize.discretize(df, a, 0.1, "entropy", min_support=least))
        for s in supports:
            prepared = stage(f"{n}_cells_{s}", lambda s=s: cut(cells.build(df, catalog, catalog.frequent(s))))
            facts[f"cells_{n}_{s}"] = prepared.count()
            if w is PEAK:
                for how in ("cube", "levelwise"):
                    stage(f"{n}_{how}_{s}", lambda s=s, h=how, p=prepared: cut(explore.mine_cells(p, catalog, s, strategy=h).patterns))
                told(f"{n}_base_{s}", stage(f"{n}_base_{s}", lambda s=s: cut(explore.explore_base(df, catalog, s, scale=w.scale).patterns)))
            full = stage(f"{n}_complete_{s}", lambda s=s, p=prepared: cut(explore.mine_cells(p, catalog, s, scale=w.scale).patterns))
            part = stage(f"{n}_pruned_{s}", lambda s=s, p=prepared: cut(explore.pruned(p, catalog, s, scale=w.scale).patterns))
            told(f"{n}_complete_{s}", full)
            told(f"{n}_pruned_{s}", part)
            facts[f"ratio_{n}_{s}"] = round(seconds[f"{n}_complete_{s}"] / seconds[f"{n}_pruned_{s}"], 2)
            ratios.append(facts[f"ratio_{n}_{s}"])
    facts["ratio_mean"], facts["ratio_peak"] = round(sum(ratios) / len(ratios), 2), max(ratios)
    print(json.dumps({"metric": "seconds of all stages", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": d.rsplit("sf", 1)[-1], "facts": facts}))


if __name__ == "__main__":
    main()
