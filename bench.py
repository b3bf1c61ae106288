"""Times the headline queries: one JSON line {"metric", "value", "unit", "queries", "sf"}.

The two growers run the same settings, so the line also holds the time that fingerprints save and the maximal patterns both find.
"""

import json
import os
import sys
import tempfile
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = HERE + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession  # noqa: E402

from edgemine.model import MiningParams  # noqa: E402
from edgemine.operators.maximal import maximal  # noqa: E402
from edgemine.plans.engine import Options, mine  # noqa: E402
from edgemine.plans.metrics import coverage, saving  # noqa: E402
from edgemine.sources.families import build  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.warehouse.dir", tempfile.mkdtemp(prefix="warehouse-")).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    notes: dict[str, float] = {}

    def counted(found):
        found.patterns.count()
        return found

    def timed(name, run):
        began = time.monotonic()
        made = run()
        took[name] = round(time.monotonic() - began, 2)
        return made

    spark.range(1000).selectExpr("sum(id)").collect()
    market = timed("build_market", lambda: build(spark, SF_DIR, "market"))
    mine(market, MiningParams(60, 0, 0)).patterns.count()  # workers start
    for gamma, beta, alpha in ((30, 1, 2), (30, 1, 4), (30, 2, 2), (30, 2, 4), (15, 2, 4)):
        params, name, found = MiningParams(gamma, beta, alpha), f"g{gamma}_b{beta}_a{alpha}", {}
        for method in ("exhaustive", "fingerprint"):
            options = Options(method=method, small_edges=3, sets=False)
            found[method] = timed(f"{method}_market_{name}", lambda params=params, options=options: counted(mine(market, params, options)))
        truth = maximal(found["exhaustive"].patterns)
        notes[f"patterns_{name}"] = found["exhaustive"].patterns.count()
        notes[f"maximal_{name}"] = truth.count()
        notes[f"coverage_{name}"] = round(coverage(found["fingerprint"].patterns, truth), 4)
        notes[f"saving_{name}"] = round(saving(took[f"fingerprint_market_{name}"], took[f"exhaustive_market_{name}"]), 4)
        for method in found:
            notes[f"codes_{method}_{name}"] = found[method].counters["codes"]
    timed("exact_market_g30", lambda: counted(mine(market, MiningParams(30, 0, 0), Options(method="exact"))))
    timed("levels_market_g50_b1_a2", lambda: counted(mine(market, MiningParams(50, 1, 2), Options(engine="levels"))))
    order = timed("build_order", lambda: build(spark, SF_DIR, "order"))
    timed("exhaustive_order_g1000_b1_a200", lambda: counted(mine(order, MiningParams(1000, 1, 200))))
    session = timed("build_session_half", lambda: build(spark, SF_DIR, "session_half"))
    timed("exhaustive_session_half_g600_b1_a20", lambda: counted(mine(session, MiningParams(600, 1, 20))))
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1], "notes": notes}))
    spark.stop()


if __name__ == "__main__":
    main()
