"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""
from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, *filter(None, [os.environ.get("PYTHONPATH")])])
os.environ.setdefault("OMP_NUM_THREADS", "1")

from pyspark.sql import SparkSession  # noqa: E402

from geotwin.operators import central, guided, home, measures, tiered  # noqa: E402
from geotwin.plans import ingest  # noqa: E402
from geotwin.plans.workloads import DIST_SIZES, EPS_SP, EPS_SP_VALUES, EPS_TS, EPS_TS_VALUES, G, G_VALUES, objects, space  # noqa: E402
from geotwin.sources.tables import written  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Seconds after which further points of the experiments are left out (and named in `status`).
SECONDS = float(os.environ.get("BENCH_SECONDS", "360"))


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", str(2 * int(CPUS))).config("spark.driver.memory", "12g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def peak_mb(spark: SparkSession) -> int | None:
    """The most memory that the JVM with driver and executor threads has held."""
    try:
        with open(f"/proc/{spark.sparkContext._gateway.proc.pid}/status") as f:
            return next(int(line.split()[1]) // 1024 for line in f if line.startswith("VmHWM"))
    except (OSError, AttributeError, StopIteration):
        return None


def main() -> None:
    spark = session()
    began = time.perf_counter()
    o = objects(spark, SF_DIR)
    n = o.count()
    out, status, shipping = {}, {}, {}

    def measure(name, run, runs=2, warmup=1, optional=True):
        """Seconds, mean of warm runs; points that no longer fit the time are named as left out."""
        if optional and time.perf_counter() - began > SECONDS:
            out[name], status[name] = None, "left out: time"
            return
        r = measures.timed(run, runs=runs, warmup=warmup)
        out[name], status[name] = (round(r["seconds"], 3) if r["seconds"] is not None else None), r["status"]

    def dist(kind, data, eps_sp=EPS_SP, eps_ts=EPS_TS, g=G):
        return (lambda: tiered.join(data, data, eps_sp, eps_ts, space(g), "envelope")) if kind == "tiered" else (lambda: guided.join(data, data, eps_sp, eps_ts, space(g), "envelope"))

    # the headline: every method at the default point
    measure("tiered_replicated", lambda: tiered.join_replicated(o, o, EPS_SP, EPS_TS, space(G)), 3, optional=False)
    for m in tiered.METHODS:
        measure(f"tiered_{m}", lambda m=m: tiered.join(o, o, EPS_SP, EPS_TS, space(G), m), optional=False)
    measure("tiered_relational", lambda: tiered.join(o, o, EPS_SP, EPS_TS, space(G), form="relational"))
    for s in ("envelope", "signature", "mbr", "symbol"):
        measure(f"guided_{s}", lambda s=s: guided.join(o, o, EPS_SP, EPS_TS, space(G), s), optional=False)
    for m, f in central.METHODS.items():
        measure(f"central_{m}", lambda f=f: f(o, o, EPS_SP, EPS_TS), 1, 0 if m == "cartesian" else 1, optional=False)
    stored = home.store(o, space(G), None, "envelope")
    measure("local_prebuilt", lambda: home.local_join(stored, stored, EPS_SP, EPS_TS))
    measure("ingest_weekly", lambda: ingest.weekly(spark, SF_DIR), 1, optional=False)
    # what joins move, by Spark's own records
    for g in (20, 40):
        for kind in ("tiered", "guided"):
            shipping[f"{kind}_g{g}_shuffle_bytes"] = measures.shuffled(spark, dist(kind, o, g=g))["shuffle_bytes"]
    # the experiments' points: warm by now, one run each
    for kind in ("tiered", "guided"):
        for g in G_VALUES:
            measure(f"{kind}_g{g}", dist(kind, o, g=g), 1, 0)
        for e in EPS_SP_VALUES:
            measure(f"{kind}_eps_sp_{int(e)}", dist(kind, o, eps_sp=e), 1, 0)
        for e in EPS_TS_VALUES:
            measure(f"{kind}_eps_ts_{e}", dist(kind, o, eps_ts=e), 1, 0)
    for size in DIST_SIZES:
        if time.perf_counter() - began <= SECONDS:
            sized = written(ingest.first_objects(spark, SF_DIR, size), "sized")
            for kind in ("tiered", "guided"):
                measure(f"{kind}_size_{size}", dist(kind, sized), 1, 0)
    pairs = tiered.join_replicated(o, o, EPS_SP, EPS_TS, space(G)).count()
    ships = {m: s.agg({"objects": "sum"}).first()[0] or 0 for m, s in (("tiered", measures.shipped_tiered(o, EPS_SP, space(G))), *((k, measures.shipped_guided(o, o, EPS_SP, EPS_TS, space(G), k)) for k in ("envelope", "signature")))}
    print(json.dumps({
        "metric": "hybrid_self_join_replicated", "value": out["tiered_replicated"], "unit": "sec", "queries": out, "sf": os.path.basename(SF_DIR.rstrip("/")), "objects": n, "pairs": pairs,
        "status": {k: v for k, v in status.items() if v != "ok"}, "raw_objects_shipped": ships, "shuffled": shipping, "peak_rss_mb": peak_mb(spark),
    }))
    spark.stop()


if __name__ == "__main__":
    main()
