"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The line also holds the tables of the experiments (epochs of three models with
the shares of their stages, strategies, pre-combining) at $BENCH_WORKLOAD_DIR.
With BENCH_SCALE=1 the forward passes are timed once more on 1, 2 and 4 cores.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))

HEADLINE = ("gcn_forward2", "gcn_forward2_bipartite", "walk_forward2", "metapath_forward2", "exec_scatter_only", "exec_scatter_fused", "exec_hybrid", "plan_factorised", "base_spmm", "base_edge_stage", "base_expanded_meta", "partial_fold", "no_partial_fold")
WORKLOADS = ("w_epochs", "w_strategies", "w_precombining")
SCALED = ("gcn_forward2", "walk_forward2", "metapath_forward2")


def scale_out(sf: str) -> dict[str, dict[str, float]]:
    """Seconds of the three forward passes on 1, 2 and 4 cores, each in a process of its own."""
    out = {}
    for cores in ("1", "2", "4"):
        env = os.environ | {"BENCH_CPUS": cores, "BENCH_QUERIES": ",".join(SCALED), "BENCH_WORKLOADS": "", "BENCH_SCALE": "", "BENCH_SF_DIR": sf}
        said = subprocess.run([sys.executable, __file__], env=env, capture_output=True, text=True, check=True).stdout
        out[cores] = json.loads(said.strip().splitlines()[-1])["queries"]
    return out


def main() -> None:
    from hopfold.operators.measures import run_all
    from hopfold.queries import QUERIES
    from hopfold.session import local_session

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    small = os.environ.get("BENCH_WORKLOAD_DIR", "/root/testdata/sf0.01")
    cores = int(os.environ.get("BENCH_CPUS", "8"))
    names = [n for n in os.environ.get("BENCH_QUERIES", ",".join(HEADLINE)).split(",") if n]
    loads = [n for n in os.environ.get("BENCH_WORKLOADS", ",".join(WORKLOADS)).split(",") if n]
    spark = local_session(cores, 2 * cores, os.environ.get("BENCH_MEMORY", "16g"))
    run_all(QUERIES["sel_direct"](spark, sf))  # warm-up
    seconds: dict[str, float] = {}
    for name in names:
        began = time.time()
        run_all(QUERIES[name](spark, sf))
        seconds[name] = round(time.time() - began, 3)
        spark.catalog.clearCache()
    line = {"metric": "headline_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf, "cores": cores}
    tables = {n: [r.asDict() for r in QUERIES[n](spark, small).collect()] for n in loads}
    line["workloads"] = {n: [{k: round(v, 3) if isinstance(v, float) else v for k, v in r.items()} for r in rows] for n, rows in tables.items()}
    if os.environ.get("BENCH_SCALE") == "1":
        spark.stop()
        line["cores_seconds"] = scale_out(small)
    print(json.dumps(line))


if __name__ == "__main__":
    main()
