"""Times headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, *filter(None, [os.environ.get("PYTHONPATH")])])

import numpy as np  # noqa: E402
from pyspark.sql import SparkSession  # noqa: E402

from umine import queries  # noqa: E402
from umine.functions import pmf  # noqa: E402
from umine.operators import metrics  # noqa: E402
from umine.params import MiningParams  # noqa: E402
from umine.sources import workloads  # noqa: E402

HEADLINE = ("u1_item_esup", "u3_pair_esup", "u1_profile", "u8_profile", "u1_tail_charfn", "u1_tail_windowed", "u5_mpfi_local", "u6_mpfi_local", "u1_mpfi_frontier", "u3_mpfi_local", "u7_mpfi", "u8_mpfi", "u6_size_sweep", "u5_tau_sweep")
#: Experiments: workload and settings (minimum support as a share, tau, share of the transactions).
SWEEPS = {
    "minsup": [("u7k8", r, 0.9, 1.0) for r in (0.4, 0.26, 0.13, 0.07)] + [("u3", r, 0.9, 1.0) for r in (0.4, 0.3, 0.25)] + [("u5", r, 0.9, 1.0) for r in (0.6, 0.35, 0.2)],
    "dense": [("connect4", r, 0.9, 1.0) for r in (0.5, 0.4, 0.3)],
    "size": [("u6", 0.1, 0.9, s) for s in (0.0625, 0.25, 1.0)],
    "tau": [("u5", 0.3, t, 1.0) for t in (1e-5, 1e-3, 1e-1)],
}


def miner_costs(spark, sf_dir: str) -> dict:
    """Of the range-pruned miner and the baselines, by experiment and setting: mining seconds (without Spark's start-up), counters, peak bytes of
    the model, and the most memory that a second run had allocated; speed-up over each baseline."""
    out, tables, exact = {}, {}, []
    for name, settings in SWEEPS.items():
        for u, rel, tau, share in settings:
            if (u, share) not in tables:
                whole = workloads.WORKLOADS[u](spark, sf_dir) if u in workloads.WORKLOADS else queries.synthetic(spark, sf_dir, u, skew=8.0)
                tables[u, share] = whole if share == 1 else whole.first(share)
                tables[u, share].df.persist().count()
            got = {}
            for algorithm in metrics.ALGORITHMS:
                p = MiningParams(min_sup_rel=rel, tau=tau, max_candidates=20_000)
                m = metrics.run_costs(tables[u, share], p, algorithm)
                if m is None:  # the top-down search met too many candidates
                    got[algorithm] = "not finished"
                    continue
                got[algorithm] = {k: round(m[k], 4) for k in ("wall_s", "nodes", "exact_calls", "maximal", "model_bytes")}
                if u not in ("u3", "connect4"):
                    got[algorithm]["peak_alloc_mb"] = round(metrics.run_costs(tables[u, share], p, algorithm, True)["peak_alloc_mb"], 3)
            own = got["range_pruned"]["wall_s"]
            got["speedup"] = {k: round(metrics.speedup(v["wall_s"], own), 1) for k, v in got.items() if k != "range_pruned" and isinstance(v, dict)}
            out[f"{name}_{u}_{rel}_{tau:g}_{share}"] = got
    for n in (500, 2_000, 8_000, 32_000):
        ps = np.random.default_rng(n).uniform(0.1, 1, n)
        began = time.perf_counter()
        pmf.tree(ps)
        exact.append((n, time.perf_counter() - began))
    slope, fit = metrics.fitted_costs(exact)
    out["exact_distribution"] = {"seconds": {n: round(s, 5) for n, s in exact}, "seconds_per_n_log2n_squared": slope, "r_squared": round(fit, 4)}
    return out


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    took = {}
    queries.QUERIES["u5_item_esup"](spark, sf_dir).collect()  # starts the workers
    for name in HEADLINE:
        began = time.perf_counter()
        queries.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "total_headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf"), "miners": miner_costs(spark, sf_dir)}))


if __name__ == "__main__":
    main()
