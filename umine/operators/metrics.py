"""Cost and accuracy measures."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bounds
from ..model import UncertainDB
from ..params import MiningParams
from . import miners


def speedup(baseline_s: float, own_s: float) -> float:
    return baseline_s / max(own_s, 1e-9)


#: The measured miners and their settings: the range-pruned one, and the two baselines with their one bound.
ALGORITHMS = {"range_pruned": ("depth_first", {}), "levelwise": ("levelwise", {"bounds": "upper"}), "top_down": ("top_down", {"bounds": "upper"})}
COUNTERS = ("nodes", "exact_calls", "model_bytes", "maximal")


def run_costs(udb: UncertainDB, params: MiningParams, name: str, measure_memory: bool = False) -> dict[str, float] | None:
    """Counters of one run of a measured miner; None where the top-down search meets more candidates than it may hold."""
    algorithm, switches = ALGORITHMS[name]
    try:
        got = miners.mine(udb, replace(params, **switches), "local", algorithm, measure_memory=measure_memory).metrics.collect()
    except Exception as e:
        if "CandidateExplosion" not in f"{type(e).__name__} {e}":
            raise
        return None
    none = dict.fromkeys((*COUNTERS, "wall_s", *(["peak_alloc_mb"] if measure_memory else [])), 0.0)  # nothing survived the first pruning
    return none | {r["counter"]: r["value"] for r in got}


def cost_table(spark: SparkSession, udb: UncertainDB, settings: list[tuple[float, float, float]], base: MiningParams, names: tuple[str, ...] = tuple(ALGORITHMS)) -> DataFrame:
    """A row for each setting (min_sup_rel, tau, share of the transactions) and miner: whether it finished, and counters that do not
    depend on the machine: nodes, exact computations, peak bytes of the model, maximal itemsets."""
    rows = []
    for rel, tau, share in settings:
        part = udb if share == 1 else udb.first(share)
        for name in names:
            got = run_costs(part, replace(base, min_sup=None, min_sup_rel=rel, tau=tau), name)
            rows.append((rel, tau, share, name, got is not None, *(int(got[c]) if got else None for c in COUNTERS)))
    return spark.createDataFrame(rows, "min_sup_rel double, tau double, share double, algorithm string, finished boolean, " + ", ".join(f"{c} long" for c in COUNTERS))


def fitted_costs(samples: list[tuple[int, float]]) -> tuple[float, float]:
    """(seconds a unit, R squared) of a least-squares fit of the seconds of exact computations to n log2(n)^2, from (n, seconds)."""
    x = np.array([n * np.log2(max(2, n)) ** 2 for n, _ in samples])
    y = np.array([s for _, s in samples])
    slope = float(x @ y / (x @ x))
    spread = float(((y - y.mean()) ** 2).sum())
    return slope, 1 - float(((y - slope * x) ** 2).sum()) / spread if spread else 1.0


def profile(udb: UncertainDB) -> DataFrame:
    """One row: transactions, rows, items, lengths, mean and variance of p, density ratio (items by mean length)."""
    lengths = udb.df.groupBy("tid").agg(F.count("*").alias("l")).agg(F.count("*").alias("n"), F.min("l").alias("min_len"), F.max("l").alias("max_len"), F.avg("l").alias("mean_len"))
    values = udb.df.agg(F.count_distinct("item").alias("items"), F.avg("p").alias("mean_p"), F.var_pop("p").alias("var_p"), F.min("p").alias("min_p"), F.max("p").alias("max_p"))
    return lengths.crossJoin(values).withColumn("density_ratio", F.col("items") / F.col("mean_len"))


def bound_quality(itemsets: DataFrame, lam: int, tau: float) -> DataFrame:
    """From (itemset, sup, esup, psup): range ends, whether they hold the exact value, and whether they settle ``lam``."""
    lb, ub = bounds.lower("esup", tau), bounds.upper("esup", tau)
    return itemsets.select("itemset", "psup", lb.alias("lb"), ub.alias("ub"), ((lb <= F.col("psup")) & (F.col("psup") < ub)).alias("holds"), ((ub <= lam) | (lb >= lam)).alias("settles"))


def compression(pfi: DataFrame, mpfi: DataFrame) -> DataFrame:
    """Frequent itemsets for each maximal one."""
    return pfi.agg(F.count("*").alias("n_pfi")).crossJoin(mpfi.agg(F.count("*").alias("n_mpfi"))).withColumn("ratio", F.col("n_pfi") / F.col("n_mpfi"))


def accuracy(found: DataFrame, exact: DataFrame, column: str = "itemset") -> DataFrame:
    """Precision and recall of a set of itemsets against the exact one."""
    both = found.select(column).intersect(exact.select(column)).agg(F.count("*").alias("b"))
    sizes = found.agg(F.count("*").alias("f")).crossJoin(exact.agg(F.count("*").alias("e"))).crossJoin(both)
    ratio = lambda d: F.when(F.col(d) == 0, 1.0).otherwise(F.col("b") / F.col(d))
    return sizes.select(ratio("f").alias("precision"), ratio("e").alias("recall"))
